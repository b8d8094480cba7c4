"""Observed variables and likelihoods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.radix import state_at
from ..model.graph import FactorGraph, build_graph


def absorb_evidence(g: FactorGraph, evidence: DataFrame, mode: str = "indicator") -> FactorGraph:
    """indicator: cells that contradict the evidence are dropped, shapes stay. slice: observed variables leave scopes and tables.

    evidence: graph_id, var_id, state. A sliced factor whose scope is all observed keeps one cell as a constant."""
    seen = g.edges.join(evidence.select("graph_id", "var_id", F.col("state").alias("seen")), ["graph_id", "var_id"])
    checks = seen.groupBy("graph_id", "factor_id").agg(F.collect_list(F.struct("pos", "stride", "card", "seen")).alias("checks"))
    joined = g.cells.join(checks, ["graph_id", "factor_id"], "left")
    fits = F.col("checks").isNull() | F.forall("checks", lambda c: state_at(F.col("cell"), c["stride"], c["card"]) == c["seen"])
    kept = joined.where(fits)
    if mode == "indicator":
        return g.with_cells(kept.select("graph_id", "factor_id", "cell", "value"))
    free = g.edges.join(evidence.select("graph_id", "var_id"), ["graph_id", "var_id"], "left_anti")
    ordered = free.groupBy("graph_id", "factor_id").agg(F.array_sort(F.collect_list(F.struct("pos", "var_id", "stride", "card"))).alias("free"))
    variables = g.variables.join(evidence.select("graph_id", "var_id"), ["graph_id", "var_id"], "left_anti")
    scopes = ordered.select("graph_id", "factor_id", F.transform("free", lambda x: x["var_id"]).alias("scope"))
    weights = F.reverse(
        F.aggregate(
            F.reverse("free"),
            F.struct(F.array().cast("array<bigint>").alias("out"), F.lit(1).cast("bigint").alias("step")),
            lambda acc, x: F.struct(F.concat(acc["out"], F.array(acc["step"])).alias("out"), (acc["step"] * x["card"]).alias("step")),
            lambda acc: acc["out"],
        )
    )
    kept = kept.join(ordered.withColumn("weights", weights), ["graph_id", "factor_id"])
    cell = F.aggregate(F.zip_with("free", "weights", lambda x, t: state_at(F.col("cell"), x["stride"], x["card"]) * t), F.lit(0).cast("bigint"), lambda a, b: a + b)
    return build_graph(variables, scopes, kept.select("graph_id", "factor_id", cell.alias("cell"), "value"))


def attach_likelihood(g: FactorGraph, likelihood: DataFrame, first_id: int) -> FactorGraph:
    """Soft evidence (graph_id, var_id, state, value) as unary factors with ids first_id + var_id."""
    fid = (F.col("var_id") + first_id).alias("factor_id")
    scopes = likelihood.select("graph_id", fid, F.array("var_id").alias("scope")).distinct()
    cells = likelihood.select("graph_id", fid, F.col("state").cast("bigint").alias("cell"), F.col("value").cast("double").alias("value"))
    old = g.factors.select("graph_id", "factor_id", "scope")
    return build_graph(g.variables, old.unionByName(scopes), g.cells.select("graph_id", "factor_id", "cell", F.col("value").cast("double").alias("value")).unionByName(cells))


def evidence_counts(g: FactorGraph, evidence: DataFrame) -> DataFrame:
    """Cells of each factor before and after absorbing the evidence."""
    after = absorb_evidence(g, evidence).cells.groupBy("graph_id", "factor_id").agg(F.count("*").alias("n_after"))
    before = g.cells.groupBy("graph_id", "factor_id").agg(F.count("*").alias("n_before"))
    return before.join(after, ["graph_id", "factor_id"], "left").withColumn("n_after", F.coalesce("n_after", F.lit(0).cast("bigint")))
