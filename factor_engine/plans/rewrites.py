"""Rewrites of a graph before propagation: summing out unasked leaves, and splitting into independent graphs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.radix import state_at
from ..graph.structure import components
from ..model.graph import FactorGraph, build_graph


def _recoded(kept: Column, cell: Column) -> Column:
    """Cell number in the scope of `kept` (structs stride, card, in scope order)."""
    weights = F.reverse(
        F.aggregate(
            F.reverse(kept),
            F.struct(F.array().cast("array<bigint>").alias("out"), F.lit(1).cast("bigint").alias("step")),
            lambda acc, x: F.struct(F.concat(acc["out"], F.array(acc["step"])).alias("out"), (acc["step"] * x["card"]).alias("step")),
            lambda acc: acc["out"],
        )
    )
    return F.aggregate(F.zip_with(kept, weights, lambda x, t: state_at(cell, x["stride"], x["card"]) * t), F.lit(0).cast("bigint"), lambda a, b: a + b)


def sum_out_leaves(g: FactorGraph, keep: DataFrame) -> FactorGraph:
    """g without variables of one factor that are not in keep (graph_id, var_id); their factors are summed over them.

    Marginals of what is left don't change. Factors that lose their whole scope are constants and go."""
    single = g.edges.groupBy("graph_id", "var_id").count().where("count = 1").select("graph_id", "var_id")
    gone = single.join(keep.select("graph_id", "var_id"), ["graph_id", "var_id"], "left_anti")
    rest = g.edges.join(gone, ["graph_id", "var_id"], "left_anti")
    kept = rest.groupBy("graph_id", "factor_id").agg(F.array_sort(F.collect_list(F.struct("pos", "var_id", "stride", "card"))).alias("kept"))
    cells = g.cells.join(kept, ["graph_id", "factor_id"]).groupBy("graph_id", "factor_id", _recoded(F.col("kept"), F.col("cell")).alias("cell")).agg(F.sum(F.col("value").cast("double")).alias("value"))
    scopes = kept.select("graph_id", "factor_id", F.transform("kept", lambda x: x["var_id"]).alias("scope"))
    return build_graph(g.variables.join(gone, ["graph_id", "var_id"], "left_anti"), scopes, cells)


def split_by_component(g: FactorGraph) -> FactorGraph:
    """g with each component as a graph of its own; the new graph_id hashes the old one and the component's smallest node."""
    labels = components(g).select("graph_id", "node", F.xxhash64("graph_id", "component.kind", "component.id").alias("new_id"))

    def renamed(df: DataFrame, kind: str, key: str) -> DataFrame:
        own = labels.where(F.col("node.kind") == kind).select("graph_id", F.col("node.id").alias(key), "new_id")
        rows = df.join(own, ["graph_id", key])
        return rows.select(F.col("new_id").alias("graph_id"), *[c for c in df.columns if c != "graph_id"])

    return FactorGraph(renamed(g.variables, "V", "var_id"), renamed(g.factors, "F", "factor_id"), renamed(g.edges, "F", "factor_id"), renamed(g.cells, "F", "factor_id"))
