"""Whole-graph kernels for many small graphs: one shuffle by graph, no barriers."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import FactorGraph, whole_tables
from .kernels import InconsistentEvidence, solve_tree

OUT = "graph_id long, kind string, id long, state long, p double"


def _solve(pdf: pd.DataFrame) -> pd.DataFrame:
    graph = int(pdf["graph_id"].iloc[0])
    cards = {int(r.var_id): int(r.card) for r in pdf[pdf["what"] == "variable"].itertuples()}
    seen = {int(r.var_id): int(r.state) for r in pdf[pdf["what"] == "evidence"].itertuples()}
    factors = {int(r.factor_id): ([int(v) for v in r.scope], np.asarray(r.vals, float).reshape([int(c) for c in r.cards])) for r in pdf[pdf["what"] == "factor"].itertuples()}
    try:
        found = solve_tree(cards, factors, seen)
    except InconsistentEvidence as e:
        raise InconsistentEvidence(f"graph {graph}: the evidence has probability 0") from e
    rows = [(graph, "V", v, s, float(x)) for v, p in found["p"].items() for s, x in enumerate(p)]
    rows += [(graph, "F", f, c, float(x)) for f, t in found["table"].items() for c, x in enumerate(t.ravel())]
    rows.append((graph, "Z", 0, 0, found["logz"]))
    return pd.DataFrame(rows, columns=["graph_id", "kind", "id", "state", "p"])


def bp_grouped(g: FactorGraph, evidence: DataFrame | None = None) -> DataFrame:
    """Marginals of all graphs: graph_id, kind ('V' variable states, 'F' factor cells, 'Z' log partition in p), id, state, p.

    Each graph must fit in a task; larger ones belong to the wavefront plan."""
    null = lambda t: F.lit(None).cast(t)
    rows = whole_tables(g).select("graph_id", F.lit("factor").alias("what"), "factor_id", "scope", "cards", "vals", null("bigint").alias("var_id"), null("int").alias("card"), null("int").alias("state"))
    rows = rows.unionByName(
        g.variables.select("graph_id", F.lit("variable").alias("what"), null("bigint").alias("factor_id"), null("array<bigint>").alias("scope"), null("array<int>").alias("cards"), null("array<double>").alias("vals"), "var_id", F.col("card").cast("int").alias("card"), null("int").alias("state"))
    )
    if evidence is not None:
        rows = rows.unionByName(
            evidence.select("graph_id", F.lit("evidence").alias("what"), null("bigint").alias("factor_id"), null("array<bigint>").alias("scope"), null("array<int>").alias("cards"), null("array<double>").alias("vals"), "var_id", null("int").alias("card"), F.col("state").cast("int").alias("state"))
        )
    return rows.groupBy("graph_id").applyInPandas(_solve, OUT)


def bp_serial(g: FactorGraph, evidence: DataFrame | None = None) -> DataFrame:
    """The sequential reference: all graphs in one task, one after another. For small inputs and speedup baselines."""
    return bp_grouped(FactorGraph(g.variables.coalesce(1), g.factors.coalesce(1), g.edges, g.cells), evidence).coalesce(1)
