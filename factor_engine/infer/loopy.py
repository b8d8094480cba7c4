"""Synchronous propagation on any graph; on trees it reaches the exact answer after as many rounds as the diameter."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import FactorGraph
from ..sources.io import clustered, cut
from .marginals import variable_marginals
from .messages import EDGE, factor_wave, variable_wave


@dataclass
class LoopyResult:
    marginals: DataFrame
    messages: DataFrame
    trace: list[tuple[int, float]]


def start_messages(g: FactorGraph) -> DataFrame:
    flat = g.edges.select(*EDGE, "card", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("card").cast("bigint") - 1)).alias("state"))
    both = flat.withColumn("dir", F.explode(F.array(F.lit("FV"), F.lit("VF"))))
    return both.select(*EDGE, "dir", "state", (1.0 / F.col("card")).alias("p"), F.lit(0.0).alias("logz"))


def bp_loopy(g: FactorGraph, tol: float = 1e-9, max_iter: int = 50, damping: float = 0.0) -> LoopyResult:
    """All messages anew from the last round's, until none changes by tol or more. The driver sees one number a round.

    damping mixes that share of the last round into the new messages. Results on cyclic graphs are approximate."""
    # Written once, bucketed by factor: a round moves messages only.
    factor = ["graph_id", "factor_id"]
    g = FactorGraph(cut(g.variables, "variables"), clustered(g.factors, factor, "factors"), clustered(g.edges, factor, "edges"), clustered(g.cells, factor, "cells"))
    edges = g.edges.select(*EDGE, "pos", "card")
    now, trace = cut(start_messages(g), "loopy"), []
    for i in range(1, max_iter + 1):
        new = factor_wave(g, edges, now.where("dir = 'VF'")).unionByName(variable_wave(g, edges, now.where("dir = 'FV'")))
        old = now.select(*EDGE, "dir", "state", F.col("p").alias("old"))
        mixed = new.join(old, [*EDGE, "dir", "state"]).withColumn("p", F.col("p") * (1 - damping) + F.col("old") * damping)
        held = cut(mixed.withColumn("delta", F.abs(F.col("p") - F.col("old"))), "loopy")
        now = held.select(*EDGE, "dir", "state", "p", F.lit(0.0).alias("logz"))
        delta = held.agg(F.max("delta")).first()[0] or 0.0
        trace.append((i, delta))
        if delta < tol:
            break
    return LoopyResult(variable_marginals(g, now), now, trace)


def trace_frame(result: LoopyResult, spark) -> DataFrame:
    return spark.createDataFrame(result.trace, "iteration int, max_delta double")
