"""Baselines that treat nodes one after another: parallel inside a node, or over the cells of one table. For few nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..graph.structure import choose_root, orient
from ..model.graph import FactorGraph
from ..sources.io import cut
from .messages import EDGE
from .wavefront import Waves


def _one_by_one(g: FactorGraph, salted: bool) -> tuple[DataFrame, DataFrame]:
    roots = cut(choose_root(g), "roots")
    waves = Waves(g, cut(orient(g, roots), "rooted"), "edge")
    if salted:  # one table over all tasks
        waves.levels.cells = cut(waves.levels.cells.repartition("cell"), "spread-cells")
    order = [tuple(r) for r in waves.levels.edges.select(*EDGE, "child", "depth").collect()]  # one job per node: few nodes by contract
    for upward in (True, False):
        todo: dict[tuple, list[tuple]] = {}
        for gid, f, v, child, depth in order:
            sender = child if upward else ("V" if child == "F" else "F")
            todo.setdefault((-depth if upward else depth, gid, sender, f if sender == "F" else v), []).append((gid, f, v))
        for (depth, _, sender, _), targets in sorted(todo.items()):
            t = g.edges.sparkSession.createDataFrame(targets, "graph_id long, factor_id long, var_id long")
            waves.messages.add(waves.wave(abs(depth), upward, sender, t), "up" if upward else "down", abs(depth))
    return waves.messages.all(), roots


def bp_node_parallel(g: FactorGraph) -> tuple[DataFrame, DataFrame]:
    """A job per node, parallel over the node's messages."""
    return _one_by_one(g, False)


def bp_cell_parallel(g: FactorGraph) -> tuple[DataFrame, DataFrame]:
    """A job per node, its table spread over all tasks cell by cell."""
    return _one_by_one(g, True)


def node_parallel_time(tasks: DataFrame, workers: DataFrame, sigma: float) -> DataFrame:
    """Model: sum over tasks of ceil(units / P) x unit cost + sigma. tasks: weight, units; workers: workers."""
    t = tasks.groupBy("weight", "units").agg(F.count("*").alias("n")).crossJoin(F.broadcast(workers))  # few kinds: sums that don't drift
    return t.groupBy("workers").agg(F.sum(F.col("n") * (F.ceil(F.col("units") / F.col("workers")) * (F.col("weight") / F.col("units")) + sigma)).alias("t_node"))


def cell_parallel_time(tasks: DataFrame, workers: DataFrame, sigma: float, kappa: float) -> DataFrame:
    """Model: sum over tasks of weight / P + log2(P) x states x kappa + sigma. tasks: weight, states."""
    t = tasks.groupBy("weight", "states").agg(F.count("*").alias("n")).crossJoin(F.broadcast(workers))
    return t.groupBy("workers").agg(F.sum(F.col("n") * (F.col("weight") / F.col("workers") + F.log2(F.col("workers").cast("double")) * F.col("states") * kappa + sigma)).alias("t_cell"))


def speedup(times: DataFrame, value: str, keys: list[str]) -> DataFrame:
    """times with speedup = time at one worker / time, per keys."""
    w = Window.partitionBy(*keys)
    return times.withColumn("speedup", F.max(F.when(F.col("workers") == 1, F.col(value))).over(w) / F.col(value))
