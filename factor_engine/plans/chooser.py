"""Which plan runs a graph, with the reason."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from ..model.graph import FactorGraph


@dataclass(frozen=True)
class GraphStats:
    n_graphs: int
    largest_graph_cells: int
    largest_table: int
    height: int | None = None
    mean_children: float | None = None
    acyclic: bool = True
    hierarchy: bool = False


@dataclass(frozen=True)
class Choice:
    plan: str
    reason: str


def choose_plan(s: GraphStats, task_cells: int = 50_000_000, block_cells: int = 1 << 16) -> Choice:
    """grouped, hierarchy, contract, hybrid, wavefront or loopy."""
    if not s.acyclic:
        return Choice("loopy", "the graph has a cycle; results are approximate")
    if s.hierarchy:
        return Choice("hierarchy", "declared foreign-key levels: one plan without rounds")
    if s.largest_graph_cells <= task_cells:
        return Choice("grouped", f"every graph fits a task ({s.largest_graph_cells} cells)")
    if s.height is not None and s.mean_children is not None and s.mean_children < 1.5 and s.height > 64:
        return Choice("contract", f"chains of height {s.height}: logarithmic rounds instead of one per level")
    if s.largest_table > block_cells:
        return Choice("hybrid", f"tables of up to {s.largest_table} cells beside small ones")
    return Choice("wavefront", "one large tree of small tables")


def graph_stats(g: FactorGraph, acyclic: bool = True) -> GraphStats:
    per = g.factors.groupBy("graph_id").agg(F.sum("n_cells").alias("cells"), F.max("n_cells").alias("table"))
    row = per.agg(F.count("*").alias("n"), F.max("cells").alias("cells"), F.max("table").alias("table")).first()
    return GraphStats(row["n"], row["cells"] or 0, row["table"] or 0, acyclic=acyclic)
