"""Connected components of an edge table: few edges in one task, many by alternating large and small stars; nothing is
gathered on the driver."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import materialise

IN_TASK = 250_000  # edges of a graph that one task solves: 4 MB


def connected(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct nodes of the edges a[i] - b[i] and the smallest node of each one's component."""
    node, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = place[: len(a)], place[len(a) :]
    root = np.arange(len(node))
    while True:
        x, y = root[u], root[v]
        apart = x != y
        if not apart.any():
            return node, node[root]
        u, v = u[apart], v[apart]
        np.minimum.at(root, np.maximum(x, y)[apart], np.minimum(x, y)[apart])
        while not np.array_equal(up := root[root], root):
            root = up


def _solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [(x.column("a").to_numpy(), x.column("b").to_numpy()) for x in batches if x.num_rows]
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in connected(*map(np.concatenate, zip(*held, strict=True)))], names=["node", "component"])


def _stars(edges: DataFrame, larger: bool) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))) if larger else edges
    least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("least"))
    linked = both.join(least, "a")
    if larger:
        return linked.where("b > a").select(F.col("b").alias("a"), F.col("least").alias("b")).where("a != b").distinct()
    moved = linked.select(F.col("b").alias("a"), F.col("least").alias("b"))
    return moved.unionByName(least.select("a", F.col("least").alias("b"))).where("a != b").distinct()


def components(edges: DataFrame, in_task: int = IN_TASK) -> DataFrame:
    """edges (a, b) of longs -> (node, component), component = smallest node; nodes without an edge don't appear.

    The edges are written first, so whatever makes them is planned and run once. Up to in_task of them are solved by one
    task. Beyond that stars run in rounds: each halves the height of what is left, so few are needed; the stop test
    compares a count and a sum of hashes of all edges. A round is a dozen stages, whose tasks, plans and statistics the
    driver keeps, however few edges there are."""
    now = materialise(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a != b").distinct(), "edges")
    if now.count() <= in_task:
        return materialise(now.coalesce(1).mapInArrow(_solve, "node long, component long"), "components")
    seen = None
    while True:
        now = materialise(_stars(_stars(now, True), False), "stars")
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark == seen:
            return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
        seen = mark
