"""SQL surface: a table function for skeletons, and views of a graph's tables."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .graph.generate import chain_length, grow_tree
from .model.graph import FactorGraph


@udtf(returnType="node: bigint, parent: bigint, depth: int, kind: string")
class Skeleton:
    """skeleton('balanced', n, c), skeleton('slim', n, b) or skeleton('random', n, c_max): a tree's rows."""

    def eval(self, family: str, n: int, p: int):
        if family == "random":
            rows = grow_tree(n, 15, p, 0)
        elif family == "balanced":
            rows, depth = [], {}
            for i in range(n):
                parent = (i - 1) // p if i else None
                depth[i] = depth[parent] + 1 if i else 0
                rows.append((i, parent, depth[i]))
        else:
            rows, depth = [], {}
            for i in range(2 * p - 1 + p * chain_length(n, p)):
                parent = None if not i else (i - 1) // 2 if i < 2 * p - 1 else i - p
                depth[i] = depth[parent] + 1 if i else 0
                rows.append((i, parent, depth[i]))
        for node, parent, d in rows:
            yield node, parent, d, "F" if d % 2 == 0 else "V"


def register(spark: SparkSession) -> None:
    spark.udtf.register("skeleton", Skeleton)


def register_graph(g: FactorGraph, prefix: str = "graph") -> None:
    """Temporary views <prefix>_variables, _factors, _edges and _cells."""
    for name in ("variables", "factors", "edges", "cells"):
        getattr(g, name).createOrReplaceTempView(f"{prefix}_{name}")
