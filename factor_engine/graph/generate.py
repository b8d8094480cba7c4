"""Skeleton generators: balanced, slim and random trees as rows node, parent, depth, kind ('F' at even depth)."""

from __future__ import annotations

import random

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def tree_depth(node: Column, c: int) -> Column:
    """Depth of a node of a level-order tree with c children each, by at most 64 divisions."""
    start = F.struct(node.cast("bigint").alias("i"), F.lit(0).alias("d"))
    step = lambda acc, _: F.struct(F.when(acc["i"] > 0, F.call_function("div", acc["i"] - 1, F.lit(c).cast("bigint"))).otherwise(F.lit(0).cast("bigint")).alias("i"), (acc["d"] + (acc["i"] > 0).cast("int")).alias("d"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(64)), start, step, lambda acc: acc["d"])


def assign_kinds(skeleton: DataFrame) -> DataFrame:
    return skeleton.withColumn("kind", F.when(F.col("depth") % 2 == 0, "F").otherwise("V"))


def skeleton_balanced(spark: SparkSession, n: int, c: int) -> DataFrame:
    """n nodes in level order, c children per inner node; no iteration over the data."""
    node = F.col("node")
    rows = spark.range(n).select(F.col("id").alias("node"))
    parent = F.when(node > 0, F.call_function("div", node - 1, F.lit(c).cast("bigint")))
    return assign_kinds(rows.select("node", parent.alias("parent"), tree_depth(node, c).alias("depth")))


def chain_length(n: int, b: int) -> int:
    return -(-(n - (2 * b - 1)) // b)


def skeleton_slim(spark: SparkSession, n: int, b: int) -> DataFrame:
    """A binary crown with b leaves (b a power of 2) and a chain below each; n is rounded up to whole chains."""
    crown = 2 * b - 1
    total = crown + b * chain_length(n, b)
    node = F.col("node")
    rows = spark.range(total).select(F.col("id").alias("node"))
    two = F.lit(2).cast("bigint")
    inner = F.when(node > 0, F.call_function("div", node - 1, two))
    below = node - b
    place = F.call_function("div", node - crown, F.lit(b).cast("bigint"))
    depth = F.when(node < crown, tree_depth(node, 2)).otherwise(F.lit(b.bit_length()) + place)
    return assign_kinds(rows.select("node", F.when(node < crown, inner).otherwise(below).alias("parent"), depth.cast("int").alias("depth")))


def grow_tree(n: int, levels: int, c_max: int, seed: int) -> list[tuple[int, int | None, int]]:
    """Depth-first growth, children uniform on 0..c_max, at most `levels` levels; anew if it dies before n nodes."""
    for attempt in range(10_000):
        rng = random.Random(seed * 10_007 + attempt)
        rows: list[tuple[int, int | None, int]] = []
        stack: list[tuple[int | None, int]] = [(None, 0)]
        while stack and len(rows) < n:
            parent, depth = stack.pop()
            me = len(rows)
            rows.append((me, parent, depth))
            if depth < levels - 1:
                stack += [(me, depth + 1)] * rng.randint(0, c_max)
        if len(rows) == n:
            return rows
    raise ValueError(f"no tree of {n} nodes within {levels} levels and {c_max} children")


def skeleton_random(recipes: DataFrame) -> DataFrame:
    """recipes (recipe_id, n, h, c_max, seed) -> recipe_id, node, parent, depth, kind; one group per tree, h counts levels."""

    def grow(pdf: pd.DataFrame) -> pd.DataFrame:
        r = pdf.iloc[0]
        rows = grow_tree(int(r["n"]), int(r["h"]), int(r["c_max"]), int(r["seed"]))
        out = pd.DataFrame(rows, columns=["node", "parent", "depth"]).astype({"parent": "Int64"})
        out.insert(0, "recipe_id", r["recipe_id"])
        return out

    grown = recipes.groupBy("recipe_id").applyInPandas(grow, "recipe_id string, node long, parent long, depth int")
    return assign_kinds(grown)


def skeleton_stats(skeleton: DataFrame, *keys: str) -> DataFrame:
    """n, m (factors), height, mean children of inner nodes, widest level, per keys."""
    inner = skeleton.where("parent is not null").groupBy(*keys).agg(F.count("*").alias("n_children"), F.count_distinct("parent").alias("n_inner"))
    whole = skeleton.groupBy(*keys).agg(F.count("*").alias("n"), F.sum((F.col("kind") == "F").cast("bigint")).alias("m"), F.max("depth").alias("height"))
    wide = skeleton.groupBy(*keys, "depth").count().groupBy(*keys).agg(F.max("count").alias("max_width"))
    if keys:
        return whole.join(inner, list(keys)).join(wide, list(keys)).withColumn("mean_children", F.col("n_children") / F.col("n_inner")).drop("n_children", "n_inner")
    return whole.crossJoin(inner).crossJoin(wide).withColumn("mean_children", F.col("n_children") / F.col("n_inner")).drop("n_children", "n_inner")


def pad_leaves(skeleton: DataFrame, d: int, overflow: str = "reject") -> DataFrame:
    """skeleton with n_children and n_leaves: leaf neighbours that bring each node to degree d.

    Nodes with more than d neighbours: reject raises, nominal and clip give them no leaf (clip is for trees whose children
    were bounded at generation)."""
    kids = skeleton.where("parent is not null").groupBy(F.col("parent").alias("node")).agg(F.count("*").alias("n_children"))
    out = skeleton.join(kids, "node", "left").withColumn("n_children", F.coalesce("n_children", F.lit(0).cast("bigint")))
    need = F.lit(d) - F.col("n_children") - F.col("parent").isNotNull().cast("int")
    if overflow == "reject":
        bad = out.where(need < 0).limit(1).collect()
        if bad:
            raise ValueError(f"node {bad[0]['node']} has more than {d} neighbours")
    return out.withColumn("n_leaves", F.greatest(need, F.lit(0)).cast("bigint"))


def skeleton_graph(padded: DataFrame, r: int, graph_id: int = 0) -> tuple[DataFrame, DataFrame]:
    """variables and scopes of the whole graph of a padded skeleton.

    Skeleton nodes keep their numbers; leaf j of node i gets the number (i + 1) x 2^20 + j, of the other kind. A factor's
    scope: the parent, then children, then leaves, by number."""
    gid = F.lit(graph_id).cast("bigint")
    leaf = F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("n_leaves")))
    leaves = padded.where("n_leaves > 0").select("node", "kind", leaf.alias("j")).select("node", "kind", ((F.col("node") + 1) * (1 << 20) + F.col("j") - 1).alias("leaf"))
    links = padded.where("parent is not null").select(F.when(F.col("kind") == "F", F.col("node")).otherwise(F.col("parent")).alias("factor_id"), F.when(F.col("kind") == "F", F.col("parent")).otherwise(F.col("node")).alias("var_id"))
    links = links.unionByName(leaves.select(F.when(F.col("kind") == "F", F.col("node")).otherwise(F.col("leaf")).alias("factor_id"), F.when(F.col("kind") == "F", F.col("leaf")).otherwise(F.col("node")).alias("var_id")))
    variables = padded.where("kind = 'V'").select(F.col("node").alias("var_id")).unionByName(leaves.where("kind = 'F'").select(F.col("leaf").alias("var_id")))
    scopes = links.groupBy("factor_id").agg(F.array_sort(F.collect_list("var_id")).alias("scope"))
    return variables.select(gid.alias("graph_id"), "var_id", F.lit(r).alias("card")), scopes.select(gid.alias("graph_id"), "factor_id", "scope")
