"""Dependency graphs of inference tasks: per node, and per message."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WEIGHT = "decimal(38,0)"


def power(r: int, d: int) -> Column:
    """r^d exactly."""
    return F.lit(str(r**d)).cast(WEIGHT)


def task_weight(kind: Column, d: int, r: int) -> Column:
    """Weights of the four task kinds: UF d r^d, UV d r d, DF d^2 r^d, DV d^2 r d."""
    exact = {"UF": d * r**d, "UV": d * r * d, "DF": d * d * r**d, "DV": d * d * r * d}
    out = F.lit(None).cast(WEIGHT)
    for name, value in exact.items():
        out = F.when(kind == name, F.lit(str(value)).cast(WEIGHT)).otherwise(out)
    return out


def task_weight_exact(kind: Column, cards: Column) -> Column:
    """The same with a node's own degree and the product of its cardinalities in place of the bounds."""
    d = F.size(cards).cast(WEIGHT)
    table = F.aggregate(cards, F.lit("1").cast(WEIGHT), lambda a, c: (a * c).cast(WEIGHT))
    most = F.array_max(cards).cast(WEIGHT)
    up, down = (d * F.when(kind.endswith("F"), table).otherwise(most * d)).cast(WEIGHT), (d * d * F.when(kind.endswith("F"), table).otherwise(most * d)).cast(WEIGHT)
    return F.when(kind.startswith("U"), up).otherwise(down)


def message_cost(direction: Column, d: int, r: int) -> Column:
    """Serial cost of one message: d r^d from a factor ('FV'), d r from a variable ('VF')."""
    return F.when(direction == "FV", F.lit(str(d * r**d)).cast(WEIGHT)).when(direction == "VF", F.lit(str(d * r)).cast(WEIGHT))


def overall_complexity(m: Column, d: int, r: int) -> Column:
    """m d^2 r^d."""
    return (m.cast(WEIGHT) * F.lit(str(d * d * r**d)).cast(WEIGHT)).cast(WEIGHT)


def data_bytes(m: Column, d: int, r: int) -> Column:
    return (m.cast(WEIGHT) * F.lit(str(8 * r**d)).cast(WEIGHT)).cast(WEIGHT)


def node_tasks(skeleton: DataFrame, d: int, r: int, *keys: str) -> DataFrame:
    """One upward task per node but the root (2 node), one downward task per node (2 node + 1): keys, task_id, kind, node, weight."""
    up = skeleton.where("parent is not null").select(*keys, (F.col("node") * 2).alias("task_id"), F.concat(F.lit("U"), "kind").alias("kind"), "node", "depth")
    down = skeleton.select(*keys, (F.col("node") * 2 + 1).alias("task_id"), F.concat(F.lit("D"), "kind").alias("kind"), "node", "depth")
    return up.unionByName(down).withColumn("weight", task_weight(F.col("kind"), d, r))


def node_dependencies(skeleton: DataFrame, *keys: str) -> DataFrame:
    """src_task, dst_task: child's upward to parent's upward, or to the root's downward; parent's downward to child's."""
    has_parent = skeleton.where("parent is not null").select(*keys, "node", "parent")
    root = skeleton.where("parent is null").select(*keys, F.col("node").alias("root"))
    joined = has_parent.join(F.broadcast(root), list(keys)) if keys else has_parent.crossJoin(F.broadcast(root))
    up = joined.select(*keys, (F.col("node") * 2).alias("src_task"), (F.col("parent") * 2 + (F.col("parent") == F.col("root")).cast("int")).alias("dst_task"))
    down = has_parent.select(*keys, (F.col("parent") * 2 + 1).alias("src_task"), (F.col("node") * 2 + 1).alias("dst_task"))
    return up.unionByName(down)


def edge_tasks(skeleton: DataFrame, d: int, r: int, leaf_targets: DataFrame | None = None) -> DataFrame:
    """One task per directed skeleton edge: up messages 3 node, down messages 3 node + 1 (node: the lower end).

    With leaf_targets (node, kind, n_leaves: a padded skeleton) also one task per leaf-directed message, numbered
    -(node x 2^20 + j + 1). A message costs d r^d from a factor and d^2 r from a variable."""
    has_parent = skeleton.where("parent is not null")
    up = has_parent.select((F.col("node") * 3).alias("task_id"), F.concat(F.lit("U"), "kind").alias("kind"), "node")
    other = F.when(F.col("kind") == "F", "V").otherwise("F")
    down = has_parent.select((F.col("node") * 3 + 1).alias("task_id"), F.concat(F.lit("D"), other).alias("kind"), "node")
    out = up.unionByName(down)
    if leaf_targets is not None:
        j = F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("n_leaves")))
        flat = leaf_targets.where("n_leaves > 0").select("node", "kind", j.alias("j"))
        out = out.unionByName(flat.select((-(F.col("node") * (1 << 20) + F.col("j"))).alias("task_id"), F.concat(F.lit("D"), "kind").alias("kind"), "node"))
    sender = F.substring("kind", 2, 1)
    return out.withColumn("weight", F.when(sender == "F", F.lit(str(d * r**d)).cast(WEIGHT)).otherwise(F.lit(str(d * d * r)).cast(WEIGHT)))


def edge_dependencies(skeleton: DataFrame, most: int = 50_000_000) -> DataFrame:
    """src_task, dst_task of edge_tasks. Downward messages wait for their siblings' upward ones: the sum of squared
    children, which must not exceed `most`. Propagation itself never builds these rows."""
    kids = skeleton.where("parent is not null").select("node", "parent")
    squares = kids.groupBy("parent").count().agg(F.sum(F.col("count") * F.col("count"))).first()[0] or 0
    if squares > most:
        raise ValueError(f"{squares} sibling dependencies, more than {most}")
    lower = kids.select(F.col("node").alias("child"), F.col("parent").alias("node"))
    up = kids.join(lower, "node").select((F.col("child") * 3).alias("src_task"), (F.col("node") * 3).alias("dst_task"))
    down = kids.join(lower, "node").select((F.col("node") * 3 + 1).alias("src_task"), (F.col("child") * 3 + 1).alias("dst_task"))
    sibling = kids.select(F.col("node").alias("sibling"), "parent")
    across = kids.join(sibling, "parent").where("node != sibling").select((F.col("sibling") * 3).alias("src_task"), (F.col("node") * 3 + 1).alias("dst_task"))
    return up.unionByName(down).unionByName(across)


def task_table(tasks: DataFrame, dependencies: DataFrame, *keys: str) -> DataFrame:
    """tasks with dep_degree and successors (sorted)."""
    degree = dependencies.groupBy(*keys, F.col("dst_task").alias("task_id")).agg(F.count("*").alias("dep_degree"))
    after = dependencies.groupBy(*keys, F.col("src_task").alias("task_id")).agg(F.array_sort(F.collect_list("dst_task")).alias("successors"))
    on = [*keys, "task_id"]
    out = tasks.join(degree, on, "left").join(after, on, "left")
    return out.withColumn("dep_degree", F.coalesce("dep_degree", F.lit(0).cast("bigint"))).withColumn("successors", F.coalesce("successors", F.array().cast("array<bigint>")))


def split_or_group(tasks: DataFrame, big: int, small: int) -> DataFrame:
    """tasks with route: split (over `big`), group (under `small`) or whole."""
    w = F.col("weight")
    return tasks.withColumn("route", F.when(w > big, "split").when(w < small, "group").otherwise("whole"))
