"""Propagation on foreign-key forests: one aggregation per level upwards, one join per level downwards, one Spark plan."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.logs import lse, minus, only, plus, softmax, through


@dataclass
class Level:
    """rows: key, parent (key one level up), state (observed, else null), ll (array of log weights of its own, null: none).
    table[i][j]: weight of parent state i and own state j."""

    rows: DataFrame
    table: list[list[float]]


def sum_vectors(column: str, size: int) -> list[Column]:
    return [F.sum(F.get(column, F.lit(k))).alias(f"v{k}") for k in range(size)]


def upward(levels: list[Level]) -> list[DataFrame]:
    """For each level, deepest first in `levels`: key, parent, state, ll (log product from below, own evidence in), up (message to the parent)."""
    out, below, size = [], None, 0
    for level in levels:
        rows, size = level.rows, len(level.table[0])
        if below is not None:
            rows = rows.join(below.withColumnRenamed("parent", "key"), "key", "left")
            rows = rows.withColumn("ll", F.when(F.col("from_below").isNull(), F.col("ll")).when(F.col("ll").isNull(), F.col("from_below")).otherwise(plus(F.col("ll"), F.col("from_below")))).drop("from_below")
        rows = rows.withColumn("ll", F.coalesce("ll", F.array(*[F.lit(0.0)] * size)))
        rows = rows.withColumn("ll", only(F.col("ll"), F.col("state")))
        rows = rows.withColumn("up", through(level.table, F.col("ll")))
        out.append(rows.select("key", "parent", "state", "ll", "up"))
        above = len(level.table)
        summed = rows.groupBy("parent").agg(*sum_vectors("up", above))
        below = summed.select("parent", F.array(*[f"v{k}" for k in range(above)]).alias("from_below"))
    out.append(below.withColumnRenamed("parent", "key"))
    return out


def beliefs(levels: list[Level], prior: list[float]) -> list[DataFrame]:
    """Log beliefs per level, root first: key, state, b (log, up to a constant), for roots also loglik."""
    import math

    ups = upward(levels)
    logs = F.array(*[F.lit(math.log(x)) for x in prior])
    out = [ups[-1].select("key", F.lit(None).cast("int").alias("state"), plus(F.col("from_below"), logs).alias("b")).withColumn("loglik", lse(F.col("b")))]
    for level, rows in zip(reversed(levels), reversed(ups[:-1]), strict=True):
        parent = out[-1].select(F.col("key").alias("parent"), F.col("b").alias("parent_b"))
        joined = rows.join(parent, "parent")
        transposed = [list(c) for c in zip(*level.table, strict=True)]
        own = plus(F.col("ll"), through(transposed, minus(F.col("parent_b"), F.col("up"))))
        out.append(joined.select("key", "state", own.alias("b")))
    return out


def posterior_rows(belief: DataFrame, key: str, hidden_only: bool = True) -> DataFrame:
    rows = belief.where("state is null") if hidden_only else belief
    flat = rows.select(F.col("key").alias(key), F.posexplode(softmax(F.col("b"))).alias("state", "p"))
    return flat.select(key, "state", F.round("p", 6).alias("p"))
