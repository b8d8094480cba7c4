"""Operations on potential tables and messages in long form."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.radix import state_at


def table_product(a: DataFrame, b: DataFrame, shared: list[str], value: str = "value") -> DataFrame:
    """Product of two tables whose columns are states plus `value`; joined on graph_id and the shared states.

    Disjoint scopes still join on graph_id, never across graphs."""
    right = b.withColumnRenamed(value, "_other")
    return a.join(right, ["graph_id", *shared]).withColumn(value, F.col(value) * F.col("_other")).drop("_other")


def absorb_message(cells: DataFrame, edge: DataFrame, message: DataFrame) -> DataFrame:
    """cells times the message along one edge per factor: edge (graph_id, factor_id, var_id, stride, card), message (graph_id, var_id, state, p)."""
    with_state = cells.join(edge, ["graph_id", "factor_id"]).withColumn("state", state_at(F.col("cell"), F.col("stride"), F.col("card")))
    out = with_state.join(message.select("graph_id", "var_id", "state", "p"), ["graph_id", "var_id", "state"])
    return out.select("graph_id", "factor_id", "cell", (F.col("value") * F.col("p")).alias("value")).where("value != 0")


def marginalise(cells: DataFrame, edges: DataFrame) -> DataFrame:
    """Sums of each factor's cells by the state of each given edge: graph_id, factor_id, var_id, state, value."""
    out = cells.join(edges.select("graph_id", "factor_id", "var_id", "stride", "card"), ["graph_id", "factor_id"])
    return out.groupBy("graph_id", "factor_id", "var_id", state_at(F.col("cell"), F.col("stride"), F.col("card")).alias("state")).agg(F.sum("value").alias("value"))


def normalise(df: DataFrame, keys: list[str], value: str = "value", out: str = "p") -> DataFrame:
    """value by its sum over keys, and the sum's logarithm as logz. A sum of 0 gives null: evidence that contradicts itself."""
    total = F.sum(value).over(Window.partitionBy(*keys))
    return df.withColumn("logz", F.when(total > 0, F.log(total))).withColumn(out, F.when(total > 0, F.col(value) / total))


def normalise_logs(df: DataFrame, keys: list[str], log: str, zeros: str, out: str = "p") -> DataFrame:
    """As normalise, for values given as the logarithm of their factors that aren't 0 and the number of those that are.

    Logs are shifted by the group's largest before they are raised, so no number of factors underflows."""
    w = Window.partitionBy(*keys)
    held = F.when(F.col(zeros) == 0, F.col(log))
    top = F.max(held).over(w)
    value = F.coalesce(F.exp(held - top), F.lit(0.0))
    total = F.sum(value).over(w)
    return df.withColumn("logz", F.log(total) + top).withColumn(out, F.when(top.isNotNull(), value / total))


def leave_one_out(df: DataFrame, keys: list[str], value: str = "p", out: str = "others") -> DataFrame:
    """Product of the other rows' values in each group of keys, zeros counted apart, so no division by 0."""
    w = Window.partitionBy(*keys)
    zero = (F.col(value) == 0).cast("int")
    log = F.when(F.col(value) > 0, F.log(value)).otherwise(0.0)
    return df.withColumn(out, F.when(F.sum(zero).over(w) - zero > 0, 0.0).otherwise(F.exp(F.sum(log).over(w) - log)))


def divide_message(belief: Column, message: Column) -> Column:
    return belief / F.nullif(message, F.lit(0.0))


def product_agg(value: str) -> Column:
    """Product of a group, by logs with a zero guard; combines on the map side."""
    return F.when(F.sum((F.col(value) == 0).cast("int")) > 0, 0.0).otherwise(F.exp(F.sum(F.when(F.col(value) > 0, F.log(value)).otherwise(0.0))))


def log_product(value: str) -> list[Column]:
    """A group's product for normalise_logs: lp, the sum of logs, and nz, the number of zeros; both combine on the map side."""
    zero = (F.col(value) == 0).cast("int")
    return [F.sum(F.when(F.col(value) > 0, F.log(value)).otherwise(0.0)).alias("lp"), F.sum(zero).alias("nz")]


def logsumexp_agg(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    """log of the sum of exponentials per group, shifted by the group's maximum."""
    top = df.withColumn("_top", F.max(value).over(Window.partitionBy(*keys)))
    return top.groupBy(*keys).agg((F.max("_top") + F.log(F.sum(F.exp(F.col(value) - F.col("_top"))))).alias("logsumexp"))


def logsumexp_udf():
    """The same as a grouped-aggregate function, for use beside other aggregates; needs a session."""

    def logsumexp(values: pd.Series) -> float:
        top = values.max()
        return float(top + np.log(np.exp(values - top).sum()))

    return F.pandas_udf(logsumexp, "double")


def entropy(p: Column) -> Column:
    return F.when(p > 0, -p * F.log(p)).otherwise(0.0)
