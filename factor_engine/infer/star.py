"""Stars: one class variable with many leaf factors; a single aggregation, no waves."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def bp_star(features: DataFrame, tables: DataFrame, prior: DataFrame, keys: list[str]) -> DataFrame:
    """Posterior of the class of each item: keys, class, p.

    features: keys, feature, value (one row per observed leaf); tables: feature, value, class, weight; prior: class,
    weight. The tables are joined on (feature, value); logs are summed per item and class and normalised once."""
    hits = features.join(tables.select("feature", "value", "class", F.log("weight").alias("lw")), ["feature", "value"])
    summed = hits.groupBy(*keys, "class").agg(F.sum("lw").alias("lw"))
    scored = summed.join(F.broadcast(prior.select("class", F.log("weight").alias("lp"))), "class").withColumn("s", F.col("lw") + F.col("lp"))
    w = Window.partitionBy(*keys)
    weight = F.exp(F.col("s") - F.max("s").over(w))
    return scored.withColumn("weight", weight).withColumn("p", F.col("weight") / F.sum("weight").over(w)).select(*keys, "class", "p")
