"""Marginals and the partition constant from messages."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import FactorGraph
from ..model.tables import log_product, normalise, normalise_logs
from .messages import _times, box_of, inbox_by_factor


def variable_marginals(g: FactorGraph, messages: DataFrame) -> DataFrame:
    """graph_id, var_id, state, p; a variable without factors is uniform. A null p marks evidence of probability 0."""
    inbox = messages.where("dir = 'FV'").groupBy("graph_id", "var_id", "state").agg(*log_product("p"))
    every = g.variables.select("graph_id", "var_id", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("card").cast("bigint") - 1)).alias("state"))
    rows = every.join(inbox, ["graph_id", "var_id", "state"], "left").withColumn("lp", F.coalesce("lp", F.lit(0.0))).withColumn("nz", F.coalesce("nz", F.lit(0).cast("bigint")))
    return normalise_logs(rows, ["graph_id", "var_id"], "lp", "nz").select("graph_id", "var_id", "state", "p")


def _placed(g: FactorGraph, inbox: DataFrame) -> DataFrame:
    """The inboxes with their factors' cards and strides, vectors by position."""
    rows = inbox.join(g.factors.select("graph_id", "factor_id", "scope", "cards", "strides"), ["graph_id", "factor_id"])
    return rows.withColumn("box", box_of(F.col("by_var"), F.col("scope"))).drop("by_var", "scope")


def factor_marginals(g: FactorGraph, messages: DataFrame) -> DataFrame:
    """graph_id, factor_id, cell, p over the cells that are not 0."""
    box = inbox_by_factor(messages.where("dir = 'VF'"))
    rows = g.cells.join(_placed(g, box), ["graph_id", "factor_id"])
    value = _times(F.col("value"), F.col("box"), F.col("cards"), F.col("strides"), F.col("cell"), None)
    return normalise(rows.withColumn("value", value), ["graph_id", "factor_id"]).select("graph_id", "factor_id", "cell", "p")


def log_partition(g: FactorGraph, messages: DataFrame, roots: DataFrame) -> DataFrame:
    """graph_id, logz: the roots' sums and the constants that the messages to them carry, over all components."""
    up = messages.select("graph_id", "factor_id", "var_id", "dir", "state", "p", "logz")
    f_root = roots.where("kind = 'F'").select("graph_id", F.col("id").alias("factor_id"))
    box = inbox_by_factor(up.where("dir = 'VF'").join(f_root, ["graph_id", "factor_id"]))
    cells = g.cells.join(f_root, ["graph_id", "factor_id"]).join(_placed(g, box), ["graph_id", "factor_id"])
    value = _times(F.col("value"), F.col("box"), F.col("cards"), F.col("strides"), F.col("cell"), None)
    at_f = cells.groupBy("graph_id", "factor_id").agg((F.log(F.sum(value)) + F.max("logz")).alias("logz"))
    v_root = roots.where("kind = 'V'").select("graph_id", F.col("id").alias("var_id")).join(g.variables.select("graph_id", "var_id", "card"), ["graph_id", "var_id"])
    inbox = up.where("dir = 'FV'").groupBy("graph_id", "var_id", "state").agg(*log_product("p"), F.sum("logz").alias("sent"))
    at_v = v_root.join(normalise_logs(inbox, ["graph_id", "var_id"], "lp", "nz"), ["graph_id", "var_id"], "left").groupBy("graph_id", "var_id")
    at_v = at_v.agg(F.coalesce(F.max("logz") + F.max("sent"), F.log(F.max("card"))).alias("logz"))
    both = at_f.select("graph_id", "logz").unionByName(at_v.select("graph_id", "logz"))
    return both.groupBy("graph_id").agg(F.sum("logz").alias("logz"))
