"""One wave of messages in Spark: factors to variables and variables to factors.

Messages are rows graph_id, factor_id, var_id, dir ('FV' or 'VF'), state, p, logz; p sums to 1 over the states.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.radix import state_at
from ..model.graph import FactorGraph
from ..model.tables import normalise, normalise_logs

EDGE = ["graph_id", "factor_id", "var_id"]
MESSAGE = [*EDGE, "dir", "state", "p", "logz"]


def _times(value: Column, box: Column, cards: Column, strides: Column, cell: Column, skip: Column | None) -> Column:
    """value times every message in box (position -> vector) at the cell's states, but for position `skip`."""
    places = F.sequence(F.lit(0), F.size(cards) - 1)

    def step(acc: Column, k: Column) -> Column:
        at = state_at(cell, F.get(strides, k), F.get(cards, k))
        m = F.coalesce(F.get(F.try_element_at(box, k), at.cast("int")), F.lit(1.0))
        return acc * (m if skip is None else F.when(k == skip, F.lit(1.0)).otherwise(m))

    return F.aggregate(places, value.cast("double"), step)


def inbox_by_factor(messages: DataFrame) -> DataFrame:
    """graph_id, factor_id, by_var (variable -> vector), logz (sum over the messages)."""
    vectors = messages.groupBy(*EDGE).agg(F.transform(F.array_sort(F.collect_list(F.struct("state", "p"))), lambda x: x["p"]).alias("vals"), F.max("logz").alias("logz"))
    return vectors.groupBy("graph_id", "factor_id").agg(F.map_from_entries(F.collect_list(F.struct("var_id", "vals"))).alias("by_var"), F.sum("logz").alias("logz"))


def box_of(by_var: Column, scope: Column) -> Column:
    """The vectors by position in the scope (position -> vector); a null map gives an empty one."""
    placed = F.transform(scope, lambda v, k: F.struct(k.alias("k"), F.try_element_at(by_var, v).alias("vals")))
    none = F.map_from_arrays(F.array().cast("array<int>"), F.array().cast("array<array<double>>"))
    return F.when(by_var.isNull(), none).otherwise(F.map_from_entries(F.filter(placed, lambda x: x["vals"].isNotNull())))


def with_columns_of(targets: DataFrame, edges: DataFrame, *names: str) -> DataFrame:
    """targets with the named columns of their edges, joined only if some is missing."""
    if all(n in targets.columns for n in names):
        return targets.select(*EDGE, *names)
    return targets.select(*EDGE).join(edges.select(*EDGE, *names), EDGE)


def factor_wave(g: FactorGraph, targets: DataFrame, inbox: DataFrame, granularity: str = "edge") -> DataFrame:
    """Messages from factors along `targets` (EDGE columns), given messages to those factors. The cells move once at most.

    edge: one product per target without its own message. node: one product per cell with all messages, from which the
    target's own is divided out; where it is 0 the product is taken without it."""
    targets = with_columns_of(targets, g.edges, "pos", "card")
    t = targets.groupBy("graph_id", "factor_id").agg(F.collect_list(F.struct("var_id", "pos")).alias("targets"))
    work = t.join(inbox_by_factor(inbox), ["graph_id", "factor_id"], "left").join(g.factors.select("graph_id", "factor_id", "scope", "cards", "strides"), ["graph_id", "factor_id"])
    work = work.withColumn("box", box_of(F.col("by_var"), F.col("scope"))).withColumn("logz", F.coalesce("logz", F.lit(0.0))).drop("by_var", "scope")
    rows = g.cells.join(work, ["graph_id", "factor_id"])
    args = (F.col("box"), F.col("cards"), F.col("strides"), F.col("cell"))
    if granularity == "node":
        rows = rows.withColumn("full", _times(F.col("value"), *args, None))
    rows = rows.withColumn("t", F.explode("targets"))
    state = state_at(F.col("cell"), F.get("strides", F.col("t.pos")), F.get("cards", F.col("t.pos")))
    without = _times(F.col("value"), *args, F.col("t.pos"))
    if granularity == "node":
        own = F.coalesce(F.get(F.try_element_at("box", F.col("t.pos")), state.cast("int")), F.lit(1.0))
        without = F.when(own > 0, F.col("full") / own).otherwise(without)
    summed = rows.groupBy("graph_id", "factor_id", F.col("t.var_id").alias("var_id"), F.col("t.pos").alias("pos"), state.alias("state")).agg(F.sum(without).alias("value"), F.max("logz").alias("inner_logz"))
    # Cells left out are zeros: give every state of the target a row.
    every = targets.select(*EDGE, F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("card").cast("bigint") - 1)).alias("state"))
    filled = every.join(summed.drop("pos"), [*EDGE, "state"], "left").withColumn("value", F.coalesce("value", F.lit(0.0)))
    done = normalise(filled, EDGE)
    inner = F.max("inner_logz").over(Window.partitionBy(*EDGE))
    return done.withColumn("logz", F.col("logz") + F.coalesce(inner, F.lit(0.0))).select(*EDGE, F.lit("FV").alias("dir"), "state", "p", "logz")


def variable_wave(g: FactorGraph, targets: DataFrame, inbox: DataFrame) -> DataFrame:
    """Messages from variables along `targets`, given messages to those variables: products without the target's own.

    Aggregates only: per variable and state the sum of logs and the number of zeros, both combined on the map side."""
    zero = (F.col("p") == 0).cast("int")
    log = F.when(F.col("p") > 0, F.log("p")).otherwise(0.0)
    totals = inbox.groupBy("graph_id", "var_id", "state").agg(F.sum(log).alias("lp"), F.sum(zero).alias("nz"), F.sum("logz").alias("all_logz"))
    own = inbox.select(*EDGE, "state", log.alias("own_lp"), zero.alias("own_nz"), F.col("logz").alias("own_logz"))
    every = with_columns_of(targets, g.edges, "card").select(*EDGE, F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("card").cast("bigint") - 1)).alias("state"))
    rows = every.join(totals, ["graph_id", "var_id", "state"], "left").join(own, [*EDGE, "state"], "left").na.fill(0, ["nz", "own_nz"]).na.fill(0.0, ["lp", "own_lp", "all_logz", "own_logz"])
    others = rows.withColumn("lp", F.col("lp") - F.col("own_lp")).withColumn("nz", F.col("nz") - F.col("own_nz"))
    done = normalise_logs(others, EDGE, "lp", "nz")
    return done.select(*EDGE, F.lit("VF").alias("dir"), "state", "p", (F.col("logz") + F.col("all_logz") - F.col("own_logz")).alias("logz"))


def leaf_messages(g: FactorGraph) -> DataFrame:
    """What leaves send without computing: a unary factor its table, a variable of degree 1 ones."""
    fdeg = g.edges.groupBy("graph_id", "factor_id").count().where("count = 1").select("graph_id", "factor_id")
    vdeg = g.edges.groupBy("graph_id", "var_id").count().where("count = 1").select("graph_id", "var_id")
    nothing = g.edges.limit(0).select(*EDGE, F.lit("").alias("dir"), F.lit(0).cast("bigint").alias("state"), F.lit(0.0).alias("p"), F.lit(0.0).alias("logz"))
    from_factors = factor_wave(g, g.edges.join(fdeg, ["graph_id", "factor_id"]).select(*EDGE), nothing)
    return from_factors.unionByName(variable_wave(g, g.edges.join(vdeg, ["graph_id", "var_id"]).select(*EDGE), nothing))
