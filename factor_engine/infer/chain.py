"""Chains: forward-backward per key, and contraction of long chains in logarithmically many rounds."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.radix import state_at
from ..graph.structure import orient
from ..model.graph import FactorGraph
from ..model.tables import product_agg
from ..sources.io import cut
from .kernels import chain_posteriors

OUT = "filtered array<double>, smoothed array<double>, loglik double"


def bp_chain(df: DataFrame, key: str, order: str, emission: str, prior: list[float], transition: list[list[float]], id_column: str) -> DataFrame:
    """Per row of df its filtered and smoothed state probabilities, per key the log-likelihood. One shuffle by key.

    emission: array<double> column of one value per state. Rows of a key follow `order`; ties follow id_column."""
    p, t = np.array(prior, float), np.array(transition, float)

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values([order, id_column])
        ahead, smooth, total = chain_posteriors(p, t, np.stack(pdf[emission].to_numpy()))
        return pd.DataFrame({key: pdf[key], id_column: pdf[id_column], "filtered": list(ahead), "smoothed": list(smooth), "loglik": total})

    types = dict(df.dtypes)
    return df.select(key, order, id_column, emission).groupBy(key).applyInPandas(solve, f"{key} {types[key]}, {id_column} {types[id_column]}, {OUT}")


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def _columns(m: Column) -> Column:
    return F.transform(F.sequence(F.lit(0), F.size(m) - 1), lambda j: F.transform(m, lambda row: F.get(row, j)))


def _matmul(a: Column, b: Column) -> Column:
    return F.transform(a, lambda row: F.transform(_columns(b), lambda col: _dot(row, col)))


def _scaled(m: Column) -> Column:
    total = F.aggregate(F.flatten(m), F.lit(0.0), lambda s, x: s + x)
    return F.transform(m, lambda row: F.transform(row, lambda x: x / total))


def _unit(v: Column) -> Column:
    total = F.aggregate(v, F.lit(0.0), lambda s, x: s + x)
    return F.transform(v, lambda x: x / total)


def _handed_down(around: DataFrame, below: DataFrame, keep: tuple[str, ...]) -> DataFrame:
    """Rows of `below` with what lies left and right of each; around has the same for their pairs.

    Both sides meet in one aggregation and not in joins: chains with few distinct tables are tiny as files but not as
    rows, so Spark would collect them on the driver to broadcast them."""
    child = F.struct("pos", "m", *keep)
    kind = below.select(child.alias("c")).schema["c"].dataType
    vector = F.lit(None).cast("array<double>")
    rows = below.select("key", F.expr("pos div 2").alias("up"), child.alias("child"), vector.alias("left"), vector.alias("right"))
    rows = rows.unionByName(around.select("key", F.col("pos").alias("up"), F.lit(None).cast(kind).alias("child"), "left", "right"))
    pairs = rows.groupBy("key", "up").agg(F.array_sort(F.collect_list("child")).alias("pair"), F.max("left").alias("left"), F.max("right").alias("right"))
    one = pairs.select("key", "pair", "left", "right", F.explode("pair").alias("child")).select("key", "child.*", "left", "right", "pair")
    paired, is_left = F.size("pair") == 2, F.col("pos") % 2 == 0
    mate = F.get("pair", F.when(is_left, 1).otherwise(0))["m"]
    left = F.when(is_left, F.col("left")).otherwise(_unit(F.transform(_columns(mate), lambda c: _dot(F.col("left"), c))))
    right = F.when(is_left & paired, _unit(F.transform(mate, lambda r: _dot(r, F.col("right"))))).otherwise(F.col("right"))
    return one.select("key", "pos", "m", *keep, left.alias("l"), right.alias("r")).withColumnsRenamed({"l": "left", "r": "right"})


def bp_contract(steps: DataFrame, states: int, keep: tuple[str, ...] = ()) -> DataFrame:
    """Posteriors along chains of any length: key, pos, p (array), and the columns in `keep` as steps has them.

    steps: key, pos (0, 1, ...), m (states x states), which holds transition times emission into step `pos`; the first
    step's rows all carry the prior. Neighbours are multiplied in pairs until one table per chain is left; the way back
    hands each half what lies left and right of it. No table is broadcast."""
    level = cut(steps.select("key", F.col("pos").cast("bigint").alias("pos"), _scaled(F.col("m")).alias("m"), *keep), "contract")
    levels = [level]
    while not level.where("pos > 0").isEmpty():
        pairs = level.groupBy("key", F.expr("pos div 2").alias("pos")).agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "m"))), lambda x: x["m"]).alias("ms"))
        level = cut(pairs.select("key", "pos", F.when(F.size("ms") == 2, _scaled(_matmul(F.get("ms", F.lit(0)), F.get("ms", F.lit(1))))).otherwise(F.get("ms", F.lit(0))).alias("m")), "contract")
        levels.append(level)
    ones = F.array(*[F.lit(1.0)] * states)
    first = F.array(F.lit(1.0), *[F.lit(0.0)] * (states - 1))
    around = level.withColumn("left", first).withColumn("right", ones)
    for i in range(len(levels) - 2, -1, -1):
        around = _handed_down(around, levels[i], () if i else keep)
        around = cut(around.select("key", "pos", "left", "right"), "around") if i else around
    ahead = F.transform(_columns(F.col("m")), lambda c: _dot(F.col("left"), c))
    return around.select("key", "pos", _unit(F.zip_with(ahead, F.col("right"), lambda a, b: a * b)).alias("p"), *keep)


def bp_contract_graph(g: FactorGraph) -> DataFrame:
    """Posteriors of graphs that are paths of variables joined by pair factors, any number of unary factors beside: graph_id,
    var_id, state, p. All variables have the same number of states. Side leaves of a slim tree's chains are summed out
    beforehand (plans.rewrites.sum_out_leaves). Rounds grow with the logarithm of a path's length after it is oriented."""
    states = g.variables.agg(F.max("card")).first()[0]
    if states is None:
        return g.variables.select("graph_id", "var_id", F.lit(0).cast("bigint").alias("state"), F.lit(0.0).alias("p"))
    pairs = g.factors.where(F.size("scope") == 2).select("graph_id", "factor_id")
    touching = g.edges.join(pairs, ["graph_id", "factor_id"]).groupBy("graph_id", "var_id").agg(F.count("*").alias("n"))
    ends = g.variables.join(touching, ["graph_id", "var_id"], "left").where("coalesce(n, 0) <= 1").groupBy("graph_id").agg(F.min("var_id").alias("id"))
    path = FactorGraph(g.variables, g.factors.join(pairs, ["graph_id", "factor_id"]), g.edges.join(pairs, ["graph_id", "factor_id"]), g.cells)
    rooted = cut(orient(path, ends.select("graph_id", F.lit("V").alias("kind"), "id")), "path")
    place = rooted.where("kind = 'V'").select("graph_id", F.col("id").alias("var_id"), F.expr("cast(depth div 2 as bigint)").alias("pos"), F.col("parent_id").alias("factor_id"))
    every = place.withColumn("state", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(states - 1).cast("bigint"))))
    lone = g.edges.join(g.factors.where(F.size("scope") == 1).select("graph_id", "factor_id"), ["graph_id", "factor_id"]).join(g.cells, ["graph_id", "factor_id"])
    unary = lone.groupBy("graph_id", "var_id", F.col("cell").alias("state")).agg(product_agg("value").alias("own"), F.count("*").alias("held"))
    many = lone.select("graph_id", "var_id", "factor_id").distinct().groupBy("graph_id", "var_id").agg(F.count("*").alias("many"))
    # A unary table without a cell for some state is 0 there.
    own = every.join(unary, ["graph_id", "var_id", "state"], "left").join(many, ["graph_id", "var_id"], "left")
    own = own.withColumn("own", F.when(F.col("many").isNull(), 1.0).when(F.coalesce("held", F.lit(0)) < F.col("many"), 0.0).otherwise(F.col("own")))
    here, above = (g.edges.select("graph_id", "factor_id", F.col("var_id").alias(f"{x}_var"), F.col("stride").alias(f"{x}_stride"), F.col("card").alias(f"{x}_card")) for x in ("a", "b"))
    moved = place.where("factor_id is not null").join(here.withColumnRenamed("a_var", "var_id"), ["graph_id", "factor_id", "var_id"]).join(above, ["graph_id", "factor_id"]).where("b_var != var_id").join(g.cells, ["graph_id", "factor_id"])
    at = lambda x: state_at(F.col("cell"), F.col(f"{x}_stride"), F.col(f"{x}_card"))
    table = moved.select("graph_id", "var_id", at("b").alias("before"), at("a").alias("state"), "value")
    # Rows of the first variable all carry its own table.
    rows = own.withColumn("before", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(states - 1).cast("bigint")))).join(table, ["graph_id", "var_id", "before", "state"], "left")
    value = F.when(F.col("factor_id").isNull(), F.col("own")).otherwise(F.coalesce("value", F.lit(0.0)) * F.col("own"))
    by_row = rows.groupBy("graph_id", "var_id", "pos", "before").agg(F.transform(F.array_sort(F.collect_list(F.struct("state", value.alias("v")))), lambda x: x["v"]).alias("row"))
    steps = by_row.groupBy("graph_id", "var_id", "pos").agg(F.transform(F.array_sort(F.collect_list(F.struct("before", "row"))), lambda x: x["row"]).alias("m"))
    steps = cut(steps, "path-tables")
    out = bp_contract(steps.select(F.col("graph_id").alias("key"), "pos", "m"), states).withColumnRenamed("key", "graph_id")
    flat = out.join(place.select("graph_id", "var_id", "pos"), ["graph_id", "pos"]).select("graph_id", "var_id", F.posexplode("p").alias("state", "p"))
    return flat.select("graph_id", "var_id", F.col("state").cast("bigint").alias("state"), "p")
