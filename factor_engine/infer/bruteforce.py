"""Ground truth by enumerating all joint states of small graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.radix import decode, encode, strides_of
from ..model.graph import FactorGraph
from ..model.tables import normalise, product_agg

MAX_CELLS = 1 << 20


def joint(g: FactorGraph, max_cells: int = MAX_CELLS) -> DataFrame:
    """graph_id, joint (state number, smallest var_id slowest), states (map var_id -> state), value; zeros left out."""
    sized = g.variables.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("var_id", F.col("card").cast("int").alias("card")))).alias("vars"))
    sized = sized.withColumn("cards", F.transform("vars", lambda x: x["card"])).withColumn("n", F.aggregate("cards", F.lit(1).cast("bigint"), lambda a, c: a * c))
    too_big = sized.where(F.col("n") > max_cells).limit(1).collect()
    if too_big:
        raise ValueError(f"graph {too_big[0]['graph_id']} has {too_big[0]['n']} joint states, more than {max_cells}")
    rows = sized.select("graph_id", "vars", "cards", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("n") - 1)).alias("joint"))
    states = F.map_from_arrays(F.transform("vars", lambda x: x["var_id"]), decode(F.col("joint"), strides_of(F.col("cards")), F.col("cards")))
    rows = rows.select("graph_id", "joint", states.alias("states"))
    factors = g.factors.select("graph_id", "factor_id", "scope", "strides")
    placed = rows.join(factors, "graph_id").withColumn("cell", encode(F.transform("scope", lambda v: F.element_at("states", v)), F.col("strides")))
    valued = placed.join(g.cells, ["graph_id", "factor_id", "cell"], "left").withColumn("value", F.coalesce(F.col("value").cast("double"), F.lit(0.0)))
    product = valued.groupBy("graph_id", "joint").agg(product_agg("value").alias("value"))
    return rows.join(product, ["graph_id", "joint"], "left").withColumn("value", F.coalesce("value", F.lit(1.0))).where("value > 0")


def brute_force(g: FactorGraph, max_cells: int = MAX_CELLS) -> DataFrame:
    """Variable marginals: graph_id, var_id, state, p."""
    flat = joint(g, max_cells).select("graph_id", F.explode("states").alias("var_id", "state"), "value")
    summed = flat.groupBy("graph_id", "var_id", "state").agg(F.sum("value").alias("value"))
    every = g.variables.select("graph_id", "var_id", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("card").cast("bigint") - 1)).alias("state"))
    return normalise(every.join(summed, ["graph_id", "var_id", "state"], "left").na.fill(0.0, ["value"]), ["graph_id", "var_id"]).select("graph_id", "var_id", "state", "p")


def naive_join(g: FactorGraph) -> DataFrame:
    """The negative baseline: every factor table is joined before anything is summed; one join per factor, so for few factors.

    Joins follow shared variables where there are any. Returns variable marginals of one graph."""
    from functools import reduce

    scopes = {r["factor_id"]: r for r in g.factors.select("factor_id", "scope", "cards", "strides").collect()}
    tables = []
    for f, r in sorted(scopes.items()):
        t = g.cells.where(F.col("factor_id") == f)
        for v, card, stride in zip(r["scope"], r["cards"], r["strides"], strict=True):
            t = t.withColumn(f"x{v}", F.expr(f"(cell div {stride}) % {card}"))
        tables.append(t.select("graph_id", *[f"x{v}" for v in r["scope"]], F.col("value").cast("double").alias(f"value{f}")))

    def together(a: DataFrame, b: DataFrame) -> DataFrame:
        return a.join(b, [c for c in a.columns if c in b.columns])

    whole = reduce(together, tables)
    names = [c for c in whole.columns if c.startswith("x")]
    value = reduce(lambda a, b: a * b, [F.col(c) for c in whole.columns if c.startswith("value")])
    flat = whole.select("graph_id", value.alias("value"), F.explode(F.array(*[F.struct(F.lit(int(c[1:])).cast("bigint").alias("var_id"), F.col(c).alias("state")) for c in names])).alias("one"))
    summed = flat.groupBy("graph_id", "one.var_id", "one.state").agg(F.sum("value").alias("value"))
    return normalise(summed, ["graph_id", "var_id"]).select("graph_id", "var_id", "state", "p")
