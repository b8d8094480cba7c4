"""Factor graphs as DataFrames: variables, factors with scopes, edges, and potential tables in two layouts."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.radix import n_cells, strides_of

BLOCK_CELLS = 1 << 16


@dataclass(frozen=True)
class FactorGraph:
    """variables (graph_id, var_id, card); factors (graph_id, factor_id, scope, cards, strides, n_cells);
    edges (graph_id, factor_id, var_id, pos, card, stride); cells (graph_id, factor_id, cell, value), zero cells left out."""

    variables: DataFrame
    factors: DataFrame
    edges: DataFrame
    cells: DataFrame

    def with_cells(self, cells: DataFrame) -> FactorGraph:
        return replace(self, cells=cells)


def build_graph(variables: DataFrame, scopes: DataFrame, cells: DataFrame) -> FactorGraph:
    """A graph from variables, scopes (graph_id, factor_id, scope) and cells; cardinalities come from the variables."""
    flat = scopes.select("graph_id", "factor_id", "scope", F.posexplode("scope").alias("pos", "var_id"))
    known = flat.join(variables.select("graph_id", "var_id", "card"), ["graph_id", "var_id"])
    cards = known.groupBy("graph_id", "factor_id").agg(F.first("scope").alias("scope"), F.transform(F.array_sort(F.collect_list(F.struct("pos", "card"))), lambda x: x["card"]).alias("cards"))
    factors = cards.withColumn("strides", strides_of(F.col("cards"))).withColumn("n_cells", n_cells(F.col("cards")))
    at = F.col("pos") + 1
    edges = factors.select("graph_id", "factor_id", F.posexplode("scope").alias("pos", "var_id"), "cards", "strides")
    edges = edges.select("graph_id", "factor_id", "var_id", "pos", F.element_at("cards", at).alias("card"), F.element_at("strides", at).alias("stride"))
    return FactorGraph(variables, factors, edges, cells.where("value != 0"))


def to_blocks(factors: DataFrame, cells: DataFrame, block: int = BLOCK_CELLS) -> DataFrame:
    """Dense blocks: graph_id, factor_id, block_no, base, vals; missing cells are 0. No row holds more than `block` cells."""
    parts = factors.select("graph_id", "factor_id", "n_cells", F.explode(F.sequence(F.lit(0).cast("bigint"), F.expr(f"(n_cells - 1) div {block}"))).alias("block_no"))
    filled = cells.withColumn("block_no", F.expr(f"cell div {block}")).groupBy("graph_id", "factor_id", "block_no").agg(F.map_from_entries(F.collect_list(F.struct(F.expr(f"cell % {block}").alias("k"), "value"))).alias("held"))
    joined = parts.join(filled, ["graph_id", "factor_id", "block_no"], "left")
    size = F.least(F.lit(block).cast("bigint"), F.col("n_cells") - F.col("block_no") * block)
    zero = F.lit(0.0)
    vals = F.transform(F.sequence(F.lit(0).cast("bigint"), size - 1), lambda k: F.coalesce(F.try_element_at("held", k).cast("double"), zero))
    return joined.select("graph_id", "factor_id", F.col("block_no").cast("int").alias("block_no"), (F.col("block_no") * block).alias("base"), vals.alias("vals"))


def to_cells(blocks: DataFrame) -> DataFrame:
    flat = blocks.select("graph_id", "factor_id", "base", F.posexplode("vals").alias("k", "value"))
    return flat.where("value != 0").select("graph_id", "factor_id", (F.col("base") + F.col("k")).alias("cell"), "value")


def whole_tables(g: FactorGraph) -> DataFrame:
    """One row per factor with its dense table: graph_id, factor_id, scope, cards, vals. For factors of bounded size."""
    held = g.cells.groupBy("graph_id", "factor_id").agg(F.map_from_entries(F.collect_list(F.struct("cell", F.col("value").cast("double")))).alias("held"))
    joined = g.factors.join(held, ["graph_id", "factor_id"], "left")
    vals = F.transform(F.sequence(F.lit(0).cast("bigint"), F.col("n_cells") - 1), lambda k: F.coalesce(F.try_element_at("held", k), F.lit(0.0)))
    return joined.select("graph_id", "factor_id", "scope", "cards", vals.alias("vals"))


def synthetic_value(node: Column | str = "factor_id", cell: Column | str = "cell") -> Column:
    """Portable filler in 1..97, the same in any SQL engine."""
    n, c = F.col(node) if isinstance(node, str) else node, F.col(cell) if isinstance(cell, str) else cell
    return F.lit(1).cast("bigint") + (n * 7919 + c * 104729 + n * c) % 97


def fill_potentials(factors: DataFrame) -> DataFrame:
    """Cells of every factor with the portable filler."""
    flat = factors.select("graph_id", "factor_id", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("n_cells") - 1)).alias("cell"))
    return flat.withColumn("value", synthetic_value().cast("double"))
