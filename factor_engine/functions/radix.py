"""Mixed-radix coding of joint states as column functions; the last position has stride 1."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def strides_of(cards: Column) -> Column:
    """Strides of an array of cardinalities, as array<bigint>."""
    backwards = F.aggregate(
        F.reverse(cards),
        F.struct(F.array().cast("array<bigint>").alias("done"), F.lit(1).cast("bigint").alias("next")),
        lambda acc, c: F.struct(F.concat(acc["done"], F.array(acc["next"])).alias("done"), (acc["next"] * c).alias("next")),
        lambda acc: acc["done"],
    )
    return F.reverse(backwards)


def n_cells(cards: Column) -> Column:
    return F.aggregate(cards, F.lit(1).cast("bigint"), lambda acc, c: acc * c)


def encode(states: Column, strides: Column) -> Column:
    return F.aggregate(F.zip_with(states, strides, lambda s, t: s * t), F.lit(0).cast("bigint"), lambda acc, x: acc + x)


def state_at(cell: Column, stride: Column, card: Column) -> Column:
    """State of one position; integer arithmetic only, so cells beyond 2^53 stay exact."""
    return _div(cell, stride) % card


def _div(a: Column, b: Column) -> Column:
    return F.call_function("div", a, b)


def decode(cell: Column, strides: Column, cards: Column) -> Column:
    return F.zip_with(strides, cards, lambda t, c: _div(cell, t) % c)
