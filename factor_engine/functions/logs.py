"""Column functions on small vectors of logarithms."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def lse(v: Column) -> Column:
    """log of the sum of exponentials of an array; -infinity entries (null) are left out."""
    held = F.filter(v, lambda x: x.isNotNull())
    top = F.array_max(held)
    return top + F.log(F.aggregate(held, F.lit(0.0), lambda s, x: s + F.exp(x - top)))


def through(table: list[list[float]], v: Column) -> Column:
    """log of (table x exp(v)): entry i is log sum_j table[i][j] exp(v[j])."""
    import math

    rows = [F.array(*[F.lit(math.log(x)) for x in row]) for row in table]
    return F.array(*[lse(F.zip_with(row, v, lambda a, b: a + b)) for row in rows])


def plus(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def minus(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x - y)


def softmax(v: Column) -> Column:
    total = lse(v)
    return F.transform(v, lambda x: F.coalesce(F.exp(x - total), F.lit(0.0)))


def only(v: Column, state: Column) -> Column:
    """v with every entry but `state` at probability 0 (null); v unchanged where state is null."""
    return F.when(state.isNull(), v).otherwise(F.transform(v, lambda x, i: F.when(i == state, x)))
