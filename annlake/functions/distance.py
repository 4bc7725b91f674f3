"""Distances between arrays, as SQL expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _fold(a: Column, b: Column, f, zero) -> Column:
    return F.aggregate(F.zip_with(a, b, f), zero, lambda acc, x: acc + x)


def l2_squared(a: Column, b: Column, zero=None) -> Column:
    return _fold(a, b, lambda x, y: (x - y) * (x - y), F.lit(0).cast("bigint") if zero is None else zero)


def l1(a: Column, b: Column) -> Column:
    return _fold(a, b, lambda x, y: F.abs(x - y), F.lit(0).cast("bigint"))


def dot(a: Column, b: Column, zero=None) -> Column:
    return _fold(a, b, lambda x, y: x * y, F.lit(0).cast("bigint") if zero is None else zero)


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(l2_squared(a, b).cast("double"))


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a).cast("double"))


def cosine(a: Column, b: Column) -> Column:
    """Null where a vector is zero."""
    return F.try_divide(dot(a, b).cast("double"), norm(a) * norm(b))
