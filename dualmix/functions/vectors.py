"""Arithmetic on array columns."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def scale(a: Column, by: Column) -> Column:
    return F.transform(a, lambda x: x * by)


def axpy(a: Column, x: Column, y: Column) -> Column:
    """a * x + y for a scalar ``a``."""
    return F.zip_with(x, y, lambda p, q: a * p + q)


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def normalise(a: Column) -> Column:
    """``a`` over its sum; as it is where the sum is 0."""
    return F.get(F.transform(F.array(total(a)), lambda s: F.when(s > 0, F.transform(a, lambda x: x / s)).otherwise(a)), F.lit(0))


def argmax(a: Column) -> Column:
    """Index of the largest entry, the first of equals."""
    return F.array_position(a, F.array_max(a)) - 1


def vector_sum(df: DataFrame, keys: Sequence[str], column: str, size: int, *more: Column) -> DataFrame:
    """Entry-wise sums of an array column by key, combined before the shuffle; ``more`` are further aggregates."""
    sums = [F.sum(F.get(F.col(column), F.lit(i))).alias(f"_{i}") for i in range(size)]
    out = df.groupBy(*keys).agg(*sums, *more) if keys else df.agg(*sums, *more)
    array = F.array(*(F.col(f"_{i}") for i in range(size))) if size else F.array().cast("array<double>")
    return out.withColumn(column, array).drop(*(f"_{i}" for i in range(size)))
