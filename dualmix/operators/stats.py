"""Counts over cuboids. With ``by`` they are taken for each value of these columns, as of many cuboids in one table."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def summary(c: DataFrame) -> DataFrame:
    """Users, items, intervals, cells, total score and the span of intervals."""
    return c.agg(
        F.count_distinct("u").alias("n_users"), F.count_distinct("v").alias("n_items"), F.count_distinct("t").alias("n_intervals"),
        F.count(F.lit(1)).alias("n_cells"), F.round(F.sum("c"), 4).alias("total"), F.min("t").alias("first_t"), F.max("t").alias("last_t"),
    )


def items_per_user(c: DataFrame) -> DataFrame:
    return c.groupBy("u").agg(F.count_distinct("v").alias("n"))


def item_users(c: DataFrame, rsd: float | None = None, by: Sequence[str] = ()) -> DataFrame:
    """n_v: distinct users of each item."""
    return c.groupBy(*by, "v").agg((F.count_distinct("u") if rsd is None else F.approx_count_distinct("u", rsd)).alias("n_v"))


def interval_users(c: DataFrame, rsd: float | None = None, by: Sequence[str] = ()) -> DataFrame:
    """n_t: distinct users of each interval."""
    return c.groupBy(*by, "t").agg((F.count_distinct("u") if rsd is None else F.approx_count_distinct("u", rsd)).alias("n_t"))


def item_interval_users(c: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """n_tv: users of each item in each interval; a plain count, as cells are unique."""
    return c.groupBy(*by, "t", "v").agg(F.count(F.lit(1)).alias("n_tv"))


def n_users(c: DataFrame) -> int:
    return c.agg(F.count_distinct("u")).first()[0]
