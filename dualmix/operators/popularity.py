"""The most rated items, overall or by interval: a floor for any recommender."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def popular(c: DataFrame, k: int, scope: str = "all", by: Sequence[str] = ()) -> DataFrame:
    """(rank, v, score), with t for ``scope`` interval; with ``by``, of each of many cuboids."""
    keys = [*by] if scope == "all" else [*by, "t"]
    sums = c.groupBy(*keys, "v").agg(F.sum("c").alias("score"))
    if not keys:
        return sums.orderBy(F.desc("score"), "v").limit(k).withColumn("rank", F.row_number().over(Window.orderBy(F.desc("score"), "v"))).select("rank", "v", "score")  # k rows
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("score"), "v"))
    return sums.withColumn("rank", rank).where(F.col("rank") <= k).select(*keys, "rank", "v", "score")


def recommend(c: DataFrame, queries: DataFrame, k: int, scope: str = "all", by: Sequence[str] = ()) -> DataFrame:
    top = popular(c, k, scope, by)
    keys = [*by] if scope == "all" else [*by, "t"]
    return (queries.join(top, keys) if keys else queries.crossJoin(F.broadcast(top))).select(*by, "qid", "u", "t", "rank", "v", "score")  # k rows
