"""Relational operators around the methods: preparing cuboids, slicing results, reports."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dualmix.functions.intervals import by_month
from dualmix.operators.cuboid import ORDER_ORIGIN


def slice_(c: DataFrame, t_from: int, t_to: int, items: Sequence[int] | None = None) -> DataFrame:
    out = c.where(F.col("t").between(t_from, t_to))
    return out.where(F.col("v").isin(*items)) if items else out


def rating_rows(orders: DataFrame, lines: DataFrame, strategy: str | None = None) -> DataFrame:
    """Orders with their lines; ``strategy`` hints how to join: broadcast, merge, shuffle_hash."""
    right = lines.hint(strategy) if strategy and strategy != "broadcast" else lines
    left = F.broadcast(orders) if strategy == "broadcast" else orders  # only asked for where orders are known to be few
    return left.join(right, F.col("o_orderkey") == F.col("l_orderkey"))


def item_interval_grid(c: DataFrame) -> DataFrame:
    """(v, t, n_tv) of every item in every interval between its first and last, 0 where nobody chose it."""
    span = c.groupBy("v").agg(F.min("t").alias("a"), F.max("t").alias("b"))
    grid = span.select("v", F.explode(F.sequence("a", "b")).alias("t"))
    return grid.join(c.groupBy("v", "t").agg(F.count(F.lit(1)).alias("n")), ["v", "t"], "left").select("v", "t", F.coalesce("n", F.lit(0)).alias("n_tv"))


def active_users(c: DataFrame, least: int) -> DataFrame:
    return c.join(c.groupBy("u").agg(F.count_distinct("v").alias("n")).where(F.col("n") >= least), "u", "left_semi")


def unseen_items(candidates: DataFrame, c: DataFrame) -> DataFrame:
    return candidates.join(c, ["u", "v"], "left_anti")


def near_interval(events: DataFrame, centres: DataFrame, days: int) -> DataFrame:
    """Events (day, ...) within ``days`` of a centre (centre_id, centre): joined on buckets of that width, each centre in three."""
    b = F.floor(F.col("day") / days)
    c = centres.withColumn("b", F.explode(F.array(*(F.floor(F.col("centre") / days) + i for i in (-1, 0, 1)))))
    return events.withColumn("b", b).join(c, "b").where(F.abs(F.col("day") - F.col("centre")) <= days).drop("b")


def asof(events: DataFrame, states: DataFrame, key: str, value: str) -> DataFrame:
    """``events`` (key, t) with the newest ``value`` of ``states`` (key, t, value) at an earlier or equal t."""
    names = events.columns
    both = events.withColumn("_s", F.lit(None)).withColumn("_e", F.lit(1)).unionByName(states.select(key, "t", F.struct(value).alias("_s")).withColumn("_e", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy("t", "_e").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_s", ignorenulls=True).over(w)[value]).where("_e = 1").select(*names, value)


def activity(c: DataFrame) -> DataFrame:
    return c.groupBy("t").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("c"), 4).alias("total"), F.round(F.avg("c"), 6).alias("mean"), F.min("c").alias("least"), F.max("c").alias("most"),
        F.round(F.stddev_samp("c"), 6).alias("sd"), F.round(F.percentile("c", F.lit(0.5)), 6).alias("median"), F.max_by("v", F.col("c") * 100_000 + F.col("v")).alias("top_item"),
    )


def customer_activity(orders: DataFrame, customers: DataFrame, nations: DataFrame) -> DataFrame:
    joined = orders.join(customers, F.col("o_custkey") == F.col("c_custkey")).join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.select(by_month("o_orderdate", ORDER_ORIGIN).alias("t"), F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation"), "o_totalprice")


def activity_cube(rows: DataFrame, how: str) -> DataFrame:
    keys = ["segment", "nation"]
    aggs = [F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("spent"), F.grouping_id().cast("long").alias("gid")]
    if how == "gsets":
        return rows.groupingSets([[F.col("segment")], [F.col("nation")], []], *keys).agg(*aggs)
    return getattr(rows, how)(*keys).agg(*aggs)


def pivoted(metrics: DataFrame, key: str, column: str, value: str, names: Sequence[str]) -> DataFrame:
    return metrics.groupBy(key).pivot(column, list(names)).agg(F.first(value))


def unpivoted(table: DataFrame, key: str, names: Sequence[str], column: str, value: str) -> DataFrame:
    return table.unpivot([key], list(names), column, value)


def topk(df: DataFrame, k: int, by: Sequence[Column], keys: Sequence[str] = ()) -> DataFrame:
    if not keys:
        return df.orderBy(*by).limit(k)
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy(*by))).where(F.col("rank") <= k)


def check_split(c: DataFrame, train: DataFrame, test: DataFrame) -> DataFrame:
    """One row: cells of ``c`` that the split lost, cells it has in both parts, cells it made up."""
    keys = ["u", "t", "v"]
    a, b, whole = (x.select(*keys) for x in (train, test, c))
    both = a.unionByName(b)
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(whole.exceptAll(both), "lost").crossJoin(count(a.intersect(b), "shared")).crossJoin(count(both.exceptAll(whole), "extra"))  # one row each
