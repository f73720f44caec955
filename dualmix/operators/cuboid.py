"""Sparse rating cuboids: DataFrames of (u, t, v, c), unique on (u, t, v), c >= 0."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dualmix.functions.intervals import by_days, by_month
from dualmix.sources.scratch import Stored
from dualmix.sources.tables import load

ORDER_ORIGIN = "1995-01-01"
EVENT_ORIGIN = "2024-01-01"


def _cells(df: DataFrame, u: Column, t: Column, v: Column, c: Column) -> DataFrame:
    return df.groupBy(u.cast("long").alias("u"), t.cast("int").alias("t"), v.cast("long").alias("v")).agg(c.cast("double").alias("c"))


def implicit(df: DataFrame, u: Column, t: Column, v: Column, how: str = "count", strength: Column | None = None) -> DataFrame:
    """Scores from how often, or how strongly, a user chose an item in an interval."""
    count = F.count(F.lit(1))
    score = {"count": count, "binary": F.lit(1.0), "log1p": F.log1p(count.cast("double"))}.get(how)
    return _cells(df, u, t, v, F.sum(strength) if how == "sum" else score)


def explicit(df: DataFrame, u: Column, t: Column, v: Column, rating: Column, how: str = "max", at: Column | None = None) -> DataFrame:
    """Scores from ratings that users gave; ``how`` settles repeated ones."""
    return _cells(df, u, t, v, {"max": F.max(rating), "avg": F.avg(rating), "last": F.max_by(rating, at if at is not None else rating)}[how])


def validated(c: DataFrame) -> DataFrame:
    """``c`` as it is; the job that reads it fails on null keys or negative scores."""
    bad = F.col("u").isNull() | F.col("t").isNull() | F.col("v").isNull() | (F.col("c") < 0) | F.col("c").isNull()
    return c.withColumn("c", F.when(bad, F.raise_error(F.lit("a cuboid needs u, t, v and a score of 0 or more")).cast("double")).otherwise(F.col("c")))


def unique(c: DataFrame) -> bool:
    return c.groupBy("u", "t", "v").count().where("count > 1").limit(1).count() == 0


def user_documents(c: DataFrame) -> DataFrame:
    """Each user's (item, interval) pairs in order, for inspection."""
    return c.groupBy("u").agg(F.array_sort(F.collect_set(F.struct("v", "t"))).alias("pairs"))


def min_activity(c: DataFrame, users: int = 20, items: int | None = None) -> DataFrame:
    """Cells of users with ``users`` distinct items or more, then of items with ``items`` distinct users or more."""
    active = c.groupBy("u").agg(F.count_distinct("v").alias("n")).where(F.col("n") >= users)
    out = c.join(active, "u", "left_semi")
    if items:
        known = out.groupBy("v").agg(F.count_distinct("u").alias("n")).where(F.col("n") >= items)
        out = out.join(known, "v", "left_semi").select("u", "t", "v", "c")
    return out


def densify(df: DataFrame, column: str) -> DataFrame:
    """(item, v): numbers from 0 in the order of the items.

    Items are dealt in ranges, so only the numbers of the ranges meet in one place: their counts.
    """
    items = df.select(F.col(column).alias("item")).where(F.col("item").isNotNull()).distinct()
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    place = F.monotonically_increasing_id()  # the partition's number, and from the 33rd bit down the row's
    ranged = items.repartitionByRange(n, "item").sortWithinPartitions("item").select("item", F.shiftright(place, 33).alias("part"), place.bitwiseAND(F.lit((1 << 33) - 1)).alias("k"))
    dealt = Stored(df.sparkSession, "densify").put("dealt", ranged)  # numbers that no later job deals anew
    before = dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n")).select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("base"))
    return dealt.join(F.broadcast(before), "part").select("item", (F.col("base") + F.col("k")).cast("long").alias("v"))  # a row a shuffle partition


# The cuboids of the experiments, from the given tables.


def purchases(spark, sf_dir: str, how: str = "count", item: str = "l_partkey") -> DataFrame:
    """Customers choosing parts (or suppliers) by calendar month."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", item, "l_quantity")
    rows = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
    t = by_month("o_orderdate", ORDER_ORIGIN)
    if how == "explicit":
        stars = F.ceil(F.col("l_quantity") / 10)
        return explicit(rows, F.col("o_custkey"), t, F.col(item), stars)
    return implicit(rows, F.col("o_custkey"), t, F.col(item), how, F.col("l_quantity"))


def event_kinds(spark, sf_dir: str) -> DataFrame:
    return densify(load(spark, sf_dir, "events"), "event_type")


def event_item(kinds: DataFrame, rows: DataFrame) -> DataFrame:
    """``rows`` of events with v = 100 * kind + k of the properties."""
    k = F.get_json_object("props", "$.k").cast("long")
    return rows.join(F.broadcast(kinds), F.col("event_type") == F.col("item")).withColumn("kind", F.col("v")).withColumn("v", F.col("kind") * 100 + k)  # a row an event type


def activity(spark, sf_dir: str, days: int = 3, how: str = "count", kinds_only: bool = False) -> DataFrame:
    """Users choosing event items by intervals of some days."""
    rows = event_item(event_kinds(spark, sf_dir), load(spark, sf_dir, "events").select("ts", "user_id", "event_type", "value", "props"))
    return implicit(rows, F.col("user_id"), by_days("ts", days, EVENT_ORIGIN), F.col("kind" if kinds_only else "v"), how, F.col("value"))


def tokens(df: DataFrame, text: str = "text") -> DataFrame:
    return df.withColumn("token", F.explode(F.expr(f"regexp_extract_all(lower({text}), '[a-z]+', 0)"))).drop(text)


def words(spark, sf_dir: str) -> DataFrame:
    """Sources using words; an interval is a tenth of the document ids, as documents have no time."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "source", "text")
    top = docs.agg(F.max("doc_id").alias("top"))
    rows = tokens(docs).crossJoin(F.broadcast(top))  # one row
    counts = rows.groupBy("source", F.floor(F.col("doc_id") * 10 / (F.col("top") + 1)).cast("int").alias("t"), "token").agg(F.count(F.lit(1)).cast("double").alias("c"))
    u = densify(docs, "source").select(F.col("item").alias("source"), F.col("v").alias("u"))
    v = densify(counts, "token").select(F.col("item").alias("token"), "v")
    return counts.join(u, "source").join(v, "token").select("u", "t", "v", "c")


def talk(spark, sf_dir: str) -> DataFrame:
    """Conversations using words, by turn."""
    rows = tokens(load(spark, sf_dir, "conversations").select("conv_id", "turn", "text"))
    counts = rows.groupBy(F.col("conv_id").alias("u"), F.col("turn").cast("int").alias("t"), "token").agg(F.count(F.lit(1)).cast("double").alias("c"))
    v = densify(counts, "token").select(F.col("item").alias("token"), "v")
    return counts.join(v, "token").select("u", "t", "v", "c")
