"""Event streams: interval counts, bursts, sessions, active users, joins, and folding in the newest interval."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from dualmix.functions.vectors import dot, normalise, vector_sum
from dualmix.operators.mixtures import Model
from dualmix.sources.scratch import Stored

#: Days from 1970, to which windows are aligned, to 2024-01-01, where intervals begin.
ORIGIN = 19_723


def interval_window(days: int) -> Column:
    """Windows of some days that begin at the origin."""
    shift = ORIGIN % days
    return F.window("ts", f"{days} days", startTime=f"{shift} days") if shift else F.window("ts", f"{days} days")


def events(spark: SparkSession, path: str, schema=None) -> DataFrame:
    """The files of a folder as a stream, with ``ts`` as an instant, which watermarks need."""
    schema = schema or spark.read.parquet(path).schema
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def interval_counts(s: DataFrame, days: int = 3, late: str = "1 hour") -> DataFrame:
    return s.withWatermark("ts", late).groupBy(interval_window(days), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding_counts(s: DataFrame, width: str = "3 days", every: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Counts and approximate users of each type in sliding windows: the numerators of burst degrees."""
    return s.withWatermark("ts", late).groupBy(F.window("ts", width, every), "event_type").agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct("user_id", 0.02).alias("users"))


def sessions(s: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return s.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def active_users(s: DataFrame, days: int = 3, late: str = "1 hour") -> DataFrame:
    """Exact distinct users by interval: repeats are dropped first, then counted."""
    w = s.withWatermark("ts", late).withColumn("w", interval_window(days))
    once = w.select("w", "user_id", F.col("w.end").alias("ends")).dropDuplicates(["w", "user_id"])
    return once.groupBy("w").agg(F.count(F.lit(1)).alias("n"))


def late_report(query: StreamingQuery) -> dict[str, int]:
    """What a query's operators have read, and dropped for being behind the watermark, over its recent batches."""
    read = sum(p["numInputRows"] for p in query.recentProgress)
    return {"read": read, "dropped": sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])}


def view_to_purchase(s: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Purchases of a user within some time after a view of theirs."""
    side = lambda kind, p: s.where(F.col("event_type") == kind).select(F.col("user_id").alias(f"{p}_user"), F.col("ts").alias(f"{p}_ts"), F.col("event_id").alias(f"{p}_id")).withWatermark(f"{p}_ts", late)
    views, buys = side("view", "v"), side("purchase", "p")
    return views.join(buys, F.expr(f"v_user = p_user AND p_ts >= v_ts AND p_ts <= v_ts + interval {within}")).select("v_user", "v_id", "p_id")


def enrich(s: DataFrame, static: DataFrame, on: str) -> DataFrame:
    return s.join(static, on, "left")


class ItemState(StatefulProcessor):
    """First interval, busiest interval and running count of each item."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("item", "first long, total long, peak long, peak_n long")
        self.counts = handle.getMapState("by_interval", "t long", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        first, total, peak, most = self.state.get() if self.state.exists() else (None, 0, None, 0)
        for pdf in rows:
            for t, n in pdf.groupby("t").size().items():
                t = int(t)
                have = (self.counts.getValue((t,))[0] if self.counts.containsKey((t,)) else 0) + int(n)
                self.counts.updateValue((t,), (have,))
                first = t if first is None else min(first, t)
                total += int(n)
                if have > most or have == most and (peak is None or t < peak):
                    peak, most = t, have
        self.state.update((first, total, peak, most))
        yield pd.DataFrame({"item": [key[0]], "first": [first], "total": [total], "peak": [peak], "peak_n": [most]})

    def close(self) -> None:
        pass


def item_state(s: DataFrame) -> DataFrame:
    """``s`` (item, t) as running states of its items; needs the RocksDB state store."""
    return s.groupBy("item").transformWithStateInPandas(ItemState(), "item string, first long, total long, peak long, peak_n long", "Update", "None")


def fold_in(model: Model, steps: int = 5) -> Callable[[DataFrame], DataFrame]:
    """A function from the newest interval's cells (u, t, v, c) to its context, all else frozen.

    The context is (t, ctx) over time topics, or (t, v, p) over items where the model's is.
    """
    if model.kind not in ("ctm", "cim"):
        raise ValueError("a background isn't an interval's context")

    def over_items(cells: DataFrame) -> DataFrame:
        joined = cells.join(model.users, "u").join(model.items, "v").withColumn("a", F.col("lam") * dot(F.col("theta"), F.col("phi"))).select("t", "v", "c", "lam", "a")
        each = cells.groupBy("t").agg(F.sum("c").alias("s"))
        ctx = cells.groupBy("t", "v").agg(F.sum("c").alias("m")).join(each, "t").select("t", "v", (F.col("m") / F.col("s")).alias("p"))
        for _ in range(steps):
            b = (1 - F.col("lam")) * F.col("p")
            mass = joined.join(ctx, ["t", "v"]).groupBy("t", "v").agg(F.sum(F.when(F.col("a") + b > 0, F.col("c") * b / (F.col("a") + b)).otherwise(F.lit(0.0))).alias("m"))
            ctx = mass.join(mass.groupBy("t").agg(F.sum("m").alias("s")), "t").select("t", "v", F.when(F.col("s") > 0, F.col("m") / F.col("s")).otherwise(F.lit(0.0)).alias("p")).checkpoint()
        return ctx

    def run(cells: DataFrame) -> DataFrame:
        joined = cells.join(model.users, "u").join(model.items, "v")
        k2 = model.params.spec.k2
        ctx = cells.select("t").distinct().withColumn("ctx", F.array(*([F.lit(1.0 / k2)] * k2)))
        for _ in range(steps):
            b = dot(F.col("ctx"), F.col("phix"))
            p = F.col("lam") * dot(F.col("theta"), F.col("phi")) + (1 - F.col("lam")) * b
            g = F.when(p > 0, F.col("c") * (1 - F.col("lam")) / p).otherwise(F.lit(0.0))
            mass = joined.join(F.broadcast(ctx), "t").select("t", F.zip_with(F.transform("phix", lambda x: x * g), "ctx", lambda x, y: x * y).alias("m"))  # a row an interval
            ctx = vector_sum(mass, ["t"], "m", k2).select("t", normalise(F.col("m")).alias("ctx")).checkpoint()
        return ctx

    return run if model.kind == "ctm" else over_items


#: Later than any event: what closes the windows of a stream that has ended.
END = "9000-01-01 00:00:00"
ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def ended(s: DataFrame) -> DataFrame:
    """``s`` with one row at ``END``, so that the watermark passes all others and appending sinks get every window. Its own window stays open and is never written."""
    spark = s.sparkSession
    store = Stored(spark, "end")
    store.put("row", spark.range(1).select(*((F.lit(END) if f.name == "ts" else F.lit(None)).cast(f.dataType).alias(f.name) for f in s.schema)))
    return s.unionByName(spark.readStream.schema(s.schema).parquet(f"{store.root}/row"))


def drain(df: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Run a stream over what there is and return its table: what is appended lies in files, other modes' few rows in the driver."""
    if mode == "append":
        return _appended(df)
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def _appended(df: DataFrame) -> DataFrame:
    """The rows of a stream by way of the shared folder, with states that needn't fit the executors' memory."""
    spark, store, key = df.sparkSession, Stored(df.sparkSession, "drained"), "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, ROCKSDB)
    try:
        q = df.writeStream.outputMode("append").format("parquet").option("path", f"{store.root}/rows").option("checkpointLocation", f"{store.root}/log").trigger(availableNow=True).start()
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{store.root}/rows")
