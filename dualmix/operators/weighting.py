"""Item weights that favour rare and bursty items.

An item's inverse user frequency is ln N less an entropy of its users: ln N(v) at most, or the
exact one. Its burst degree in an interval is the share of the interval's users that chose it, over the share of all
users that ever did.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dualmix.operators import stats


def entropy(c: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(v, entropy) of the scores' shares by user, from sums of one pass over pooled scores."""
    pooled = c.groupBy(*by, "v", "u").agg(F.sum("c").alias("c")).where("c > 0")
    return pooled.groupBy(*by, "v").agg((F.log(F.sum("c")) - F.sum(F.col("c") * F.log("c")) / F.sum("c")).alias("entropy"))


def _with_users(df: DataFrame, c: DataFrame, by: Sequence[str]) -> tuple[DataFrame, Column]:
    """``df`` with the number of all users where it is by key, and that number."""
    if not by:
        return df, F.lit(float(stats.n_users(c)))
    n = c.groupBy(*by).agg(F.count_distinct("u").cast("double").alias("_n"))
    return df.join(F.broadcast(n), [*by]), F.col("_n")  # a row a cuboid


def max_entropy(c: DataFrame) -> DataFrame:
    return stats.item_users(c).select("v", F.log(F.col("n_v").cast("double")).alias("entropy"))


def iuf(c: DataFrame, entropy_mode: str = "max", by: Sequence[str] = ()) -> DataFrame:
    """(v, iuf)"""
    if entropy_mode == "max":
        items, n = _with_users(stats.item_users(c, by=by), c, by)
        return items.select(*by, "v", F.log(n / F.col("n_v")).alias("iuf"))
    items, n = _with_users(entropy(c, by), c, by)
    return items.select(*by, "v", (F.log(n) - F.col("entropy")).alias("iuf"))


def burst(c: DataFrame, max_burst: float | None = None, by: Sequence[str] = ()) -> DataFrame:
    """(v, t, n_v, n_tv, n_t, burst) for each item and interval that occur together."""
    joined = stats.item_interval_users(c, by).join(stats.item_users(c, by=by), [*by, "v"]).join(stats.interval_users(c, by=by), [*by, "t"])
    joined, n = _with_users(joined, c, by)
    b = (F.col("n_tv") / F.col("n_t")) * (n / F.col("n_v"))
    return joined.select(*by, "v", "t", "n_v", "n_tv", "n_t", (b if max_burst is None else F.least(b, F.lit(max_burst))).alias("burst"))


def weights(c: DataFrame, use: Sequence[str] = ("iuf", "burst"), entropy_mode: str = "max", max_burst: float | None = None, by: Sequence[str] = ()) -> DataFrame:
    """(v, t, n_v, n_tv, n_t, iuf, burst, w) with w the product of the weights in ``use``."""
    out = burst(c, max_burst, by).join(iuf(c, entropy_mode, by), [*by, "v"])
    w = F.lit(1.0)
    for name in use:
        w = w * F.col(name)
    return out.select(*by, "v", "t", "n_v", "n_tv", "n_t", "iuf", "burst", w.alias("w"))


def weighted(c: DataFrame, use: Sequence[str] = ("iuf", "burst"), entropy_mode: str = "max", max_burst: float | None = None, by: Sequence[str] = ()) -> DataFrame:
    """The cuboid with score c * w; cells of weight 0 are left out, as a sparse cuboid has none. With ``by``, each of many cuboids is weighted by itself."""
    w = weights(c, use, entropy_mode, max_burst, by).select(*by, "v", "t", "w")
    return c.join(w, [*by, "v", "t"]).select(*by, "u", "t", "v", (F.col("c") * F.col("w")).alias("c")).where("c > 0")
