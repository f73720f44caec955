"""Hold-out folds and ranking measures."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def folds(c: DataFrame, n: int = 5) -> DataFrame:
    """``c`` with ``fold``: the items of each (user, interval) are dealt round, from a place that the pair's numbers fix.

    Arithmetic hashes keep the split the same in any engine and for any partitioning.
    """
    u, t, v = (F.col(x).cast("long") for x in ("u", "t", "v"))
    order = F.pmod(u * 31 + t * 17 + v * 7919, F.lit(10007))
    k = F.row_number().over(Window.partitionBy("u", "t").orderBy(order, "v"))
    return c.withColumn("fold", F.pmod(k + F.pmod(u * 13 + t * 7, F.lit(n)), F.lit(n)).cast("int"))


def queries_of(test: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(qid, u, t) of the pairs that have test items; qid = u * 2^20 + t."""
    return test.select(*by, "u", "t").distinct().select(*by, (F.col("u") * (1 << 20) + F.col("t")).alias("qid"), "u", "t")


def with_skip(queries: DataFrame, train: DataFrame, exclude: str = "none", by: Sequence[str] = ()) -> DataFrame:
    """``queries`` with the items to leave out: those the user has in training in the same interval, or ever."""
    if exclude == "none":
        return queries
    keys = [*by, "u", "t"] if exclude == "interval" else [*by, "u"]
    held = train.groupBy(*keys).agg(F.array_sort(F.collect_set("v")).alias("skip"))
    return queries.join(held, keys, "left")


def hits(recs: DataFrame, test: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """``recs`` (u, t, rank, v, ...) with ``hit``, 1 where the item is a test item of (u, t)."""
    marked = test.select(*by, "u", "t", "v").distinct().withColumn("hit", F.lit(1))
    return recs.join(marked, [*by, "u", "t", "v"], "left").withColumn("hit", F.coalesce("hit", F.lit(0)))


def per_query(recs: DataFrame, test: DataFrame, k: int) -> DataFrame:
    """(u, t, n_test, n_hit, precision, recall, f1, ndcg) at ``k`` of every (u, t) with test items."""
    return _per_query(recs, test, [k]).select("u", "t", "n_test", f"at_{k}.*")


def _per_query(recs: DataFrame, test: DataFrame, ks: Sequence[int], by: Sequence[str] = ()) -> DataFrame:
    """(u, t, n_test) with a column at_k for each k, which has what :func:`per_query` says of it; the recommendations are read once for all."""
    n_test = test.select(*by, "u", "t", "v").distinct().groupBy(*by, "u", "t").agg(F.count(F.lit(1)).alias("n_test"))
    gain = F.col("hit") / F.log2(F.col("rank") + 1.0)
    of = lambda x, k: F.sum(F.when(F.col("rank") <= k, x).otherwise(F.lit(0)))
    sums = [s for k in ks for s in (of(F.col("hit"), k).alias(f"n_{k}"), of(gain, k).alias(f"dcg_{k}"))]
    found = hits(recs.where(F.col("rank") <= max(ks)), test, by).groupBy(*by, "u", "t").agg(*sums)
    out = n_test.join(found, [*by, "u", "t"], "left").fillna(0, [x for k in ks for x in (f"n_{k}", f"dcg_{k}")])

    def at(k: int) -> Column:
        n, n_test = F.col(f"n_{k}"), F.col("n_test")
        ideal = F.lit([0.0, *(sum(1 / math.log2(i + 2) for i in range(m)) for m in range(1, k + 1))])
        p, r = n / k, n / n_test
        f1 = F.when(n > 0, 2 * p * r / (p + r)).otherwise(F.lit(0.0))
        ndcg = F.col(f"dcg_{k}") / F.get(ideal, F.least(n_test, F.lit(k)).cast("int"))
        return F.struct(n.alias("n_hit"), p.alias("precision"), r.alias("recall"), f1.alias("f1"), ndcg.alias("ndcg")).alias(f"at_{k}")

    return out.select(*by, "u", "t", "n_test", *(at(k) for k in ks))


def evaluate(recs: DataFrame, test: DataFrame, ks: Sequence[int], by: Sequence[str] = ()) -> DataFrame:
    """(k, precision, recall, f1, ndcg, n_queries): means over queries; with ``by``, of each of many tests."""
    means = [F.struct(F.lit(k).alias("k"), *(F.avg(f"at_{k}.{m}").alias(m) for m in ("precision", "recall", "f1", "ndcg")), F.count(F.lit(1)).alias("n_queries")) for k in ks]
    rows = _per_query(recs, test, ks, by)
    return (rows.groupBy(*by) if by else rows).agg(F.array(*means).alias("means")).select(*by, F.inline("means"))


def recovery(found: DataFrame, truth: DataFrame) -> float:
    """Mean absolute difference of mixing weights (u, lam) from the planted ones."""
    return found.join(truth.select("u", F.col("lam").alias("true")), "u").agg(F.avg(F.abs(F.col("lam") - F.col("true")))).first()[0]


def topic_distances(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(found, planted, l1): the L1 distance of each found topic to each planted one; both sides are (v, p), p an item's weight in every topic.

    An item that one side lacks has no weight there.
    """
    both = found.select("v", F.col("p").alias("f")).join(truth.select("v", F.col("p").alias("g")), "v", "full")
    k, g = (df.agg(F.max(F.size("p")).alias("n")).first().n or 0 for df in (found, truth))
    zeros = lambda n: F.array_repeat(F.lit(0.0), n)
    each = both.select(F.posexplode(F.coalesce("f", zeros(k))).alias("found", "x"), F.coalesce("g", zeros(g)).alias("g"))
    each = each.select("found", "x", F.posexplode("g").alias("planted", "y"))
    return each.groupBy("found", "planted").agg(F.sum(F.abs(F.col("x") - F.col("y"))).alias("l1"))


def topic_recovery(found: DataFrame, truth: DataFrame) -> list[tuple[int, int, float]]:
    """(planted, found, l1) of topics matched one to one, the nearest pair first. The driver sees one number a pair of topics."""
    left = sorted(((r.l1, r.planted, r.found) for r in topic_distances(found, truth).collect()))
    out: list[tuple[int, int, float]] = []
    while left:
        l1, y, x = left[0]
        out.append((y, x, l1))
        left = [z for z in left if z[1] != y and z[2] != x]
    return out
