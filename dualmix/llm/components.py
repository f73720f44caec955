"""Connected components of a graph that stays distributed."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dualmix.llm.common import Stored

#: Links in a file of a round's table; their number doesn't grow from round to round.
FILE_ROWS = 500_000


def _stars(edges: DataFrame, small: bool) -> DataFrame:
    """Link each node's neighbours (the smaller ones and itself if ``small``, else the larger ones) to its least neighbour."""
    both = edges if small else edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    joined = both.join(least, "u")
    if small:
        return joined.select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))
    return joined.where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))


def connected(edges: DataFrame, store: Stored, name: str) -> DataFrame:
    """u and its component's least node v, for every node of ``edges`` (u, v) that isn't the least itself.

    Alternates linking larger and smaller neighbours to the least one until nothing changes; the
    rounds grow with the logarithm of the nodes. Each round is written and read again.
    """
    def tidy(e: DataFrame) -> DataFrame:
        return e.where(F.col("u") != F.col("v")).select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()

    now, k, mark = store.put(f"{name}-0", tidy(edges)), 0, None
    files = max(1, math.ceil(now.count() / FILE_ROWS))
    while True:
        nxt = store.put(f"{name}-{k + 1}", tidy(_stars(tidy(_stars(now, small=False)), small=True)).coalesce(files))
        found = nxt.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v") % 1_000_003), F.sum(F.xxhash64("v", "u") % 999_983)).first()
        store.drop(f"{name}-{k}")
        now, k = nxt, k + 1
        if found == mark:
            return now
        mark = found
