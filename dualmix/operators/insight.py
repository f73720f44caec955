"""What fitted models say: influence of interest and context, topics' items and times."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dualmix.operators.mixtures import Model


def influence_cdf(users: DataFrame, which: str = "interest", steps: int = 100) -> DataFrame:
    """(x, share): users whose influence weight is ``x`` or less, at ``steps`` + 1 even values of x."""
    w = F.col("lam") if which == "interest" else 1 - F.col("lam")
    n = users.agg(F.count(F.lit(1)).alias("n"))
    binned = users.select(F.ceil(w * steps).cast("int").alias("b")).groupBy("b").agg(F.count(F.lit(1)).alias("c"))
    grid = users.sparkSession.range(steps + 1).select(F.col("id").cast("int").alias("b"))
    held = grid.join(binned, "b", "left").crossJoin(F.broadcast(n))  # one row
    run = F.sum(F.coalesce("c", F.lit(0))).over(Window.orderBy("b"))  # steps + 1 rows
    return held.select((F.col("b") / float(steps)).alias("x"), (run / F.col("n")).alias("share"))


def share_above(users: DataFrame, x: float, which: str = "interest") -> DataFrame:
    w = F.col("lam") if which == "interest" else 1 - F.col("lam")
    return users.agg(F.avg((w > x).cast("double")).alias("share"))


def influence_by(users: DataFrame, attributes: DataFrame, segment: str) -> DataFrame:
    """(segment, n, mean_lam) for attributes (u, segment)."""
    return users.join(attributes, "u").groupBy(segment).agg(F.count(F.lit(1)).alias("n"), F.avg("lam").alias("mean_lam"))


def top_items(model: Model, kind: str = "user", n: int = 8) -> DataFrame:
    """(topic, rank, v, p) of the likeliest items of user or time topics."""
    long = model.items.select("v", F.posexplode("phi" if kind == "user" else "phix").alias("topic", "p"))
    rank = F.row_number().over(Window.partitionBy("topic").orderBy(F.desc("p"), "v"))
    return long.withColumn("rank", rank).where(F.col("rank") <= n).select("topic", "rank", "v", "p")


def over_time(model: Model, c: DataFrame, kind: str = "time") -> DataFrame:
    """(topic, t, mass, share): expected score of each topic by interval, and its share of the topic's total."""
    post = model.posteriors(c).select("t", "c", F.posexplode("px" if kind == "time" else "pz").alias("topic", "q"))
    mass = post.groupBy("topic", "t").agg(F.sum(F.col("c") * F.col("q")).alias("mass"))
    return mass.withColumn("share", F.col("mass") / F.sum("mass").over(Window.partitionBy("topic")))


def spikiness(curves: DataFrame) -> DataFrame:
    """(topic, peak, spike): the interval of a topic's largest mass, and that mass over the mean of its intervals."""
    return curves.groupBy("topic").agg(F.max_by("t", F.struct("mass", -F.col("t"))).alias("peak"), (F.max("mass") / F.avg("mass")).alias("spike"))


def item_curves(c: DataFrame, items: DataFrame | None = None) -> DataFrame:
    """(v, t, n, share): how often items were chosen by interval, and the share of the item's total."""
    rows = c if items is None else c.join(items.select("v"), "v", "left_semi")
    n = rows.groupBy("v", "t").agg(F.sum("c").alias("n"))
    return n.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy("v")))


def labels(top: DataFrame, attributes: DataFrame, attribute: str) -> DataFrame:
    """``top`` with an attribute of its items."""
    return top.join(attributes.select("v", attribute), "v").select("topic", "rank", "v", "p", attribute)


def purity(top: DataFrame, attributes: DataFrame, attribute: str) -> DataFrame:
    """(topic, value, purity): each topic's most frequent attribute value among its top items, and its share of them."""
    counts = labels(top, attributes, attribute).groupBy("topic", attribute).agg(F.count(F.lit(1)).alias("n"))
    best = counts.groupBy("topic").agg(F.max_by(attribute, F.struct("n", attribute)).alias("value"), F.max("n").alias("most"), F.sum("n").alias("all"))
    return best.select("topic", "value", (F.col("most") / F.col("all")).alias("purity"))
