"""One iteration of EM written from the posteriors, topic by topic: the reference that tests hold the engine against.

It explodes every cell by topic, so it is for small cuboids only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dualmix.operators.em import Params
from dualmix.operators.mixtures import Model


def _share(df: DataFrame, keys: list[str], within: list[str]) -> DataFrame:
    sums = df.groupBy(*keys).agg(F.sum("m").alias("m"))
    return sums.join(sums.groupBy(*within).agg(F.sum("m").alias("s")), within).withColumn("p", F.when(F.col("s") > 0, F.col("m") / F.col("s")).otherwise(F.lit(0.0)))


def _vectors(df: DataFrame, key: str, topic: str, name: str) -> DataFrame:
    return df.groupBy(key).agg(F.transform(F.array_sort(F.collect_list(F.struct(topic, "p"))), lambda x: x["p"]).alias(name))


def step(c: DataFrame, params: Params, kind: str, literal_context: bool = False) -> Params:
    """Parameters after one iteration; ``literal_context`` sums the item context's numerator over items too, as a misprint would."""
    post = Model(kind, params).posteriors(c)
    by_z = post.select("u", "t", "v", F.posexplode(F.transform("pz", lambda x: F.col("c") * x)).alias("z", "m"))
    theta = _vectors(_share(by_z, ["u", "z"], ["u"]), "u", "z", "theta")
    phi = _vectors(_share(by_z, ["v", "z"], ["z"]), "v", "z", "phi")
    lam = post.groupBy("u").agg((F.sum(F.col("c") * F.col("s1")) / F.sum("c")).alias("lam"))
    users = theta.join(lam, "u")
    if kind == "ctm":
        by_x = post.select("t", "v", F.posexplode(F.transform("px", lambda x: F.col("c") * x)).alias("x", "m"))
        context = _vectors(_share(by_x, ["t", "x"], ["t"]), "t", "x", "ctx")
        phix = _vectors(_share(by_x, ["v", "x"], ["x"]), "v", "x", "phix")
        items = phi.join(phix, "v")
    else:
        away = post.select("t", "v", (F.col("c") * F.col("s0")).alias("m"))
        context = _share(away, ["t", "v"], ["t"]).select("t", "v", "p")
        if literal_context:
            context = context.select("t", "v", F.lit(1.0).alias("p"))
        items = phi.withColumn("phix", F.array().cast("array<double>"))
    return Params(users, items, context, params.spec)
