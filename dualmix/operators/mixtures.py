"""The mixture models, the topic-model baselines, and what is computed from fitted ones.

``CIM`` mixes a user's interest with a context that is a distribution over items, ``CTM`` with one over time
topics; with ``weighting`` both are fitted to the weighted cuboid. ``UserTopic`` and ``TimeTopic`` are topic
models with a fixed background, of users and of intervals.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import asdict, dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dualmix.functions.hashing import even_keys
from dualmix.functions.vectors import argmax, dot, scale
from dualmix.operators import em
from dualmix.operators import weighting as w
from dualmix.operators.em import Params, Spec
from dualmix.sources.scratch import Stored
from dualmix.sources.tables import load_tables, save_tables

WEIGHTS = {"none": (), "full": ("iuf", "burst"), "iuf": ("iuf",), "burst": ("burst",)}


def background(c: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(v, p): each item's share of the total score; with ``by``, of each of many cuboids."""
    if by:
        total = c.groupBy(*by).agg(F.sum("c").alias("s"))
        return c.groupBy(*by, "v").agg(F.sum("c").alias("m")).join(F.broadcast(total), [*by]).select(*by, "v", (F.col("m") / F.col("s")).alias("p"))  # a row a cuboid
    total = c.agg(F.sum("c").alias("s"))
    return c.groupBy("v").agg(F.sum("c").alias("m")).crossJoin(F.broadcast(total)).select("v", (F.col("m") / F.col("s")).alias("p"))  # one row


@dataclass
class Model:
    """A fitted model. ``kind`` is cim, ctm, ut or tt."""

    kind: str
    params: Params

    @property
    def users(self) -> DataFrame:
        return self.params.users

    @property
    def items(self) -> DataFrame:
        return self.params.items

    @property
    def context(self) -> DataFrame:
        return self.params.context

    @property
    def trace(self) -> list[tuple[int, float]]:
        return self.params.trace

    def explain(self, df: DataFrame) -> DataFrame:
        """``df`` (u, t, v, ...) with interest a, context b, probability p, the switch's posterior s1 and the likeliest topics.

        A user or item that the model doesn't know has no interest probability; an unknown interval no context.
        """
        key = "t" if self.kind == "tt" else "u"
        users = self.users.withColumnRenamed("u", key) if self.kind == "tt" else self.users
        out = df.join(users, key, "left").join(self.items, "v", "left")
        zero = F.lit(0.0)
        each = F.zip_with("theta", "phi", lambda x, y: x * y)
        out = out.withColumn("a", F.coalesce(dot(F.col("theta"), F.col("phi")), zero)).withColumn("top_z", argmax(each).cast("int"))
        if self.kind == "ctm":
            out = out.join(self.context, "t", "left").withColumn("b", F.coalesce(dot(F.col("ctx"), F.col("phix")), zero))
            out = out.withColumn("top_x", argmax(F.zip_with("ctx", "phix", lambda x, y: x * y)).cast("int"))
        else:
            on = ["t", "v"] if self.kind == "cim" else ["v"]
            out = out.join(self.context.withColumnRenamed("p", "_b"), on, "left").withColumn("b", F.coalesce("_b", zero)).drop("_b").withColumn("top_x", F.lit(None).cast("int"))
        lam = F.coalesce("lam", zero)
        p = lam * F.col("a") + (1 - lam) * F.col("b")
        out = out.withColumn("p", p)
        return out.withColumn("s1", F.when(F.col("p") > 0, lam * F.col("a") / F.col("p")).otherwise(zero))

    def prob(self, df: DataFrame) -> DataFrame:
        return self.explain(df).select(*df.columns, "p")

    def posteriors(self, df: DataFrame) -> DataFrame:
        """``df`` with s1, s0 and the joint posteriors of user topics (pz) and time topics (px)."""
        out = self.explain(df)
        none = F.array().cast("array<double>")
        over = lambda a, b, whole, share: F.when(whole > 0, F.transform(F.zip_with(a, b, lambda x, y: x * y), lambda x: share * x / whole)).otherwise(F.transform(a, lambda x: F.lit(0.0)))
        s0 = F.when(F.col("p") > 0, 1 - F.col("s1")).otherwise(F.lit(0.0))
        px = over(F.col("ctx"), F.col("phix"), F.col("b"), F.col("s0")) if self.kind == "ctm" else none
        return out.withColumn("s0", s0).withColumn("pz", over(F.col("theta"), F.col("phi"), F.col("a"), F.col("s1"))).withColumn("px", px)

    def log_likelihood(self, c: DataFrame, floor: float = 0.0) -> DataFrame:
        """One row: the log-likelihood of ``c`` and how many cells had no probability (taken at ``floor``, or left out)."""
        p = F.col("p")
        term = F.when(p > 0, F.col("c") * F.log(p)).otherwise(F.col("c") * F.log(F.lit(floor)) if floor else F.lit(0.0))
        return self.explain(c).agg(F.sum(term).alias("log_likelihood"), F.sum((p <= 0).cast("long")).alias("floored"))

    def expected_complete(self, c: DataFrame, new: Model) -> DataFrame:
        """One row: the expectation, under this model's posteriors, of the log-likelihood of ``new`` with its topics known."""
        old = self.posteriors(c).select("u", "t", "v", "c", "s1", "s0", "pz", "px")
        out = old.join(new.users, "u").join(new.items, "v")
        ln = lambda x: F.when(x > 0, F.log(x)).otherwise(F.lit(0.0))
        interest = F.aggregate(F.zip_with("pz", F.zip_with("theta", "phi", lambda x, y: x * y), lambda q, x: q * ln(F.col("lam") * x)), F.lit(0.0), lambda s, x: s + x)
        if self.kind == "ctm":
            out = out.join(new.context, "t")
            other = F.aggregate(F.zip_with("px", F.zip_with("ctx", "phix", lambda x, y: x * y), lambda q, x: q * ln((1 - F.col("lam")) * x)), F.lit(0.0), lambda s, x: s + x)
        else:
            out = out.join(new.context, ["t", "v"] if self.kind == "cim" else ["v"])
            other = F.col("s0") * ln((1 - F.col("lam")) * F.col("p"))
        return out.agg(F.sum(F.col("c") * (interest + other)).alias("q"))

    def save(self, path: str) -> None:
        save_tables({"users": self.users, "items": self.items, "context": self.context}, {"kind": self.kind, "spec": asdict(self.params.spec), "trace": self.trace}, path)


def load_model(spark: SparkSession, path: str) -> Model:
    tables, settings = load_tables(spark, path)
    return Model(settings["kind"], Params(tables["users"], tables["items"], tables["context"], Spec(**settings["spec"]), [tuple(x) for x in settings["trace"]]))


def _weighted(c: DataFrame, weighting: str) -> DataFrame:
    use: Sequence[str] = WEIGHTS[weighting]
    return w.weighted(c, use) if use else c


class CIM:
    """Interest over ``k1`` user topics, context over items. ``lam`` fixes the mixing weight; by default it is learned."""

    kind, context = "cim", "items"

    def __init__(self, k1: int = 60, k2: int = 0, weighting: str = "none", **settings: object):
        self.weighting, self.spec = weighting, Spec(k1, k2, self.context, **settings)

    def fit(self, c: DataFrame, given: Params | None = None) -> Model:
        return Model(self.kind, em.run(_weighted(c, self.weighting), self.spec, given=given, label=self.kind))


class CTM(CIM):
    """Interest over ``k1`` user topics, context over ``k2`` time topics."""

    kind, context = "ctm", "topics"

    def __init__(self, k1: int = 60, k2: int = 40, weighting: str = "none", **settings: object):
        super().__init__(k1, k2, weighting, **settings)


class UserTopic:
    """Topics of users over pooled intervals, with a background of weight ``lam_b``."""

    kind, axis = "ut", "u"

    def __init__(self, k: int = 60, lam_b: float = 0.1, **settings: object):
        self.spec = Spec(k, 0, "fixed", lam=1 - lam_b, **settings)

    def pooled(self, c: DataFrame, by: Sequence[str] = ()) -> DataFrame:
        return c.groupBy(*by, F.col(self.axis).cast("long").alias("u"), "v").agg(F.sum("c").alias("c")).select(*by, "u", F.lit(0).alias("t"), "v", "c")

    def fit(self, c: DataFrame) -> Model:
        return Model(self.kind, em.run(self.pooled(c), self.spec, background(c), label=self.kind))


class TimeTopic(UserTopic):
    """Topics of intervals over pooled users, with a background; an interval takes the place of a user."""

    kind, axis = "tt", "t"


def fit_together(c: DataFrame, models: dict[str, CIM | UserTopic], by: str, values: Sequence[int], store: Stored, weighted: Callable[[str], DataFrame]) -> dict[str, Model]:
    """The models fitted to each of the cuboids that ``c`` holds by the integer column ``by`` (``values``), as models whose parameters have that column too.

    A task holds one cuboid, as given, weighted or pooled, and fits all models of these cells in turn by the kernels of the distributed loop; so it is for cuboids that a
    task can hold. ``weighted`` gives the cuboids with a weighting.
    """
    sides: dict[str, list[str]] = {}
    for name, m in models.items():
        sides.setdefault(m.axis if isinstance(m, UserTopic) else f"weighted {m.weighting}", []).append(name)
    names, kinds, cells = list(models), list(sides), None
    for at, (kind, some) in enumerate(sides.items()):
        m = models[some[0]]
        if isinstance(m, UserTopic):
            one = m.pooled(c, [by]).join(background(c, [by]), [by, "v"])
        else:
            one = (weighted(m.weighting) if m.weighting != "none" else c).withColumn("p", F.lit(0.0))
        one = one.select(by, F.lit(at).alias("side"), *(F.col(x).cast(y).alias(x) for x, y in (("u", "long"), ("t", "int"), ("v", "long"), ("c", "double"), ("p", "double"))))
        cells = one if cells is None else cells.union(one)
    specs = [(names.index(n), kinds.index(kind), models[n].spec) for kind, some in sides.items() for n in some]
    keys = even_keys(len(values) * len(kinds))
    place = {key: (values[i // len(kinds)], i % len(kinds)) for i, key in enumerate(keys)}
    number = F.element_at(F.create_map(*(F.lit(x) for p in enumerate(values) for x in p[::-1])), F.col(by))
    key = F.get(F.array(*(F.lit(x) for x in keys)), number * len(kinds) + F.col("side"))

    def run(rows: pa.Table) -> pa.Table:
        value, side = place[rows["key"][0].as_py()]
        out = []
        for model, kind, spec in specs:
            if kind == side:
                found = em.fit_whole(rows, spec)
                n = found.num_rows
                out.append(found.add_column(0, "model", pa.array([model] * n, pa.int32())).add_column(0, by, pa.array([value] * n, pa.int32())))
        return pa.concat_tables(out)

    dealt = cells.select(key.alias("key"), "u", "t", "v", "c", "p").repartition(len(keys), "key")
    table = store.put("fitted", dealt.groupBy("key").applyInArrow(run, f"{by} int, model int, {em.FITTED}"))
    return {n: Model(m.kind, em.as_params(table.where(F.col("model") == at), m.spec, [], [by])) for at, (n, m) in enumerate(models.items())}


def query_vectors(model: Model, queries: DataFrame, on_missing: str = "known", by: Sequence[str] = ()) -> DataFrame:
    """``queries`` (qid, u, t) with ``qvec``: the user's topics and the context's, mixed; for CIM and background models one more entry weighs the list of items itself.

    ``on_missing``: ``known`` leaves unknown users or intervals out, ``context_only`` lets an unknown user follow the
    context alone, ``interest_only`` an unknown interval the interest alone, ``error`` fails.
    """
    key, users = ("t", model.users.withColumnRenamed("u", "t")) if model.kind == "tt" else ("u", model.users)
    out = queries.join(users, [*by, key], "left")
    k1, k2 = model.params.spec.k1, model.params.spec.k2
    zeros = lambda n: F.array(*([F.lit(0.0)] * n)).cast("array<double>")
    if model.kind == "ctm":
        out = out.join(model.context, [*by, "t"], "left")
    elif model.kind == "cim":
        out = out.join(model.context.select(*by, "t").distinct().withColumn("ctx", F.array(F.lit(1.0))), [*by, "t"], "left")
        k2 = 1
    else:
        out, k2 = out.withColumn("ctx", F.array(F.lit(1.0))), 1
    lost_user, lost_time = F.col("theta").isNull(), F.col("ctx").isNull()
    lam = F.when(lost_user, F.lit(0.0)).otherwise(F.col("lam"))
    if on_missing == "interest_only":
        lam = F.when(lost_time, F.lit(1.0)).otherwise(lam)
    lost = {"known": lost_user | lost_time, "context_only": lost_time, "interest_only": lost_user}.get(on_missing, F.lit(False))
    vec = F.concat(scale(F.coalesce("theta", zeros(k1)), lam), scale(F.coalesce("ctx", zeros(k2)), 1 - lam))
    if on_missing == "error":
        vec = F.when(lost_user | lost_time, F.raise_error(F.lit("a query names an unknown user or interval")).cast("array<double>")).otherwise(vec)
    return out.where(~lost).select(*by, "qid", "u", "t", vec.alias("qvec"))


def item_vectors(model: Model, by: Sequence[str] = ()) -> DataFrame:
    """(v, ivec): user topics' and time topics' weights of each item; background models append the background."""
    if model.kind in ("ut", "tt"):
        return model.items.join(model.context, [*by, "v"]).select(*by, "v", F.concat("phi", F.array("p")).alias("ivec"))
    return model.items.select(*by, "v", F.concat("phi", "phix").alias("ivec"))


def conventional(model: Model, users: DataFrame) -> DataFrame:
    """Query vectors that leave time out: the user's interest alone."""
    k2 = model.params.spec.k2 if model.kind == "ctm" else 1
    zeros = F.array(*([F.lit(0.0)] * k2)).cast("array<double>")
    return users.join(model.users, "u").select("qid", "u", F.lit(None).cast("int").alias("t"), F.concat("theta", zeros).alias("qvec"))


