"""The experiments as queries over the given tables and over planted cuboids, at smoke settings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dualmix.operators import cuboid, evaluation, insight
from dualmix.operators.mixtures import CIM, CTM, Model, TimeTopic
from dualmix.plans import experiments as X
from dualmix.plans.queries import asked, kept, model, purchases, query
from dualmix.sources import planted
from dualmix.sources.scratch import Stored
from dualmix.sources.tables import load


def _activity(s: SparkSession, d: str, days: int) -> DataFrame:
    return kept(s, d, f"activity {days}", lambda: Stored(s, "activity").put("e", cuboid.activity(s, d, days)))


def _news(s: SparkSession, days: int = 1) -> DataFrame:
    return kept(s, "", f"news {days}", lambda: Stored(s, "news").put("c", planted.cuboid(s, planted.NEWS, days)))


def _movies(s: SparkSession) -> DataFrame:
    return kept(s, "", "movies", lambda: Stored(s, "movies").put("c", planted.cuboid(s, planted.MOVIES)))


def _words(s: SparkSession, d: str) -> DataFrame:
    return kept(s, d, "words", lambda: Stored(s, "words").put("d", cuboid.words(s, d)))


def _words_model(s: SparkSession, d: str, name: str) -> Model:
    quick = {"max_iter": 4, "seed": 5}
    make = {"tt": lambda: TimeTopic(3, **quick), "ctm": lambda: CTM(3, 3, **quick), "wctm": lambda: CTM(3, 3, "full", **quick)}[name]
    return kept(s, d, f"words {name}", lambda: make().fit(_words(s, d)))


#: All eight models and the popularity floor, over five folds and their mean, on given and planted cuboids.
X2 = {"": lambda s, d: _activity(s, d, 3), "_purchases": purchases, "_news": lambda s, d: _news(s), "_movies": lambda s, d: _movies(s)}
for _name, _cuboid in X2.items():
    query(f"x2_accuracy{_name}")(lambda s, d, c=_cuboid: X.with_mean(X.accuracy(c(s, d), X.standard_models(4, 3, 4), (1, 5, 10))))

#: Interval lengths in days.
X3_DAYS = range(1, 11)


def x3_models() -> dict[str, X.Fit]:
    quick = {"max_iter": 3, "seed": 5}
    return {
        "TT": X.mixture(lambda: TimeTopic(3, **quick)), "CIM": X.mixture(lambda: CIM(3, **quick)), "CTM": X.mixture(lambda: CTM(3, 3, **quick)),
        "W-CIM": X.mixture(lambda: CIM(3, weighting="full", **quick)), "W-CTM": X.mixture(lambda: CTM(3, 3, "full", **quick)), "TensorMC": X.tensor(dim=4, burn_in=1, samples=2),
    }


@query("x3_interval_length")
def x3_interval_length(s: SparkSession, d: str) -> DataFrame:
    return X.interval_length(lambda n: _activity(s, d, n), x3_models(), X3_DAYS)


#: Numbers of user and time topics, a tenth and a quarter of the published grid's. Each of the 40 points is fitted to one fold.
X4_K1, X4_K2, X4_FOLDS = range(1, 11), (5, 10, 15, 20), (0,)


@query("x4_topic_grid")
def x4_topic_grid(s: SparkSession, d: str) -> DataFrame:
    return X.topic_grid(_activity(s, d, 3), X4_K1, X4_K2, iterations=(2,), folds=X4_FOLDS)


@query("x4_iterations")
def x4_iterations(s: SparkSession, d: str) -> DataFrame:
    """The grid's other axis: how long a model is fitted."""
    return X.topic_grid(_activity(s, d, 3), (4,), (3,), iterations=(1, 2, 4, 8), folds=X4_FOLDS)


@query("x5_online_cost")
def x5_online_cost(s: SparkSession, d: str) -> DataFrame:
    return X.online_cost(model(s, d, "ctm"), asked(purchases(s, d)))


@query("x5_online_cost_tensor")
def x5_online_cost_tensor(s: SparkSession, d: str) -> DataFrame:
    c = purchases(s, d)
    return X.tensor_cost(c, asked(c), (1, 5, 10, 20), dim=4, burn_in=1, samples=2)


@query("x5_online_cost_words")
def x5_online_cost_words(s: SparkSession, d: str) -> DataFrame:
    """A catalogue of another size: words of sources. There are few (source, tenth) pairs, so all are asked."""
    c = _words(s, d)
    return X.online_cost(_words_model(s, d, "ctm"), evaluation.queries_of(c))


@query("x5_online_cost_peaked")
def x5_online_cost_peaked(s: SparkSession, d: str) -> DataFrame:
    """The walk and the scan on topics that favour few items, for two sizes of catalogue."""
    out = None
    for n in (10_000, 60_000):
        one = X.search_cost(*X.peaked(s, n)).select(F.lit(n).alias("items"), "*")
        out = one if out is None else out.union(one)
    return out


def x6_models() -> dict[str, X.Fit]:
    quick = {"max_iter": 3, "seed": 5}
    return {
        "CIM": X.mixture(lambda: CIM(4, **quick)), "CTM": X.mixture(lambda: CTM(4, 3, **quick)), "W-CIM": X.mixture(lambda: CIM(4, weighting="full", **quick)),
        "W-CTM": X.mixture(lambda: CTM(4, 3, "full", **quick)), "PairMF": X.pair_mf(dim=8, epochs=1), "TensorMC": X.tensor(dim=4, burn_in=1, samples=1),
    }


X6 = {"": lambda s, d: _activity(s, d, 3), "_purchases": purchases}
for _name, _cuboid in X6.items():
    query(f"x6_train_cost{_name}")(lambda s, d, c=_cuboid: X.train_cost(c(s, d), x6_models()))


@query("x7_influence")
def x7_influence(s: SparkSession, d: str) -> DataFrame:
    """Planted populations, buyers by market segment, and users of the event cuboid."""
    segments = load(s, d, "customer").select(F.col("c_custkey").alias("u"), F.col("c_mktsegment").alias("segment"))
    e = kept(s, d, "activity wctm", lambda: CTM(4, 3, "full", max_iter=5, seed=5).fit(_activity(s, d, 3)))
    return X.influence(s, 8).union(X.influence_of(model(s, d, "wctm"), "purchases", segments=segments)).union(X.influence_of(e, "events"))


@query("x8_burst_words")
def x8_burst_words(s: SparkSession, d: str) -> DataFrame:
    return X.event_topics(_words(s, d), {name: _words_model(s, d, name) for name in ("tt", "ctm", "wctm")})


@query("topic_recovery")
def topic_recovery(s: SparkSession, d: str) -> DataFrame:
    """How near fitted topics come to planted ones, with and without weights."""
    spec, quick = planted.MOVIES, {"max_iter": 15, "seed": 5}
    return X.recovery(s, spec, {"CTM": lambda: CTM(spec.k1, spec.k2, **quick), "W-CTM": lambda: CTM(spec.k1, spec.k2, "full", **quick)})


@query("x8_burst_topic")
def x8_burst_topic(s: SparkSession, d: str) -> DataFrame:
    return X.burst_topics(s, iterations=8)


@query("x9_release_topic")
def x9_release_topic(s: SparkSession, d: str) -> DataFrame:
    """Brands of the top parts of the plain and the weighted model's time topics."""
    out = None
    for name in ("ctm", "wctm"):
        one = insight.top_items(model(s, d, name), "time", 7).select(F.lit(name).alias("model"), "*")
        out = one if out is None else out.union(one)
    return out.join(load(s, d, "part").select(F.col("p_partkey").alias("v"), "p_brand", "p_type"), "v")


def _brands(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "part").select(F.col("p_partkey").alias("v"), "p_brand")


@query("x9_release_purity")
def x9_release_purity(s: SparkSession, d: str) -> DataFrame:
    """How much of a topic's top items share a brand (purchases) or a planted topic, which has one release interval (movie-like cuboid)."""
    spec, quick = planted.MOVIES, {"max_iter": 8, "seed": 5}
    made = kept(s, "", "movie models", lambda: {name: CTM(spec.k1, spec.k2, w, **quick).fit(_movies(s)) for name, w in (("ctm", "none"), ("wctm", "full"))})
    given = X.topic_purity({name: model(s, d, name) for name in ("ctm", "wctm")}, _brands(s, d), "p_brand")
    return given.select(F.lit("purchases").alias("cuboid"), "*").union(X.topic_purity(made, planted.labels(s, spec), "label").select(F.lit("movies"), "*"))


@query("x10_topic_contrast_purchases")
def x10_topic_contrast_purchases(s: SparkSession, d: str) -> DataFrame:
    """Peak and concentration in time of each topic, with the brand that most of its top parts share."""
    m = model(s, d, "wctm")
    named = X.topic_purity({"wctm": m}, _brands(s, d), "p_brand").drop("model")
    return X.topic_contrast(m, purchases(s, d)).join(named, ["kind", "topic"], "left")


@query("x10_topic_contrast")
def x10_topic_contrast(s: SparkSession, d: str) -> DataFrame:
    m = kept(s, "", "news ctm", lambda: CTM(planted.NEWS.k1, planted.NEWS.k2, "full", max_iter=8, seed=5).fit(_news(s)))
    return X.topic_contrast(m, _news(s))


@query("x11_topic_curves")
def x11_topic_curves(s: SparkSession, d: str) -> DataFrame:
    m = kept(s, d, "activity ctm", lambda: CTM(4, 3, max_iter=5, seed=5).fit(_activity(s, d, 3)))
    return insight.over_time(m, _activity(s, d, 3)).select(F.lit("time").alias("kind"), "topic", "t", "share").union(insight.over_time(m, _activity(s, d, 3), "user").select(F.lit("user"), "topic", "t", "share"))


@query("x11_topic_curves_words")
def x11_topic_curves_words(s: SparkSession, d: str) -> DataFrame:
    m, c = _words_model(s, d, "ctm"), _words(s, d)
    return insight.over_time(m, c).select(F.lit("time").alias("kind"), "topic", "t", "share").union(insight.over_time(m, c, "user").select(F.lit("user"), "topic", "t", "share"))
