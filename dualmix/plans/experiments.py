"""Runners of the experiments: accuracy, interval length, topic counts, costs, influence, topics.

Each takes a cuboid (or what makes one) and returns a small DataFrame of results. The loops over models, settings and
folds run on the driver; all data stays in DataFrames.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Sequence
from concurrent.futures import ThreadPoolExecutor
from itertools import product
from threading import Lock

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dualmix.operators import evaluation, factors, insight, popularity, topk
from dualmix.operators import weighting as weights
from dualmix.operators.mixtures import CIM, CTM, WEIGHTS, Model, TimeTopic, UserTopic, fit_together, item_vectors, query_vectors
from dualmix.sources import planted
from dualmix.sources.scratch import Stored

#: Fits under way at a time where only their results matter: each is a sequence of short jobs that leave most of a cluster idle.
AT_ONCE = 6
#: Cells of a cuboid that one task fits: where each fold's training has at most so many, all folds are fitted together, a task for each.
WHOLE_CELLS = 1_000_000
#: Interval lengths under way at a time, and searches of all folds; each has larger plans than a fold's own, which the driver must hold.
LENGTHS, SEARCHES = 2, 3

Fit = Callable[[DataFrame], Callable[[DataFrame, int], DataFrame]]


class Mixture:
    """A fitted mixture as a recommender: (queries, k) -> recommendations. The search reads the items that can be among the k best."""

    def __init__(self, make: Callable[[], object], method: str = "bf"):
        self.make, self.method = make, method

    def __call__(self, c: DataFrame, weighted: Callable[[str], DataFrame] | None = None) -> Callable[[DataFrame, int], DataFrame]:
        """Fit to ``c``; ``weighted`` gives it with a weighting, made once for all models that share it."""
        model = self.make()
        kind = getattr(model, "weighting", "none")
        if weighted is not None and kind != "none":
            c, model.weighting = weighted(kind), "none"
        return self.search(model.fit(c))

    def search(self, m: Model, by: tuple[str, Sequence[int]] | None = None) -> Callable[[DataFrame, int], DataFrame]:
        """``by`` as in ``topk.topk``, for a model of many cuboids."""
        keys, more = ([by[0]], {"by": by}) if by else ([], {})
        return lambda q, k: topk.topk(query_vectors(m, q, "context_only" if m.kind in ("cim", "ctm") else "known", keys), item_vectors(m, keys), k, self.method, m.context if m.kind == "cim" else None, prune=True, **more)


def mixture(make: Callable[[], object], method: str = "bf") -> Mixture:
    return Mixture(make, method)


class Once:
    """Values by key, each made once though several threads ask for it."""

    def __init__(self, make: Callable[[object], object]):
        self.make, self.made, self.guard = make, {}, Lock()

    def __call__(self, key: object) -> object:
        with self.guard:
            lock, value = self.made.setdefault(key, (Lock(), []))
        with lock:
            if not value:
                value.append(self.make(key))
        return value[0]


class PairFactors:
    """The pairwise factors as a recommender; ``together`` fits them to many cuboids, each in a task."""

    def __init__(self, **settings: object):
        self.settings = settings

    def __call__(self, c: DataFrame) -> Callable[[DataFrame, int], DataFrame]:
        f = factors.PairMF(**self.settings).fit(c)
        return lambda q, k: topk.topk(factors.factor_queries(f, q), f.items.select(F.col("id").alias("v"), F.col("vec").alias("ivec")), k, "bf")

    def together(self, c: DataFrame, by: str, values: Sequence[int], store: Stored) -> Callable[[DataFrame, int], DataFrame]:
        users, items, *_ = factors.PairMF(**self.settings).fit_together(c, by, values, store)
        return lambda q, k: topk.topk(factors.factor_queries(factors.Factors(users, items), q, [by]), items.select(by, F.col("id").alias("v"), F.col("vec").alias("ivec")), k, "bf", by=(by, values))


def pair_mf(**settings: object) -> Fit:
    return PairFactors(**settings)


class TensorFactors:
    """The tensor's mean over samples as a recommender; ``together`` fits it to many cuboids, each in a task."""

    def __init__(self, **settings: object):
        self.settings = settings

    def __call__(self, c: DataFrame) -> Callable[[DataFrame, int], DataFrame]:
        samples = factors.TensorMC(**self.settings).fit(c)

        def recommend(q: DataFrame, k: int) -> DataFrame:
            vectors, items = factors.ensemble(samples, q)
            return topk.topk(vectors, items, k, "bf")

        return recommend

    def together(self, c: DataFrame, by: str, values: Sequence[int], store: Stored) -> Callable[[DataFrame, int], DataFrame]:
        model = factors.TensorMC(**self.settings)
        users, items, times = model.fit_together(c, by, values, store)
        scale = 1.0 / model.samples

        def recommend(q: DataFrame, k: int) -> DataFrame:
            vectors = factors.factor_queries(factors.Factors(users, items, times), q, [by]).withColumn("qvec", F.transform("qvec", lambda x: x * scale))
            return topk.topk(vectors, items.select(by, F.col("id").alias("v"), F.col("vec").alias("ivec")), k, "bf", by=(by, values))

        return recommend


def tensor(**settings: object) -> Fit:
    return TensorFactors(**settings)


class Popular:
    def __init__(self, scope: str):
        self.scope = scope

    def __call__(self, c: DataFrame) -> Callable[[DataFrame, int], DataFrame]:
        return lambda q, k: popularity.recommend(c, q, k, self.scope)

    def together(self, c: DataFrame, by: str, values: Sequence[int], store: Stored) -> Callable[[DataFrame, int], DataFrame]:
        return lambda q, k: popularity.recommend(c, q, k, self.scope, [by])


def popular(scope: str) -> Fit:
    return Popular(scope)


def standard_models(k1: int = 8, k2: int = 8, iterations: int = 30, seed: int = 5, factor_models: bool = True) -> dict[str, Fit]:
    s = {"max_iter": iterations, "seed": seed, "tol": 1e-5}
    out = {
        "CIM": mixture(lambda: CIM(k1, **s)), "CTM": mixture(lambda: CTM(k1, k2, **s)), "W-CIM": mixture(lambda: CIM(k1, weighting="full", **s)), "W-CTM": mixture(lambda: CTM(k1, k2, "full", **s)),
        "UT": mixture(lambda: UserTopic(k1, **s)), "TT": mixture(lambda: TimeTopic(k2, **s)), "popular": popular("interval"),
    }
    if factor_models:
        out |= {"PairMF": pair_mf(dim=16, epochs=10), "TensorMC": tensor(dim=6, burn_in=3, samples=6)}
    return out


MEASURES = ("precision", "recall", "f1", "ndcg")


def accuracy(c: DataFrame, models: dict[str, Fit], ks: Sequence[int] = (1, 5, 10, 20), folds: Iterable[int] = range(5), exclude: str = "none") -> DataFrame:
    """(model, fold, k, precision, recall, f1, ndcg, n_queries)"""
    spark = c.sparkSession
    store = Stored(spark, "accuracy")
    split, folds = store.put("folds", evaluation.folds(c)), list(folds)
    sizes = {r.fold: r.n for r in split.groupBy("fold").agg(F.count(F.lit(1)).alias("n")).collect()}
    all_at_once = all(isinstance(fit, (Mixture, PairFactors, TensorFactors, Popular)) for fit in models.values()) and sum(sizes.values()) - min((sizes.get(f, 0) for f in folds), default=0) <= WHOLE_CELLS
    rows = (_together if all_at_once else _one_by_one)(split, models, ks, folds, exclude, store)
    return spark.createDataFrame(rows, "model string, fold int, k int, precision double, recall double, f1 double, ndcg double, n_queries long")


def _together(split: DataFrame, models: dict[str, Fit], ks: Sequence[int], folds: Sequence[int], exclude: str, store: Stored) -> list[tuple]:
    """All folds as one table by ``run``: a fold's models are fitted by a task or a few, searched and measured with the other folds' in a job for each model."""
    spark, by = split.sparkSession, ("run", folds)
    train = split.select(F.explode(F.array(*(F.lit(f) for f in folds))).alias("run"), "*").where("run <> fold").select("run", "u", "t", "v", "c")
    test = split.where(F.col("fold").isin(folds)).withColumnRenamed("fold", "run")
    mixtures = {name: fit for name, fit in models.items() if isinstance(fit, Mixture)}

    def fitted() -> dict[str, Model]:
        weighted = lambda kind: store.put(f"weighted-{kind}", weights.weighted(train, WEIGHTS[kind], "max", None, ("run",)))
        return fit_together(train, {name: fit.make() for name, fit in mixtures.items()}, "run", folds, store, weighted)

    def measured(name: str, found: Callable[[DataFrame, int], DataFrame]) -> list[tuple]:
        recs = store.put(f"recs-{list(models).index(name)}", found(asked, max(ks)))
        return [(name, *r) for r in evaluation.evaluate(recs, test, ks, ["run"]).collect()]

    def factored(at: int, name: str) -> list[tuple]:
        return measured(name, models[name].together(train, "run", folds, Stored(spark, f"factors-{at}")))

    with ThreadPoolExecutor(SEARCHES) as pool:
        start = lambda f, *a: pool.submit(inheritable_thread_target(spark)(f), *a)
        queries = start(lambda: store.put("asked", evaluation.with_skip(evaluation.queries_of(test, ["run"]), train, exclude, ["run"])))
        fits = start(fitted) if mixtures else None
        asked = queries.result()
        runs = [start(factored, at, name) for at, name in enumerate(models) if name not in mixtures]
        runs += [start(measured, name, mixtures[name].search(m, by)) for name, m in (fits.result() if fits else {}).items()]
        rows = [row for run in runs for row in run.result()]
    none = [(name, f, k, *[None] * len(MEASURES), 0) for name in models for f in folds for k in ks]  # folds without a query
    seen = {r[:3] for r in rows}
    return rows + [r for r in none if r[:3] not in seen]


def _one_by_one(split: DataFrame, models: dict[str, Fit], ks: Sequence[int], folds: Sequence[int], exclude: str, store: Stored) -> list[tuple]:
    """A fit for each fold and model, several under way at a time."""
    spark = split.sparkSession

    def sides(fold: int) -> tuple[DataFrame, DataFrame, DataFrame]:
        train, test = split.where(F.col("fold") != fold).drop("fold"), store.put(f"test-{fold}", split.where(F.col("fold") == fold).drop("fold"))
        return train, test, store.put(f"asked-{fold}", evaluation.with_skip(evaluation.queries_of(test), train, exclude))

    side = Once(sides)
    weighted = Once(lambda at: store.put("weighted-{}-{}".format(*at), weights.weighted(side(at[0])[0], WEIGHTS[at[1]])))

    def one(fold: int, at: int, name: str) -> list[tuple]:
        train, test, asked = side(fold)
        fit = models[name]
        found = fit(train, lambda kind: weighted((fold, kind))) if isinstance(fit, Mixture) else fit(train)
        recs = store.put(f"recs-{fold}-{at}", found(asked, max(ks)))
        return [(name, fold, *r) for r in evaluation.evaluate(recs, test, ks).collect()]

    with ThreadPoolExecutor(AT_ONCE) as pool:
        runs = [pool.submit(inheritable_thread_target(spark)(one), fold, at, name) for fold in folds for at, name in enumerate(models)]
        return [row for run in runs for row in run.result()]


def with_mean(found: DataFrame) -> DataFrame:
    """``found`` of ``accuracy`` and, with a null fold, the means over its folds (and all their queries counted)."""
    mean = found.groupBy("model", "k").agg(*(F.avg(m).alias(m) for m in MEASURES), F.sum("n_queries").alias("n_queries"))
    return found.unionByName(mean.withColumn("fold", F.lit(None).cast("int")))


def mean_ndcg(found: DataFrame) -> dict[str, float]:
    """NDCG by model, the mean over folds."""
    return {r.model: r.ndcg for r in with_mean(found).where("fold IS NULL").orderBy("model").collect()}


def interval_length(make: Callable[[int], DataFrame], models: dict[str, Fit], days: Iterable[int] = range(1, 11), k: int = 5) -> DataFrame:
    """(days, model, ndcg): NDCG@k by interval length, the mean over folds."""
    days = list(days)
    spark = make(days[0]).sparkSession

    def one(n: int) -> list[tuple]:
        return [(n, name, ndcg) for name, ndcg in mean_ndcg(accuracy(make(n), models, [k])).items()]

    with ThreadPoolExecutor(LENGTHS) as pool:
        rows = [row for run in [pool.submit(inheritable_thread_target(spark)(one), n) for n in days] for row in run.result()]
    return spark.createDataFrame(rows, "days int, model string, ndcg double")


def topic_grid(c: DataFrame, k1s: Iterable[int], k2s: Iterable[int], k: int = 5, iterations: Iterable[int] = (20,), folds: Iterable[int] = range(5)) -> DataFrame:
    """(k1, k2, iterations, ndcg) of the weighted topic mixture, the mean over ``folds``.

    A longer interval is another cuboid: :func:`interval_length` is that axis.
    """
    points = list(product(k1s, k2s, iterations))
    fits = {str(p): mixture(lambda p=p: CTM(p[0], p[1], "full", max_iter=p[2], tol=0, seed=5)) for p in points}
    got = mean_ndcg(accuracy(c, fits, [k], folds))
    return c.sparkSession.createDataFrame([(*p, got[str(p)]) for p in points], "k1 int, k2 int, iterations int, ndcg double")


def peaked(spark: SparkSession, items: int = 20_000, topics: int = 20, queries: int = 4_096, seed: int = 3) -> tuple[DataFrame, DataFrame]:
    """Query and item vectors whose topics each favour few items, as fitted topics do (powers of hashed draws)."""
    draw = lambda *x: (F.pmod(F.xxhash64(*x, F.lit(seed)), F.lit(1_000_003)).cast("double") + 0.5) / 1_000_003.0
    numbers = F.sequence(F.lit(0), F.lit(topics - 1))
    items_ = spark.range(items).select(F.col("id").alias("v"), F.transform(numbers, lambda z: F.pow(draw(F.col("id"), z), F.lit(40.0))).alias("ivec"))
    asked = spark.range(queries).select(F.col("id").alias("qid"), F.col("id").alias("u"), F.lit(0).alias("t"), F.transform(numbers, lambda z: F.pow(draw(F.col("id"), z + 1000), F.lit(8.0))).alias("qvec"))
    return asked, items_


def search_cost(queries: DataFrame, items: DataFrame, context: DataFrame | None = None, ks: Sequence[int] = (1, 5, 10, 20), methods: Sequence[str] = ("walk", "rounds", "bf")) -> DataFrame:
    """(method, k, n_queries, ms_per_query, examined): wall time of whole batches over their number of queries, on stored lists."""
    spark = queries.sparkSession
    store = Stored(spark, "online")
    q, index = store.put("queries", queries), store.put("index", topk.index_shards(items, ordered=any(m != "bf" for m in methods)))
    n, rows = q.count(), []
    topk.topk(q.where(F.pmod(F.xxhash64("qid"), F.lit(64)) == 0), index, 1, "bf", context).count()  # warm: workers start and read the lists; no figure comes from it
    for method in methods:
        for k in ks:
            began = time.perf_counter()
            r = topk.topk(q, index, k, method, context).groupBy("qid").agg(F.max("examined").alias("e")).agg(F.avg("e")).first()
            rows.append((method, k, n, (time.perf_counter() - began) * 1000 / max(n, 1), float(r[0] or 0)))
    return spark.createDataFrame(rows, "method string, k int, n_queries long, ms_per_query double, examined double")


def online_cost(model: Model, queries: DataFrame, ks: Sequence[int] = (1, 5, 10, 20), methods: Sequence[str] = ("walk", "rounds", "bf")) -> DataFrame:
    """:func:`search_cost` of a model's queries (qid, u, t)."""
    return search_cost(query_vectors(model, queries), item_vectors(model), model.context if model.kind == "cim" else None, ks, methods)


def train_cost(c: DataFrame, models: dict[str, Fit]) -> DataFrame:
    """(model, cells, seconds)"""
    n, rows = c.count(), []
    for name, fit in models.items():
        began = time.perf_counter()
        fit(c)
        rows.append((name, n, time.perf_counter() - began))
    return c.sparkSession.createDataFrame(rows, "model string, cells long, seconds double")


def tensor_cost(c: DataFrame, queries: DataFrame, ks: Sequence[int] = (1, 5, 10, 20), **settings: object) -> DataFrame:
    """:func:`search_cost` of the tensor baseline, which has no lists to walk: signed vectors bound nothing."""
    return search_cost(*factors.ensemble(factors.TensorMC(**settings).fit(c), queries), ks=ks, methods=("bf",))


def influence(spark: SparkSession, iterations: int = 30) -> DataFrame:
    """(population, segment, n, planted, fitted, share_above_half): mean weights of interest on planted movie-like and news-like cuboids."""
    out = None
    for name, spec in {"movies": planted.MOVIES, "news": planted.NEWS}.items():
        m = CTM(spec.k1, spec.k2, "full", max_iter=iterations, seed=5).fit(planted.cuboid(spark, spec))
        one = influence_of(m, name, float(spec.parameters()["lam"].mean()))
        out = one if out is None else out.union(one)
    return out


def influence_of(model: Model, population: str, planted_mean: float | None = None, segments: DataFrame | None = None) -> DataFrame:
    """(population, segment, n, planted, fitted, share_above_half) of a model's users, all together (null segment) and by ``segments`` (u, segment)."""
    seen = (F.count(F.lit(1)).alias("n"), F.lit(planted_mean).cast("double").alias("planted"), F.avg("lam").alias("fitted"), F.avg((F.col("lam") > 0.5).cast("double")).alias("share_above_half"))
    out = model.users.agg(*seen).select(F.lit(None).cast("string").alias("segment"), "*")
    if segments is not None:
        out = out.unionByName(model.users.join(segments, "u").groupBy("segment").agg(*seen))
    return out.select(F.lit(population).alias("population"), "*")


def recovery(spark: SparkSession, spec: planted.Planted, models: dict[str, Callable[[], object]]) -> DataFrame:
    """(model, kind, planted, found, l1): the planted topics, each with the found one that it is matched to."""
    c, rows = Stored(spark, "recovery").put("c", planted.cuboid(spark, spec)), []
    for name, make in models.items():
        m = make().fit(c)
        for kind, column in (("user", "phi"), ("time", "phix")):
            got = evaluation.topic_recovery(m.items.select("v", F.col(column).alias("p")), planted.topics(spark, spec, kind))
            rows += [(name, kind, *r) for r in got]
    return spark.createDataFrame(rows, "model string, kind string, planted int, found int, l1 double")


def event_topics(c: DataFrame, models: dict[str, Model], n: int = 6) -> DataFrame:
    """(model, topic, rank, v, p, users, spike): the top items of time topics, how many users chose each, and its largest interval over its mean one."""
    out = None
    for name, m in models.items():
        one = insight.top_items(m, "user" if m.kind == "tt" else "time", n).select(F.lit(name).alias("model"), "*")
        out = one if out is None else out.union(one)
    out = Stored(c.sparkSession, "events").put("top", out)
    curves = insight.item_curves(c, out.select("v").distinct()).groupBy("v").agg((F.max("n") / F.avg("n")).alias("spike"))
    users = c.join(out.select("v").distinct(), "v", "left_semi").groupBy("v").agg(F.count_distinct("u").alias("users"))
    return out.join(users, "v").join(curves, "v").select("model", "topic", "rank", "v", "p", "users", "spike")


def topic_purity(models: dict[str, Model], attributes: DataFrame, attribute: str, n: int = 7) -> DataFrame:
    """(model, kind, topic, value, purity): the attribute that most of a topic's top items share, for user and time topics."""
    out = None
    for name, m in models.items():
        for kind in ("user", "time"):
            one = insight.purity(insight.top_items(m, kind, n), attributes, attribute).select(F.lit(name).alias("model"), F.lit(kind).alias("kind"), "*")
            out = one if out is None else out.union(one)
    return out


def burst_topics(spark: SparkSession, spec: planted.Planted = planted.NEWS, iterations: int = 30, n: int = 10) -> DataFrame:
    """(model, timely, noise): of the top items of time topics, the shares that are planted bursts and planted always-popular noise."""
    c = planted.cuboid(spark, spec)
    timely = spec.noise_items + (spec.items - spec.noise_items) // 3
    rows = []
    for name, make in {"TT": lambda: TimeTopic(spec.k2, max_iter=iterations, seed=5), "CTM": lambda: CTM(spec.k1, spec.k2, max_iter=iterations, seed=5), "W-CTM": lambda: CTM(spec.k1, spec.k2, "full", max_iter=iterations, seed=5)}.items():
        top = insight.top_items(make().fit(c), "user" if name == "TT" else "time", n)
        r = top.agg(F.avg(F.col("v").between(spec.noise_items, timely - 1).cast("double")), F.avg((F.col("v") < spec.noise_items).cast("double"))).first()
        rows.append((name, r[0], r[1]))
    return spark.createDataFrame(rows, "model string, timely double, noise double")


def topic_contrast(model: Model, c: DataFrame) -> DataFrame:
    """(kind, topic, peak, spike): how concentrated in time user and time topics are."""
    side = lambda kind: insight.spikiness(insight.over_time(model, c, kind)).select(F.lit(kind).alias("kind"), "topic", "peak", "spike")
    return side("user").union(side("time"))
