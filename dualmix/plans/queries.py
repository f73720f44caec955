"""One query for each method, variant, baseline, measure and operator, with SQL where SQL can express it.

Fits are kept for a session and a folder, so queries that read the same model share one. Smoke settings: three user topics,
two time topics, three iterations from arithmetic starting values. Searches ask for every (u, t) whose id is divisible by 20.
"""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dualmix.functions import intervals
from dualmix.operators import cuboid, evaluation, factors, insight, popularity, stats, topk, weighting
from dualmix.operators.mixtures import CIM, CTM, Model, TimeTopic, UserTopic, background, conventional, item_vectors, query_vectors
from dualmix.plans import sql as S
from dualmix.sources.scratch import Stored
from dualmix.sources.tables import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
K1, K2, STEPS, TOP = 3, 2, 3, 10
_KEPT: dict[tuple, object] = {}


def query(name: str, sql: str | None = None) -> Callable:
    def add(f: Callable) -> Callable:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def kept(spark: SparkSession, sf_dir: str, key: str, make: Callable[[], object]) -> object:
    """What ``make`` returns, made once for a session and a folder as its files are now."""
    try:
        stamp = tuple(sorted((e.name, e.stat().st_mtime_ns) for e in os.scandir(sf_dir))) if sf_dir else ()
    except OSError:  # not a local folder: its files can't be told apart, so nothing is kept
        return make()
    at = (spark.sparkContext.applicationId, sf_dir, stamp, key)
    if at not in _KEPT:
        _KEPT[at] = make()
    return _KEPT[at]


def rounded(df: DataFrame, digits: dict[str, int]) -> DataFrame:
    return df.select(*(F.round(c, digits[c]).alias(c) if c in digits else F.col(c) for c in df.columns))


def purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kept(spark, sf_dir, "purchases", lambda: Stored(spark, "cuboid").put("p", cuboid.purchases(spark, sf_dir)))


CUBOIDS: dict[str, tuple[Callable, str]] = {
    "p": (cuboid.purchases, S.PURCHASES),
    "p_qty": (lambda s, d: cuboid.purchases(s, d, "sum"), S.PURCHASES_QTY),
    "p_sup": (lambda s, d: cuboid.purchases(s, d, item="l_suppkey"), S.SUPPLIES),
    "p_stars": (lambda s, d: cuboid.purchases(s, d, "explicit"), S.STARS),
    "e": (cuboid.activity, S.activity()),
    "e_value": (lambda s, d: cuboid.activity(s, d, how="sum"), S.activity(score="sum(value)")),
    "e_type": (lambda s, d: cuboid.activity(s, d, kinds_only=True), S.activity(item="kind")),
    "d": (cuboid.words, S.WORDS),
    "v": (cuboid.talk, S.TALK),
}

# Data preparation.
_SUMMARY = "SELECT count(DISTINCT u) AS n_users, count(DISTINCT v) AS n_items, count(DISTINCT t) AS n_intervals, count(*) AS n_cells, round(sum(c), 4) AS total, min(t) AS first_t, max(t) AS last_t FROM c"
for _name, (_make, _sql) in CUBOIDS.items():
    query(f"cuboid_{_name}", f"SELECT u, t, v, round(c, 4) AS c FROM ({_sql})")(lambda s, d, f=_make: rounded(cuboid.validated(f(s, d)), {"c": 4}))
for _name, _at in {"purchases": "p", "events": "e", "documents": "d", "conversations": "v"}.items():
    query(f"stats_{_name}", S.with_([("c", CUBOIDS[_at][1])], _SUMMARY))(lambda s, d, f=CUBOIDS[_at][0]: stats.summary(f(s, d)))
_P = [("c", S.PURCHASES)]
query("user_documents", S.with_(_P, "SELECT u, string_agg(v || ':' || t, ',' ORDER BY v, t) AS pairs FROM c GROUP BY u"))(lambda s, d: cuboid.user_documents(purchases(s, d)).select("u", F.array_join(F.transform("pairs", lambda p: F.concat_ws(":", p["v"], p["t"])), ",").alias("pairs")))
query("min_activity", S.with_(_P, "SELECT u, t, v, c FROM c WHERE u IN (SELECT u FROM c GROUP BY u HAVING count(DISTINCT v) >= 20)"))(lambda s, d: cuboid.min_activity(purchases(s, d), 20))
query("items_per_user", S.with_(_P, "SELECT u, count(DISTINCT v) AS n FROM c GROUP BY u"))(lambda s, d: stats.items_per_user(purchases(s, d)))
query("counters_item", S.with_(_P, "SELECT v, count(DISTINCT u) AS n_v FROM c GROUP BY v"))(lambda s, d: stats.item_users(purchases(s, d)))
query("counters_interval", S.with_(_P, "SELECT t, count(DISTINCT u) AS n_t FROM c GROUP BY t"))(lambda s, d: stats.interval_users(purchases(s, d)))
query("counters_item_interval", S.with_(_P, "SELECT t, v, count(*) AS n_tv FROM c GROUP BY t, v"))(lambda s, d: stats.item_interval_users(purchases(s, d)))
query("interval_by_days", "SELECT event_id, CAST(floor(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) / 3.0) AS INTEGER) AS t FROM events")(lambda s, d: load(s, d, "events").select("event_id", intervals.by_days("ts", 3, cuboid.EVENT_ORIGIN).alias("t")))
query("interval_by_month", "SELECT o_orderkey, CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS INTEGER) AS t FROM orders")(lambda s, d: load(s, d, "orders").select("o_orderkey", intervals.by_month("o_orderdate", cuboid.ORDER_ORIGIN).alias("t")))
query("densify", "SELECT token AS item, row_number() OVER (ORDER BY token) - 1 AS v FROM (SELECT DISTINCT unnest(regexp_extract_all(lower(\"text\"), '[a-z]+')) AS token FROM documents)")(lambda s, d: cuboid.densify(cuboid.tokens(load(s, d, "documents").select("text")), "token"))

# Weighting.
_W = [*_P, *S.counters()]
query("entropy_exact", S.with_(_P, "SELECT v, round(ln(sum(c)) - sum(c * ln(c)) / sum(c), 6) AS entropy FROM (SELECT v, u, sum(c) AS c FROM c GROUP BY v, u) GROUP BY v"))(lambda s, d: rounded(weighting.entropy(purchases(s, d)), {"entropy": 6}))
query("entropy_max", S.with_(_P, "SELECT v, round(ln(CAST(count(DISTINCT u) AS DOUBLE)), 6) AS entropy FROM c GROUP BY v"))(lambda s, d: rounded(weighting.max_entropy(purchases(s, d)), {"entropy": 6}))
query("iuf", S.with_(_W, "SELECT DISTINCT v, round(iuf, 6) AS iuf FROM weight"))(lambda s, d: rounded(weighting.iuf(purchases(s, d)), {"iuf": 6}))
query("iuf_exact", S.with_(_P, "SELECT v, round(ln(CAST((SELECT count(DISTINCT u) FROM c) AS DOUBLE)) - (ln(sum(c)) - sum(c * ln(c)) / sum(c)), 6) AS iuf FROM (SELECT v, u, sum(c) AS c FROM c GROUP BY v, u) GROUP BY v"))(lambda s, d: rounded(weighting.iuf(purchases(s, d), "exact"), {"iuf": 6}))
query("burst", S.with_(_W, "SELECT v, t, n_v, n_tv, n_t, round(burst, 6) AS burst FROM weight"))(lambda s, d: rounded(weighting.burst(purchases(s, d)), {"burst": 6}))
for _name, _use, _expr in (("weights", ("iuf", "burst"), "iuf * burst"), ("weights_iuf_only", ("iuf",), "iuf"), ("weights_burst_only", ("burst",), "burst")):
    query(_name, S.with_(_W, f"SELECT v, t, n_v, n_tv, n_t, round(iuf, 6) AS iuf, round(burst, 6) AS burst, round({_expr}, 6) AS w FROM weight"))(lambda s, d, use=_use: rounded(weighting.weights(purchases(s, d), use), {"iuf": 6, "burst": 6, "w": 6}))
query("weighted_cuboid", S.with_(S.weighted(S.PURCHASES), "SELECT u, t, v, round(c, 6) AS c FROM c"))(lambda s, d: rounded(weighting.weighted(purchases(s, d)), {"c": 6}))
query("weights_degenerate", S.with_([("c", S.activity(item="kind")), *S.counters()], "SELECT v, t, n_v, n_tv, n_t, round(iuf, 6) AS iuf, round(burst, 6) AS burst, round(iuf * burst, 6) AS w FROM weight"))(lambda s, d: rounded(weighting.weights(cuboid.activity(s, d, kinds_only=True)), {"iuf": 6, "burst": 6, "w": 6}))


@query("burst_identity", S.with_(_W, "SELECT v, round(sum(n_t * burst), 4) AS by_burst, round((SELECT n FROM n_all) * sum(n_tv) / CAST(max(n_v) AS DOUBLE), 4) AS by_counts FROM weight GROUP BY v"))
def burst_identity(s: SparkSession, d: str) -> DataFrame:
    c = purchases(s, d)
    n = stats.n_users(c)
    return weighting.burst(c).groupBy("v").agg(F.round(F.sum(F.col("n_t") * F.col("burst")), 4).alias("by_burst"), F.round(n * F.sum("n_tv") / F.max("n_v"), 4).alias("by_counts"))


# Models.
MODELS: dict[str, tuple[Callable[[], object], str, str | None]] = {
    "cim": (lambda n: CIM(K1, max_iter=n, tol=0), "cim", None),
    "ctm": (lambda n: CTM(K1, K2, max_iter=n, tol=0), "ctm", None),
    "wcim": (lambda n: CIM(K1, weighting="full", max_iter=n, tol=0), "cim", "iuf * burst"),
    "wctm": (lambda n: CTM(K1, K2, "full", max_iter=n, tol=0), "ctm", "iuf * burst"),
    "ut": (lambda n: UserTopic(K1, max_iter=n, tol=0), "ut", None),
    "tt": (lambda n: TimeTopic(K1, max_iter=n, tol=0), "tt", None),
}


def model(s: SparkSession, d: str, name: str, train: bool = False, steps: int = STEPS) -> Model:
    def make() -> Model:
        c = split(s, d)[0] if train else purchases(s, d)
        return MODELS[name][0](steps).fit(c)

    return kept(s, d, f"model {name} {train} {steps}", make)


def model_sql(name: str, train: bool = False, steps: int = STEPS) -> list[tuple[str, str]]:
    _, kind, weight = MODELS[name]
    base = [*S.folded(S.PURCHASES)] if train else []
    source = "SELECT * FROM train" if train else S.PURCHASES
    return [*base, *(S.weighted(source, weight) if weight else [("c", source)]), *S.em(kind, K1, K2, steps)]


def long(df: DataFrame, key: str, column: str, topic: str, digits: int) -> DataFrame:
    return df.select(key, F.posexplode(column).alias(topic, "p")).select(key, topic, F.round("p", digits).alias("p"))


def _posterior(s: SparkSession, d: str, name: str) -> DataFrame:
    before = model(s, d, name, steps=STEPS - 1)
    c = weighting.weighted(purchases(s, d)) if MODELS[name][2] else purchases(s, d)
    return before.explain(c).select("u", "t", "v", F.round("s1", 6).alias("s1"))


for _name in ("cim", "ctm", "wcim", "wctm"):
    _ctes, _kind = model_sql(_name), MODELS[_name][1]
    query(f"{_name}_theta", S.with_(_ctes, f"SELECT u, z, round(p, 6) AS p FROM theta_{STEPS}"))(lambda s, d, n=_name: long(model(s, d, n).users, "u", "theta", "z", 6))
    query(f"{_name}_phi", S.with_(_ctes, f"SELECT v, z, round(p, 9) AS p FROM phi_{STEPS}"))(lambda s, d, n=_name: long(model(s, d, n).items, "v", "phi", "z", 9))
    query(f"{_name}_lambda", S.with_(_ctes, f"SELECT u, round(lam, 6) AS lam FROM lam_{STEPS}"))(lambda s, d, n=_name: rounded(model(s, d, n).users.select("u", "lam"), {"lam": 6}))
    query(f"{_name}_switch_posterior", S.with_(_ctes, f"SELECT u, t, v, round(s1, 6) AS s1 FROM post_{STEPS - 1}"))(lambda s, d, n=_name: _posterior(s, d, n))
    query(f"{_name}_loglik", S.with_(_ctes, " UNION ALL ".join(f"SELECT {i} AS i, round(l, 4) AS l FROM like_{i}" for i in range(STEPS))))(lambda s, d, n=_name: s.createDataFrame([(i, round(x, 4)) for i, x in model(s, d, n).trace], "i int, l double"))
    if _kind == "ctm":
        query(f"{_name}_context", S.with_(_ctes, f"SELECT t, x, round(p, 6) AS p FROM ctx_{STEPS}"))(lambda s, d, n=_name: long(model(s, d, n).context, "t", "ctx", "x", 6))
        query(f"{_name}_time_topics", S.with_(_ctes, f"SELECT v, x, round(p, 9) AS p FROM phix_{STEPS}"))(lambda s, d, n=_name: long(model(s, d, n).items, "v", "phix", "x", 9))
    else:
        query(f"{_name}_context", S.with_(_ctes, f"SELECT t, v, round(p, 9) AS p FROM ctx_{STEPS}"))(lambda s, d, n=_name: rounded(model(s, d, n).context.select("t", "v", "p"), {"p": 9}))
for _name, _parts in {"ut": (("theta", "users", "u", "theta", 6), ("phi", "items", "v", "phi", 9)), "tt": (("context", "users", "u", "theta", 6), ("time_topics", "items", "v", "phi", 9))}.items():
    _ctes = model_sql(_name)
    for _part, _of, _key, _col, _digits in _parts:
        query(f"{_name}_{_part}", S.with_(_ctes, f"SELECT {_key}, z, round(p, {_digits}) AS p FROM {_col}_{STEPS}"))(lambda s, d, n=_name, of=_of, k=_key, c=_col, r=_digits: long(getattr(model(s, d, n), of), k, c, "z", r))
    query(f"{_name}_loglik", S.with_(_ctes, " UNION ALL ".join(f"SELECT {i} AS i, round(l, 4) AS l FROM like_{i}" for i in range(STEPS))))(lambda s, d, n=_name: s.createDataFrame([(i, round(x, 4)) for i, x in model(s, d, n).trace], "i int, l double"))

_CTM = model_sql("ctm")
_I = STEPS - 1


@query("ctm_topic_posteriors", S.with_(_CTM, f"SELECT 'z' AS kind, z AS topic, round(sum(r), 4) AS mass FROM jz_{_I} GROUP BY z UNION ALL SELECT 'x', x, round(sum(r), 4) FROM jx_{_I} GROUP BY x"))
def ctm_topic_posteriors(s: SparkSession, d: str) -> DataFrame:
    post = model(s, d, "ctm", steps=_I).posteriors(purchases(s, d))
    side = lambda kind, col: post.select(F.col("c"), F.posexplode(col).alias("topic", "q")).groupBy("topic").agg(F.round(F.sum(F.col("c") * F.col("q")), 4).alias("mass")).select(F.lit(kind).alias("kind"), "topic", "mass")
    return side("z", "pz").union(side("x", "px"))


@query("ctm_q_value", S.with_(_CTM, f"""SELECT round((SELECT sum(j.r * ln(l.lam * th.p * ph.p)) FROM jz_{_I} j JOIN lam_{STEPS} l ON j.u = l.u JOIN theta_{STEPS} th ON j.u = th.u AND j.z = th.z JOIN phi_{STEPS} ph ON j.v = ph.v AND j.z = ph.z WHERE j.r > 0)
    + (SELECT sum(j.r * ln((1 - l.lam) * c.p * ph.p)) FROM jx_{_I} j JOIN lam_{STEPS} l ON j.u = l.u JOIN ctx_{STEPS} c ON j.t = c.t AND j.x = c.x JOIN phix_{STEPS} ph ON j.v = ph.v AND j.x = ph.x WHERE j.r > 0), 3) AS q"""))
def ctm_q_value(s: SparkSession, d: str) -> DataFrame:
    return rounded(model(s, d, "ctm", steps=_I).expected_complete(purchases(s, d), model(s, d, "ctm")), {"q": 3})


@query("ctm_prob", S.with_(model_sql("ctm", steps=STEPS + 1), f"SELECT u, t, v, round(p, 9) AS p FROM post_{STEPS}"))
def ctm_prob(s: SparkSession, d: str) -> DataFrame:
    return rounded(model(s, d, "ctm").prob(purchases(s, d).select("u", "t", "v")), {"p": 9})


@query("ctm_explain", S.with_(model_sql("ctm", steps=STEPS + 1), f"SELECT u, t, v, round(a, 9) AS a, round(b, 9) AS b, round(p, 9) AS p, round(s1, 6) AS s1 FROM post_{STEPS}"))
def ctm_explain(s: SparkSession, d: str) -> DataFrame:
    return rounded(model(s, d, "ctm").explain(purchases(s, d)).select("u", "t", "v", "a", "b", "p", "s1"), {"a": 9, "b": 9, "p": 9, "s1": 6})


@query("ctm_fixed_lambda", S.with_([*_P, *S.em("ctm", K1, K2, 2, learned=False)], "SELECT u, z, round(p, 6) AS p FROM theta_2"))
def ctm_fixed_lambda(s: SparkSession, d: str) -> DataFrame:
    m = kept(s, d, "ctm fixed", lambda: CTM(K1, K2, lam=0.5, max_iter=2, tol=0).fit(purchases(s, d)))
    return long(m.users, "u", "theta", "z", 6)


query("background", S.with_(_P, "SELECT v, round(sum(c) / (SELECT sum(c) FROM c), 9) AS p FROM c GROUP BY v"))(lambda s, d: rounded(background(purchases(s, d)), {"p": 9}))
query("popularity_all", S.with_(_P, f"SELECT rank, v, score FROM (SELECT v, sum(c) AS score, row_number() OVER (ORDER BY sum(c) DESC, v) AS rank FROM c GROUP BY v) WHERE rank <= {TOP}"))(lambda s, d: popularity.popular(purchases(s, d), TOP))
query("popularity_interval", S.with_(_P, f"SELECT t, rank, v, score FROM (SELECT t, v, sum(c) AS score, row_number() OVER (PARTITION BY t ORDER BY sum(c) DESC, v) AS rank FROM c GROUP BY t, v) WHERE rank <= {TOP}"))(lambda s, d: popularity.popular(purchases(s, d), TOP, "interval"))

# Ranking.
_ASK = "SELECT DISTINCT u * 1048576 + t AS qid, u, t FROM {} WHERE (u * 1048576 + t) % 20 = 0"


def asked(c: DataFrame) -> DataFrame:
    return evaluation.queries_of(c).where(F.col("qid") % 20 == 0)


def context_of(m: Model) -> DataFrame | None:
    return m.context if m.kind == "cim" else None


def recommend(m: Model, queries: DataFrame, k: int = TOP, method: str = "walk", **more: object) -> DataFrame:
    q = query_vectors(m, queries)
    if "skip" in queries.columns:
        q = q.join(queries.select("qid", "skip"), "qid")
    return topk.topk(q, item_vectors(m), k, method, context_of(m), **more)


def shown(recs: DataFrame) -> DataFrame:
    return recs.select("qid", "u", "t", F.col("rank").cast("long").alias("rank"), "v", F.round("score", 9).alias("score"))


def topk_sql(name: str, skip: str = "") -> str:
    asks = _ASK.format(f"({S.PURCHASES})")
    return S.with_([*model_sql(name), *S.scores(MODELS[name][1], STEPS, asks), *S.ranked(TOP, skip)], "SELECT qid, u, t, rank, v, round(score, 9) AS score FROM recs")


query("query_vectors", S.with_(_CTM, f"SELECT q.qid, 'z' AS kind, z AS topic, round(lam * p, 6) AS w FROM ({_ASK.format('c')}) q JOIN theta_{STEPS} th ON q.u = th.u JOIN lam_{STEPS} l ON q.u = l.u UNION ALL SELECT q.qid, 'x', x, round((1 - lam) * p, 6) FROM ({_ASK.format('c')}) q JOIN ctx_{STEPS} cx ON q.t = cx.t JOIN lam_{STEPS} l ON q.u = l.u"))(
    lambda s, d: query_vectors(model(s, d, "ctm"), asked(purchases(s, d))).select("qid", F.posexplode("qvec").alias("pos", "w")).select("qid", F.when(F.col("pos") < K1, "z").otherwise("x").alias("kind"), F.when(F.col("pos") < K1, F.col("pos")).otherwise(F.col("pos") - K1).alias("topic"), F.round("w", 6).alias("w"))
)
query("item_vectors", S.with_(_CTM, f"SELECT v, z AS topic, round(p, 9) AS w FROM phi_{STEPS} UNION ALL SELECT v, x + {K1}, round(p, 9) FROM phix_{STEPS}"))(lambda s, d: item_vectors(model(s, d, "ctm")).select("v", F.posexplode("ivec").alias("topic", "p")).select("v", "topic", F.round("p", 9).alias("w")))
query("ranked_lists", S.with_(_CTM, f"SELECT topic, row_number() OVER (PARTITION BY topic ORDER BY p DESC, v) AS rank, v, round(p, 9) AS p FROM (SELECT v, z AS topic, p FROM phi_{STEPS} UNION ALL SELECT v, x + {K1}, p FROM phix_{STEPS})"))(lambda s, d: topk.ranked_lists(item_vectors(model(s, d, "ctm"))).select("topic", "rank", "v", F.round("p", 9).alias("p")))
query("topk_bf", topk_sql("ctm"))(lambda s, d: shown(recommend(model(s, d, "ctm"), asked(purchases(s, d)), method="bf")))
for _name in MODELS:
    query(f"topk_walk_{_name}" if _name not in ("ut", "tt") else f"topk_{_name}", topk_sql(_name))(lambda s, d, n=_name: shown(recommend(model(s, d, n), asked(purchases(s, d)), prune=True)))
query("topk_set_rounds", topk_sql("ctm"))(lambda s, d: shown(recommend(model(s, d, "ctm"), asked(purchases(s, d)), method="rounds")))
query("topk_sharded", topk_sql("ctm"))(lambda s, d: shown(recommend(model(s, d, "ctm"), asked(purchases(s, d)), shards=4)))


@query("topk_rounds", topk_sql("ctm"))
def topk_rounds(s: SparkSession, d: str) -> DataFrame:
    m = model(s, d, "ctm")
    store = Stored(s, "lists")
    lists = store.put("lists", topk.ranked_lists(item_vectors(m)))
    return shown(topk.rounds(query_vectors(m, asked(purchases(s, d))), lists, item_vectors(m), TOP))


for _how, _cond in {"interval": "AND o.t = score.t", "ever": ""}.items():
    query(f"topk_exclude_{_how}", topk_sql("ctm", f"WHERE NOT EXISTS (SELECT 1 FROM c o WHERE o.u = score.u AND o.v = score.v {_cond})"))(lambda s, d, h=_how: shown(recommend(model(s, d, "ctm"), evaluation.with_skip(asked(purchases(s, d)), purchases(s, d), h))))


@query("topk_conventional", S.with_([*_CTM, ("score", f"SELECT q.u, v, sum(th.p * ph.p) AS score FROM (SELECT DISTINCT u FROM c WHERE u % 20 = 0) q JOIN theta_{STEPS} th ON q.u = th.u JOIN phi_{STEPS} ph ON ph.z = th.z GROUP BY q.u, v")], f"SELECT u, rank, v, round(score, 9) AS score FROM (SELECT u, v, score, row_number() OVER (PARTITION BY u ORDER BY score DESC, v) AS rank FROM score) WHERE rank <= {TOP}"))
def topk_conventional(s: SparkSession, d: str) -> DataFrame:
    users = purchases(s, d).select("u").distinct().where(F.col("u") % 20 == 0).select(F.col("u").alias("qid"), "u")
    m = model(s, d, "ctm")
    return topk.topk(conventional(m, users), item_vectors(m), TOP).select("u", F.col("rank").cast("long").alias("rank"), "v", F.round("score", 9).alias("score"))


@query("topk_walk_growth", "SELECT unnest([1, 5, 10, 20]) AS k, TRUE AS bounded, TRUE AS grows")
def topk_walk_growth(s: SparkSession, d: str) -> DataFrame:
    """Whether the walk examines no more items than there are, and no fewer for a larger k, for every query."""
    m = model(s, d, "ctm")
    q, n = query_vectors(m, asked(purchases(s, d))), m.items.count()
    index = Stored(s, "walks").put("index", topk.index_shards(item_vectors(m)))
    out, before = None, None
    for k in (1, 5, 10, 20):
        now = Stored(s, "walks").put(f"k{k}", topk.topk(q, index, k).groupBy("qid").agg(F.max("examined").alias("examined")))
        both = now.withColumn("was", F.lit(0)) if before is None else now.join(before.withColumnRenamed("examined", "was"), "qid")
        one = both.agg(F.lit(k).alias("k"), F.every(F.col("examined") <= n).alias("bounded"), F.every(F.col("examined") >= F.col("was")).alias("grows"))
        out, before = one if out is None else out.union(one), now
    return out


query("join_cross_score", topk_sql("ctm"))(lambda s, d: shown(topk.cross_score(query_vectors(model(s, d, "ctm"), asked(purchases(s, d))), item_vectors(model(s, d, "ctm")), TOP)))
query("topk_stored_index", topk_sql("cim"))(lambda s, d: shown(topk.topk(query_vectors(model(s, d, "cim"), asked(purchases(s, d))), Stored(s, "index").put("i", topk.index_shards(item_vectors(model(s, d, "cim")), 3)), TOP, "walk", context_of(model(s, d, "cim")))))
query("topk_walk_counters")(lambda s, d: recommend(model(s, d, "ctm"), asked(purchases(s, d))).groupBy("qid").agg(F.max("examined").alias("examined"), F.max("accesses").alias("accesses"), F.max("early").alias("early")))


def _pairmf(s: SparkSession, d: str) -> factors.Factors:
    return kept(s, d, "pairmf", lambda: factors.PairMF(dim=8, epochs=2).fit(split(s, d)[0]))


@query("pairmf_recs")
def pairmf_recs(s: SparkSession, d: str) -> DataFrame:
    f = _pairmf(s, d)
    return shown(topk.topk(factors.factor_queries(f, asked(split(s, d)[1])), f.items.select(F.col("id").alias("v"), F.col("vec").alias("ivec")), TOP, "bf"))


@query("tensormc_recs")
def tensormc_recs(s: SparkSession, d: str) -> DataFrame:
    samples = kept(s, d, "tensor", lambda: factors.TensorMC(dim=4, burn_in=1, samples=2).fit(split(s, d)[0]))
    q, items = factors.ensemble(samples, asked(split(s, d)[1]))
    return shown(topk.topk(q, items, TOP, "bf"))


# Measures.
def split(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Training and test cells: fold 0 is the test."""
    f = kept(s, d, "folds", lambda: Stored(s, "folds").put("f", evaluation.folds(purchases(s, d))))
    return f.where("fold <> 0").drop("fold"), f.where("fold = 0").drop("fold")


def measured(s: SparkSession, d: str, name: str) -> tuple[DataFrame, DataFrame]:
    """Recommendations of a model fitted to the training cells, and the test cells of the pairs asked for."""
    test = split(s, d)[1]
    m = model(s, d, name, train=True)
    held = m.users.select("u")
    pairs = asked(test)
    if name != "tt":  # pairs whose user or interval isn't in training can't be asked
        pairs = pairs.join(held, "u", "left_semi")
    recs = kept(s, d, f"recs {name}", lambda: Stored(s, "recs").put("r", recommend(m, pairs, prune=True)))
    return recs, test.join(pairs.select("u", "t"), ["u", "t"], "left_semi")


def measured_all(s: SparkSession, d: str, name: str) -> tuple[DataFrame, DataFrame]:
    """Recommendations for every (u, t) of the test fold, and all of its cells.

    A user who isn't in training is asked by context where the model has one, and is a miss otherwise.
    """
    test = split(s, d)[1]
    m = model(s, d, name, train=True)
    q = query_vectors(m, evaluation.queries_of(test), "context_only" if m.kind in ("cim", "ctm") else "known")
    return kept(s, d, f"all recs {name}", lambda: Stored(s, "recs").put("r", topk.topk(q, item_vectors(m), TOP, "bf", context_of(m), prune=True))), test


def measured_sql(name: str) -> list[tuple[str, str]]:
    asks = _ASK.format("test") + ("" if name == "tt" else f" AND u IN (SELECT u FROM theta_{STEPS})")
    return [*model_sql(name, train=True), ("asked", asks), *S.scores(MODELS[name][1], STEPS, "SELECT * FROM asked"), *S.ranked(TOP), *S.measured(TOP)]


query("folds", S.with_(S.folded(S.PURCHASES), "SELECT u, t, v, c, fold FROM dealt"))(lambda s, d: evaluation.folds(purchases(s, d)))
query("hits", S.with_(measured_sql("ctm"), "SELECT recs.u, recs.t, recs.rank, recs.v, CAST(CASE WHEN test.v IS NULL THEN 0 ELSE 1 END AS INTEGER) AS hit FROM recs LEFT JOIN test ON recs.u = test.u AND recs.t = test.t AND recs.v = test.v"))(lambda s, d: evaluation.hits(*measured(s, d, "ctm")).select("u", "t", F.col("rank").cast("long").alias("rank"), "v", "hit"))
for _m in ("precision", "recall", "f1", "ndcg"):
    query(_m, S.with_(measured_sql("ctm"), f"SELECT u, t, n_test, round({_m}, 6) AS {_m} FROM metric"))(lambda s, d, m=_m: evaluation.per_query(*measured(s, d, "ctm"), TOP).select("u", "t", "n_test", F.round(m, 6).alias(m)))
for _name in MODELS:
    query(f"metrics_{_name}", S.with_(measured_sql(_name), f"SELECT '{_name}' AS model, round(avg(precision), 6) AS precision, round(avg(recall), 6) AS recall, round(avg(f1), 6) AS f1, round(avg(ndcg), 6) AS ndcg, count(*) AS n_queries FROM metric"))(
        lambda s, d, n=_name: rounded(evaluation.evaluate(*measured(s, d, n), [TOP]).select(F.lit(n).alias("model"), "precision", "recall", "f1", "ndcg", "n_queries"), dict.fromkeys(("precision", "recall", "f1", "ndcg"), 6))
    )
# The measures above ask for the pairs of their SQL, every 20th; these cover the whole test fold.
query("hits_all")(lambda s, d: evaluation.hits(*measured_all(s, d, "ctm")).select("u", "t", F.col("rank").cast("long").alias("rank"), "v", "hit"))
query("measures_all")(lambda s, d: rounded(evaluation.per_query(*measured_all(s, d, "ctm"), TOP).select("u", "t", "n_test", "precision", "recall", "f1", "ndcg"), dict.fromkeys(("precision", "recall", "f1", "ndcg"), 6)))
for _name in MODELS:
    query(f"metrics_all_{_name}")(
        lambda s, d, n=_name: rounded(evaluation.evaluate(*measured_all(s, d, n), [TOP]).select(F.lit(n).alias("model"), "precision", "recall", "f1", "ndcg", "n_queries"), dict.fromkeys(("precision", "recall", "f1", "ndcg"), 6))
    )
_LAM = f"(SELECT u, lam FROM lam_{STEPS})"
query("influence_cdf", S.with_(_CTM, f"SELECT i / 100.0 AS x, round((SELECT count(*) FROM {_LAM} WHERE ceil(lam * 100) <= i) / CAST((SELECT count(*) FROM {_LAM}) AS DOUBLE), 6) AS share FROM (SELECT unnest(generate_series(0, 100)) AS i)").replace("i / 100.0 AS x", "round(CAST(i AS DOUBLE) / 100, 2) AS x"))(lambda s, d: rounded(insight.influence_cdf(model(s, d, "ctm").users), {"x": 2, "share": 6}))
query("influence_share_above", S.with_(_CTM, f"SELECT round(avg(CASE WHEN lam > 0.5 THEN 1.0 ELSE 0.0 END), 6) AS share FROM {_LAM}"))(lambda s, d: rounded(insight.share_above(model(s, d, "ctm").users, 0.5), {"share": 6}))
query("influence_by_segment", S.with_(_CTM, f"SELECT c_mktsegment AS segment, count(*) AS n, round(avg(lam), 6) AS mean_lam FROM {_LAM} l JOIN customer ON l.u = c_custkey GROUP BY 1"))(lambda s, d: rounded(insight.influence_by(model(s, d, "ctm").users, load(s, d, "customer").select(F.col("c_custkey").alias("u"), F.col("c_mktsegment").alias("segment")), "segment"), {"mean_lam": 6}))
_TOPS = f"SELECT * FROM (SELECT z AS topic, v, p, row_number() OVER (PARTITION BY z ORDER BY p DESC, v) AS rank FROM phi_{STEPS}) WHERE rank <= 8"
query("topic_top_items", S.with_(_CTM, f"SELECT topic, rank, v, round(p, 9) AS p FROM ({_TOPS})"))(lambda s, d: insight.top_items(model(s, d, "ctm")).select("topic", F.col("rank").cast("long").alias("rank"), "v", F.round("p", 9).alias("p")))
query("topic_labels", S.with_(_CTM, f"SELECT topic, rank, v, p_brand AS brand FROM ({_TOPS}) x JOIN part ON x.v = p_partkey"))(lambda s, d: insight.labels(insight.top_items(model(s, d, "ctm")), load(s, d, "part").select(F.col("p_partkey").alias("v"), F.col("p_brand").alias("brand")), "brand").select("topic", F.col("rank").cast("long").alias("rank"), "v", "brand"))
query("topic_purity", S.with_(_CTM, f"SELECT topic, value, round(n / CAST(total AS DOUBLE), 6) AS purity FROM (SELECT topic, p_brand AS value, count(*) AS n, sum(count(*)) OVER (PARTITION BY topic) AS total, row_number() OVER (PARTITION BY topic ORDER BY count(*) DESC, p_brand DESC) AS k FROM ({_TOPS}) x JOIN part ON x.v = p_partkey GROUP BY topic, p_brand) WHERE k = 1"))(lambda s, d: rounded(insight.purity(insight.top_items(model(s, d, "ctm")), load(s, d, "part").select(F.col("p_partkey").alias("v"), F.col("p_brand").alias("brand")), "brand"), {"purity": 6}))
query("topic_over_time", S.with_(_CTM, f"SELECT x AS topic, t, round(sum(r), 4) AS mass, round(sum(r) / sum(sum(r)) OVER (PARTITION BY x), 6) AS share FROM jx_{_I} GROUP BY x, t"))(lambda s, d: rounded(insight.over_time(model(s, d, "ctm", steps=_I), purchases(s, d)), {"mass": 4, "share": 6}))
query("topic_spikiness", S.with_([*_CTM, ("curve", f"SELECT x AS topic, t, sum(r) AS mass FROM jx_{_I} GROUP BY x, t")], "SELECT topic, peak, round(spike, 6) AS spike FROM (SELECT topic, t AS peak, mass / avg(mass) OVER (PARTITION BY topic) AS spike, row_number() OVER (PARTITION BY topic ORDER BY mass DESC, t) AS k FROM curve) WHERE k = 1"))(lambda s, d: rounded(insight.spikiness(insight.over_time(model(s, d, "ctm", steps=_I), purchases(s, d))), {"spike": 6}))
query("item_curves", S.with_([("c", S.activity())], "SELECT v, t, sum(c) AS n, round(sum(c) / sum(sum(c)) OVER (PARTITION BY v), 6) AS share FROM c GROUP BY v, t"))(lambda s, d: rounded(insight.item_curves(cuboid.activity(s, d)), {"share": 6}))
