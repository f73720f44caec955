import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from dualmix.operators import evaluation, topk
from dualmix.operators.mixtures import CIM, CTM, item_vectors, query_vectors
from dualmix.functions.hashing import even_keys, spark_hash
from dualmix.operators.topk import Index, best_of, deepen, load_index, scan, scan_many, scan_rows, walk, walk_many
from dualmix.sources import planted
from dualmix.sources.scratch import Stored


@settings(max_examples=150, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from([1, 3, 10, 40, 45]), st.booleans())
def test_walks_equal_the_scan(seed, k, ties):
    rng = np.random.default_rng(seed)
    n, z = 40, int(rng.integers(1, 6))
    x = rng.integers(0, 4, (n, z)) / 4 if ties else rng.dirichlet(np.full(n, 0.1), z).T
    q = rng.dirichlet(np.ones(z)) * (rng.random(z) < 0.8)
    index = Index(rng.permutation(1000)[:n], x)
    skip = np.flatnonzero(rng.random(n) < 0.2) if seed % 2 else None
    want = scan(index, q, k, skip)
    for f in (walk, deepen):
        got = f(index, q, k, skip) if f is walk else f(index, q, k, skip, start=2)
        assert list(got[0]) == list(want[0]) and np.allclose(got[1], want[1], rtol=0, atol=1e-12)
        assert got[2][0] <= n


@settings(max_examples=100, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from([1, 3, 10, 40, 45]), st.booleans(), st.booleans())
def test_many_in_step_equal_one_at_a_time(seed, k, ties, own):
    rng = np.random.default_rng(seed)
    n, z, m = 40, int(rng.integers(1, 6)), int(rng.integers(1, 9))
    x = rng.integers(0, 4, (n, z)) / 4 if ties else rng.dirichlet(np.full(n, 0.1), z).T
    qs = rng.dirichlet(np.ones(z + own), m) * (rng.random((m, z + own)) < 0.8)
    index = load_index(Index(rng.permutation(1000)[:n], x).payload(seed % 3 > 0))
    if own:
        index.lists
        some = rng.permutation(n)[:15]
        index.with_own(index.ids[some], rng.integers(1, 5, 15) / 5)
    skips = [np.flatnonzero(rng.random(n) < 0.2) if rng.random() < 0.5 else None for _ in range(m)]
    for many in (scan_many, walk_many):
        for q, skip, got in zip(qs, skips, many(index, qs, k, skips)):
            want = scan(index, q, k, skip)
            assert list(got[0]) == list(want[0]) and list(got[1]) == list(want[1]) and got[2][0] <= n
    if not ties:
        for q, skip, got in zip(qs, skips, walk_many(index, qs, k, skips)):
            assert got[2][:2] == walk(index, q, k, skip)[2][:2]


def test_even_keys(spark):
    ids = np.arange(-50, 1000)
    got = [r.h for r in spark.createDataFrame([(int(i),) for i in ids], "i int").select(F.hash("i").alias("h")).collect()]
    assert got == spark_hash(ids).tolist()
    assert sorted(spark_hash(np.array(even_keys(97))).astype(int) % 97) == list(range(97))


def test_walk_stops_early_on_peaked_topics_and_reads_more_for_larger_k():
    rng = np.random.default_rng(3)
    index = Index(np.arange(2000), rng.dirichlet(np.full(2000, 0.05), 20).T)
    examined = {k: np.mean([walk(index, rng.dirichlet(np.full(20, 0.3)), k)[2][0] for _ in range(30)]) for k in (1, 10)}
    q = rng.dirichlet(np.full(20, 0.3))
    counts = [walk(index, q, k)[2][0] for k in (1, 5, 10, 20)]
    assert examined[10] < 600 and counts == sorted(counts)


def test_the_better_item_replaces_the_kth():
    # the list walked first holds weak items before the best one: swapping on a lower score would lose it
    index = Index(np.arange(4), np.array([[0.5, 0.0], [0.4, 0.1], [0.35, 0.9], [0.3, 0.0]]))
    found, scores, _ = walk(index, np.array([0.6, 0.4]), 1)
    assert found[0] == 2 and abs(scores[0] - (0.35 * 0.6 + 0.9 * 0.4)) < 1e-12


def test_ties_go_to_the_smaller_item():
    index = Index(np.array([5, 3, 9, 1]), np.ones((4, 2)))
    assert [index.ids[i] for i in walk(index, np.array([0.5, 0.5]), 2)[0]] == [1, 3]


def test_negative_vectors_are_refused():
    index = Index(np.arange(3), np.array([[1.0], [-1.0], [0.5]]))
    for f in (walk, deepen):
        with pytest.raises(ValueError, match="negative"):
            f(index, np.array([1.0]), 1)
    assert list(scan(index, np.array([1.0]), 2)[0]) == [0, 2]


@pytest.fixture(scope="module")
def news(spark):
    spec = planted.Planted(users=80, items=150, events=30, seed=3)
    c = Stored(spark, "news").put("c", planted.cuboid(spark, spec, 3))
    return c, CTM(4, 4, max_iter=4, seed=2).fit(c), CIM(4, max_iter=3, seed=2).fit(c)


def as_lists(df):
    return {r.qid: r.l for r in df.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("rank", "v", F.round("score", 10)))).alias("l")).collect()}


@pytest.mark.parametrize("which", [1, 2])
def test_distributed_search_equals_scoring_by_probability(spark, news, which):
    c, m = news[0], news[which]
    asked = evaluation.queries_of(c).limit(60)
    context = m.context if m.kind == "cim" else None
    q, items = query_vectors(m, asked), item_vectors(m)
    scan_ = as_lists(topk.topk(q, items, 5, "bf", context))
    for method, more in (("walk", {}), ("rounds", {}), ("walk", {"shards": 3}), ("bf", {"shards": 5})):
        assert as_lists(topk.topk(q, items, 5, method, context, **more)) == scan_
    stored = Stored(spark, "index").put("i", topk.index_shards(items, 3))
    assert as_lists(topk.topk(q, stored, 5, "walk", context)) == scan_
    p = m.prob(asked.crossJoin(m.items.select("v")))
    best = {r.qid: r.m for r in p.groupBy("qid").agg(F.max("p").alias("m")).collect()}
    assert all(abs(l[0][2] - best[k]) < 1e-9 for k, l in scan_.items())


def test_rounds_as_jobs(spark, news):
    _, m, _ = news
    asked = evaluation.queries_of(news[0]).limit(40)
    q, items = query_vectors(m, asked), item_vectors(m)
    q = q.union(q.limit(1).select(F.lit(-5).cast("long"), "u", "t", F.transform("qvec", lambda x: F.lit(0.0))))  # a query of no weight
    assert as_lists(topk.rounds(q, topk.ranked_lists(items), items, 5, start=5)) == as_lists(topk.topk(q, items, 5, "bf"))


def test_skipped_items_stay_out(spark, news):
    c, m, _ = news
    asked = evaluation.with_skip(evaluation.queries_of(c).limit(30), c, "ever")
    q = query_vectors(m, asked.drop("skip")).join(asked.select("qid", "skip"), "qid")
    got = topk.topk(q, item_vectors(m), 10)
    assert got.join(c.select("u", "v").distinct(), ["u", "v"]).count() == 0 and got.count() == 300


def test_metrics_by_hand(spark):
    recs = spark.createDataFrame([(1, 0, r, v) for r, v in enumerate([7, 8, 9, 10, 11], 1)], "u long, t int, rank int, v long")
    test = spark.createDataFrame([(1, 0, 7), (1, 0, 9), (1, 0, 99), (2, 0, 1)], "u long, t int, v long")
    r = {x.u: x for x in evaluation.per_query(recs, test, 5).collect()}
    ideal = 1 + 1 / np.log2(3) + 1 / 2
    assert (r[1].precision, round(r[1].recall, 9), round(r[1].f1, 9)) == (0.4, round(2 / 3, 9), 0.5) and abs(r[1].ndcg - (1 + 0.5) / ideal) < 1e-12
    assert (r[2].precision, r[2].f1, r[2].ndcg) == (0, 0, 0)
    perfect = spark.createDataFrame([(1, 0, 1, 7), (1, 0, 2, 9), (1, 0, 3, 99)], "u long, t int, rank int, v long")
    assert evaluation.per_query(perfect, test.where("u = 1"), 3).first().ndcg == 1
    assert evaluation.evaluate(recs, test, [5]).first().n_queries == 2


def test_folds_cover_and_balance(spark, sf):
    rows = [(u, u % 3, v, 1.0) for u, n in enumerate([1, 4, 5, 7, 17]) for v in range(n)]
    c = spark.createDataFrame(rows, "u long, t int, v long, c double")
    f = evaluation.folds(c)
    assert f.count() == len(rows)
    for r in f.groupBy("u").pivot("fold", list(range(5))).count().fillna(0).collect():
        sizes = [r[str(k)] for k in range(5)]
        assert max(sizes) - min(sizes) <= 1
    assert sorted(map(tuple, f.repartition(3).collect())) == sorted(map(tuple, evaluation.folds(c.repartition(7)).collect()))


def test_running_example(spark):
    """One user of weight 0.64, four user topics and three time topics over five items, worked by hand."""
    from dualmix.operators.em import Params, Spec
    from dualmix.operators.mixtures import Model

    theta, ctx, lam = np.array([0.5, 0.3, 0.1, 0.1]), np.array([0.7, 0.2, 0.1]), 0.64
    phi = np.array([[0.6, 0.1, 0.1, 0.2], [0.2, 0.6, 0.1, 0.2], [0.1, 0.1, 0.6, 0.2], [0.1, 0.1, 0.1, 0.2], [0.0, 0.1, 0.1, 0.2]])
    phix = np.array([[0.0, 0.2, 0.2], [0.1, 0.2, 0.2], [0.1, 0.2, 0.2], [0.2, 0.2, 0.2], [0.6, 0.2, 0.2]])
    users = spark.createDataFrame([(1, theta.tolist(), lam)], "u long, theta array<double>, lam double")
    items = spark.createDataFrame([(v, phi[v].tolist(), phix[v].tolist()) for v in range(5)], "v long, phi array<double>, phix array<double>")
    m = Model("ctm", Params(users, items, spark.createDataFrame([(9, ctx.tolist())], "t int, ctx array<double>"), Spec(4, 3, "topics"), []))
    # interest: 0.36, 0.31, 0.16, 0.11, 0.06; context: 0.06, 0.13, 0.13, 0.2, 0.48
    interest, timely = phi @ theta, phix @ ctx
    assert np.allclose(interest, [0.36, 0.31, 0.16, 0.11, 0.06]) and np.allclose(timely, [0.06, 0.13, 0.13, 0.2, 0.48])
    want = 0.64 * interest + 0.36 * timely
    asked = spark.createDataFrame([(0, 1, 9)], "qid long, u long, t int")
    vector = query_vectors(m, asked).first().qvec
    assert np.allclose(vector, [0.32, 0.192, 0.064, 0.064, 0.252, 0.072, 0.036])
    for method in ("bf", "walk", "rounds"):
        got = sorted(topk.topk(query_vectors(m, asked), item_vectors(m), 3, method).collect(), key=lambda r: r["rank"])
        assert [r.v for r in got] == [0, 1, 4] and np.allclose([r.score for r in got], [0.252, 0.2452, 0.2112])
    cells = spark.createDataFrame([(1, 9, v) for v in range(5)], "u long, t int, v long")
    for r in m.explain(cells).collect():
        assert np.allclose([r.a, r.b, r.p, r.s1], [interest[r.v], timely[r.v], want[r.v], 0.64 * interest[r.v] / want[r.v]])


@settings(max_examples=150, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from([1, 3, 10]), st.booleans(), st.booleans())
def test_pruned_search_equals_the_scan(seed, k, ties, own):
    rng = np.random.default_rng(seed)
    n, z, m = 300, int(rng.integers(1, 5)), 12
    x = rng.integers(0, 6, (n, z)) / 6 if ties else rng.dirichlet(np.full(n, 0.3), z).T
    qs = rng.dirichlet(np.ones(z + own), m) * (rng.random((m, z + own)) < 0.7)
    index = Index(rng.permutation(1000)[:n], x)
    if own:
        some = rng.permutation(n)[:40]
        index.with_own(index.ids[some], rng.integers(1, 5, 40) / 5)
    less = index.narrowed(k)
    got = scan_rows(less, qs, k) if len(less.ids) > k else None
    walked = walk_many(less, qs, k, [None] * m)
    for i, q in enumerate(qs):
        found, scores, _ = scan(index, q, k)
        if scores[-1] > 0:  # a k-th score of nothing is settled by all items
            assert less.ids[walked[i][0]].tolist() == index.ids[found].tolist() and walked[i][1].tolist() == scores.tolist()
            if got:
                assert less.ids[got[1][got[0] == i]].tolist() == index.ids[found].tolist() and got[2][got[0] == i].tolist() == scores.tolist()
        assert own or [r[1:] for r in best_of(index, q, k)] == list(zip(index.ids[found].tolist(), scores.tolist()))
    if not ties and not own and z == 2:
        assert len(less.ids) < n / 2


@pytest.mark.parametrize("which", [1, 2])
def test_pruned_search_over_shards(spark, news, which):
    c, m = news[0], news[which]
    q, items = query_vectors(m, evaluation.queries_of(c).limit(60)), item_vectors(m)
    q = q.unionByName(q.limit(2).withColumn("qid", -F.col("qid") - 1).withColumn("qvec", F.transform("qvec", lambda x: F.lit(0.0))))  # queries of no weight
    context = m.context if m.kind == "cim" else None
    for k in (2, 5):
        plain = as_lists(topk.topk(q, items, k, "bf", context))
        for method, more in (("bf", {}), ("walk", {}), ("bf", {"shards": 3}), ("walk", {"shards": 3})):
            assert as_lists(topk.topk(q, items, k, method, context, prune=True, **more)) == plain


def test_cross_score_joins_few_items_with_all_queries(spark, news):
    c, m, _ = news
    q, items = query_vectors(m, evaluation.queries_of(c).limit(60)), item_vectors(m)
    q = q.unionByName(q.limit(2).withColumn("qid", -F.col("qid") - 1).withColumn("qvec", F.transform("qvec", lambda x: F.lit(0.0))))
    plain = as_lists(topk.topk(q, items, 2, "bf"))
    assert as_lists(topk.cross_score(q, items, 2)) == plain == as_lists(topk.cross_score(q, items, 2, most=0))
    assert topk.candidates(items, 2).count() < items.count()


def test_single_precision_scan_gives_the_results_of_the_double_one():
    rng = np.random.default_rng(4)
    x = 0.7 + 0.3 * rng.standard_normal((9_000, 8))
    x[:, 6] *= 1e-9
    x[40] = x[30] = x[8_000] = 1.5 * x.max(0)  # equal and best
    x[5_000:5_030] = x[31] * (1 + 1e-12 * np.arange(30)[:, None])  # apart by less than single precision shows
    index = topk.Index(np.arange(9_000) * 3, x)
    qs = rng.standard_normal((700, 8))
    qs[300], qs[1], qs[2], qs[3] = 0, 1e-200 * qs[1], 1e200 * qs[2], np.abs(qs[3])
    qs[4] = 1e7 * np.eye(8)[6]
    for k in (1, 7, 20):
        got = topk.scan_short(index, qs, k)
        want = topk._as_rows(topk.scan_many(index, qs, k, [None] * 700))
        assert all(np.array_equal(a, b) for a, b in zip(got[:3], want[:3])), k
        assert all(np.array_equal(a, b) for a, b in zip(got[3], want[3])), k
    assert topk._possible(index, qs[:200], 20) is not None and topk._possible(index, qs[300:301], 20) is None
    same = topk.Index(np.arange(9_000), np.ones((9_000, 3)))
    assert topk._possible(same, np.ones((2, 3)), 5) is None
    assert topk.scan_short(same, np.ones((2, 3)), 5)[1].tolist() == [0, 1, 2, 3, 4] * 2
    assert len(topk._possible(index, qs[:9], 5)[0]) < 2_000  # few are scored again


def test_cost_of_the_scan_asks_all_queries_for_each_k(spark, monkeypatch):
    from dualmix.plans import experiments

    rng = np.random.default_rng(5)
    vec = lambda n: rng.standard_normal((n, 4)).tolist()
    q = spark.createDataFrame([(i, i, 0, x) for i, x in enumerate(vec(300))], "qid long, u long, t int, qvec array<double>")
    items = spark.createDataFrame(list(enumerate(vec(500))), "v long, ivec array<double>")
    seen, search = [], topk.topk
    monkeypatch.setattr(topk, "topk", lambda queries, index, k, *a: seen.append((k, queries.count())) or search(queries, index, k, *a))
    got = experiments.search_cost(q, items, ks=(1, 5), methods=("bf",)).collect()
    assert [(r.k, r.n_queries, r.examined) for r in got] == [(1, 300, 500.0), (5, 300, 500.0)]
    assert seen[1:] == [(1, 300), (5, 300)] and seen[0][1] < 60


def test_shards_counts_are_added_once(spark):
    rng = np.random.default_rng(6)
    q = spark.createDataFrame([(i, i, 0, x) for i, x in enumerate(rng.standard_normal((30, 4)).tolist())], "qid long, u long, t int, qvec array<double>")
    items = spark.createDataFrame(list(enumerate(rng.standard_normal((90, 4)).tolist())), "v long, ivec array<double>")
    got = topk.topk(q, items, 5, "bf", shards=4)
    assert {(r.examined, r.accesses) for r in got.collect()} == {(90, 90)} and got.count() == 150
    assert got._jdf.queryExecution().optimizedPlan().toString().count("Window [") <= 3


def test_many_sets_are_searched_by_themselves_in_one_search(spark):
    rng = np.random.default_rng(3)
    items = [(run, v, rng.random(3).tolist()) for run in (2, 7) for v in range(90)]
    asked = [(run, q, q, q % 3, rng.random(4).tolist()) for run in (2, 7) for q in range(20)]
    own = [(run, t, v, float(rng.random())) for run in (2, 7) for t in range(3) for v in range(0, 90, 4)]
    i, q, c = (spark.createDataFrame(x, s) for x, s in ((items, "run int, v long, ivec array<double>"), (asked, "run int, qid long, u long, t int, qvec array<double>"), (own, "run int, t int, v long, p double")))
    pick = lambda df, run: df.where(F.col("run") == run).drop("run")
    plain = lambda q: q.withColumn("qvec", F.slice("qvec", 1, 3))
    for shards in (1, 3):
        for ask, context in ((plain, None), (lambda q: q, c)):
            for prune in (False, True):
                got = {(r.run, r.qid, r["rank"]): (r.v, r.score) for r in topk.topk(ask(q), i, 5, "bf", context, shards, prune, by=("run", [2, 7])).collect()}
                want = {(run, r.qid, r["rank"]): (r.v, r.score) for run in (2, 7) for r in topk.topk(ask(pick(q, run)), pick(i, run), 5, "bf", None if context is None else pick(c, run), shards, prune).collect()}
                assert got == want and len(got) == 200
