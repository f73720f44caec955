import math
import shutil

import numpy as np
import pytest
from pyspark.sql import functions as F

from dualmix.operators import cuboid, factors, insight, popularity, relops, topk
from dualmix.operators.em import Params, Spec
from dualmix.operators.evaluation import recovery, topic_recovery
from dualmix.operators.mixtures import CIM, CTM, Model, item_vectors, query_vectors
from dualmix.plans import experiments
from dualmix.plans import queries as Q
from dualmix.sources import planted, tables
from dualmix.sources.scratch import Stored
from dualmix.streaming import events as streams


def test_planted_weights_are_recovered(spark):
    rows = {r.population: r for r in experiments.influence(spark, 12).collect()}
    assert rows["movies"].fitted > rows["news"].fitted + 0.2
    spec = planted.MOVIES
    m = CTM(spec.k1, spec.k2, max_iter=15, seed=5).fit(planted.cuboid(spark, spec))
    assert recovery(m.users, planted.truth(spark, spec)) < 0.25


def test_weighting_prefers_bursts(spark):
    rows = {r.model: r for r in experiments.burst_topics(spark, iterations=10).collect()}
    assert rows["W-CTM"].noise <= rows["CTM"].noise and rows["W-CTM"].timely >= rows["CTM"].timely


def test_planted_draws_do_not_depend_on_partitioning(spark):
    spec = planted.Planted(users=120, events=10)
    a = sorted(map(tuple, planted.sample(spark, spec).collect()))
    spark.dataSource.register(planted.PlantedSource)
    b = sorted(map(tuple, spark.read.format("planted").option("users", 120).option("events", 10).load().collect()))
    assert a == b and len(a) == 1200


def test_files(spark, tmp_path):
    rows = spark.createDataFrame([(1, 5, 2.0), (2, 6, 1.5)], "u long, v long, score double").withColumn("ts", F.lit("2024-01-05 10:00:00").cast("timestamp_ntz")).select("u", "ts", "v", "score")
    rows.write.csv(str(tmp_path / "c"), header=True)
    rows.write.json(str(tmp_path / "j"))
    want = sorted(map(tuple, rows.collect()))
    assert sorted(map(tuple, tables.ratings_csv(spark, str(tmp_path / "c")).collect())) == want
    assert sorted(map(tuple, tables.ratings_json(spark, str(tmp_path / "j")).select("u", "ts", "v", "score").collect())) == want
    c = spark.createDataFrame([(u, t, 1, 1.0) for u in range(4) for t in range(3)], "u long, t int, v long, c double")
    tables.save_partitioned(c, str(tmp_path / "p"))
    plan = tables.partitioned(spark, str(tmp_path / "p")).where("t = 1")
    assert plan.count() == 4 and "PartitionFilters: [isnotnull(t" in plan._jdf.queryExecution().toString()


def test_cuboid_rules(spark):
    c = spark.createDataFrame([(1, 0, 1, 1.0), (1, 0, 2, -1.0)], "u long, t int, v long, c double")
    with pytest.raises(Exception, match="score of 0 or more"):
        cuboid.validated(c).collect()
    assert cuboid.unique(c) and not cuboid.unique(c.union(c))
    rated = spark.createDataFrame([(1, 3.0, 1), (1, 5.0, 2), (1, 4.0, 3)], "u long, r double, at int")
    how = {h: cuboid.explicit(rated, F.col("u"), F.lit(0), F.lit(7), F.col("r"), h, F.col("at")).first().c for h in ("max", "avg", "last")}
    assert how == {"max": 5.0, "avg": 4.0, "last": 4.0}
    some = {h: cuboid.implicit(rated, F.col("u"), F.lit(0), F.lit(7), h, F.col("r")).first().c for h in ("count", "sum", "binary", "log1p")}
    assert some == {"count": 3.0, "sum": 12.0, "binary": 1.0, "log1p": math.log(4)}
    words = spark.createDataFrame([(w,) for w in ["b", "a", None, "c", "b"] + [f"w{i}" for i in range(500)]], "w string")
    got = {r.item: r.v for r in cuboid.densify(words, "w").collect()}
    assert [k for k, _ in sorted(got.items(), key=lambda x: x[1])] == sorted(got) and sorted(got.values()) == list(range(503))


def test_scans_push_down(spark, sf):
    plan = cuboid.purchases(spark, sf)._jdf.queryExecution().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in plan and "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint,o_orderdate:timestamp_ntz>" in plan
    pushed = tables.load(spark, sf, "orders").where(F.col("o_orderstatus") == "O").select("o_orderkey")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(o_orderstatus), EqualTo(o_orderstatus,O)]" in pushed


def test_factor_baselines(spark):
    rows = [(u, t, v, 1.0) for u in range(20) for t in range(2) for v in range(12) if (u + v) % 2 == 0 and (u * v + t) % 3]
    c = Stored(spark, "f").put("c", spark.createDataFrame(rows, "u long, t int, v long, c double"))
    f = factors.PairMF(dim=6, epochs=6, rate=0.1).fit(c)
    again = factors.PairMF(dim=6, epochs=6, rate=0.1).fit(c)
    key = lambda x: sorted((r.id, tuple(r.vec)) for r in x.users.collect())
    assert key(f) == key(again)
    users, items = {r.id: r.vec for r in f.users.collect()}, {r.id: r.vec for r in f.items.collect()}
    score = lambda u, v: sum(a * b for a, b in zip(users[u], items[v]))
    seen = {(u, v) for u, _, v, _ in rows}
    wins = [score(u, v) > score(u, w) for u, v in seen for w in range(12) if (u, w) not in seen]
    assert sum(wins) / len(wins) > 0.7
    kept = factors.TensorMC(dim=3, burn_in=2, samples=3).fit(c)
    q, i = factors.ensemble(kept, spark.createDataFrame([(1, 0, 1)], "qid long, u long, t int"))
    qv, iv = q.first().qvec, {r.v: r.ivec for r in i.collect()}
    mean = sum(sum(a * b for a, b in zip(qv, iv[v])) for u, t, v, _ in rows if u == 0 and t == 1) / sum(u == 0 and t == 1 for u, t, _, _ in rows)
    assert 0.5 < mean < 1.5


def test_popularity_and_relops(spark):
    c = spark.createDataFrame([(1, 0, 5, 2.0), (2, 0, 5, 1.0), (1, 1, 6, 2.5), (1, 3, 6, 2.5)], "u long, t int, v long, c double")
    assert [r.v for r in popularity.popular(c, 2).orderBy("rank").collect()] == [6, 5]
    assert [(r.t, r.n_tv) for r in relops.item_interval_grid(c).where("v = 6").orderBy("t").collect()] == [(1, 1), (2, 0), (3, 1)]
    curves = insight.item_curves(c).where("v = 6").collect()
    assert {r.share for r in curves} == {0.5}
    states = spark.createDataFrame([(1, 0, "a"), (1, 2, None), (2, 5, "z")], "u long, t int, s string")
    got = relops.asof(c.select("u", "t"), states, "u", "s").orderBy("u", "t").collect()
    assert [(r.u, r.t, r.s) for r in got] == [(1, 0, "a"), (1, 1, "a"), (1, 3, None), (2, 0, None)]


@pytest.fixture(scope="module")
def event_folder(spark, sf, tmp_path_factory):
    at = tmp_path_factory.mktemp("events")
    shutil.copy(f"{sf}/events.parquet", at / "a.parquet")
    return str(at)


def test_drained_stream_equals_the_batch(spark, sf, event_folder):
    got = streams.drain(streams.interval_counts(streams.events(spark, event_folder)), "drained_counts")
    batch = tables.load(spark, sf, "events").groupBy("event_type").count()
    assert {(r.event_type, r.n) for r in got.groupBy("event_type").agg(F.sum("n").alias("n")).collect()} == {(r.event_type, r["count"]) for r in batch.collect()}


def test_all_sessions_are_appended_to_files(spark, sf, event_folder):
    got = streams.drain(streams.sessions(streams.ended(streams.events(spark, event_folder))), "drained_sessions", "append")
    assert got.inputFiles() and "drained_sessions" not in [t.name for t in spark.catalog.listTables()]  # no table in the driver
    rows = tables.load(spark, sf, "events")
    assert got.agg(F.sum("n")).first()[0] == rows.count() and got.where("user_id IS NULL").isEmpty()
    assert got.groupBy("user_id").agg(F.sum("n").alias("n")).exceptAll(rows.groupBy("user_id").count()).isEmpty()


def test_late_rows_are_dropped_and_counted(spark, sf, tmp_path):
    rows = tables.load(spark, sf, "events")
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    s = streams.interval_counts(streams.events(spark, str(tmp_path / "in")))
    run = lambda: s.writeStream.outputMode("append").format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    run().awaitTermination()
    late = rows.orderBy("ts").limit(5)
    late.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    q = run()
    q.awaitTermination()
    assert streams.late_report(q)["dropped"] >= 1


@pytest.mark.parametrize("days", [1, 2, 5, 7])
def test_windows_begin_at_the_origin(spark, days):
    rows = spark.createDataFrame([("2024-01-01 00:00:00",)], "ts string").select(F.col("ts").cast("timestamp").alias("ts"))
    assert str(rows.select(streams.interval_window(days).alias("w")).first().w.start) == "2024-01-01 00:00:00"


def test_fold_in_follows_the_newest_interval(spark):
    spec = planted.Planted(users=60, items=90, events=30, k2=4, seed=8)
    c = Stored(spark, "fold").put("c", planted.cuboid(spark, spec))
    m = CTM(spec.k1, spec.k2, max_iter=10, seed=4).fit(c)
    newest = c.where("t = 29")
    got = streams.fold_in(m, 8)(newest).first().ctx
    want = m.context.where("t = 29").first().ctx
    assert abs(sum(got) - 1) < 1e-9 and max(range(4), key=got.__getitem__) == max(range(4), key=want.__getitem__)


def test_fold_in_of_an_item_context(spark):
    spec = planted.Planted(users=60, items=90, events=30, seed=8)
    c = Stored(spark, "fold").put("ci", planted.cuboid(spark, spec))
    m = CIM(3, max_iter=12, seed=4).fit(c)
    got = {r.v: r.p for r in streams.fold_in(m, 6)(c.where("t = 29")).collect()}
    want = {r.v: r.p for r in m.context.where("t = 29").collect()}
    assert abs(sum(got.values()) - 1) < 1e-9 and got.keys() == want.keys()
    assert np.corrcoef([got[v] for v in want], list(want.values()))[0, 1] > 0.9


def test_running_example_of_one_choice(spark):
    """A user who follows their interest with weight 0.64: the parts of one choice's probability, by hand."""
    theta, ctx = [0.5, 0.2, 0.2, 0.1], [0.7, 0.2, 0.1]
    phi = [[0.4, 0.1, 0.1, 0.4], [0.2, 0.5, 0.3, 0.3], [0.4, 0.4, 0.6, 0.3]]
    phix = [[0.6, 0.1, 0.2], [0.3, 0.8, 0.1], [0.1, 0.1, 0.7]]
    params = Params(spark.createDataFrame([(1, theta, 0.64)], "u long, theta array<double>, lam double"), spark.createDataFrame([(v, phi[v], phix[v]) for v in range(3)], "v long, phi array<double>, phix array<double>"), spark.createDataFrame([(0, ctx)], "t int, ctx array<double>"), Spec(4, 3))
    m = Model("ctm", params)
    q = spark.createDataFrame([(5, 1, 0)], "qid long, u long, t int")
    vec = query_vectors(m, q).first().qvec
    assert np.allclose(vec, [0.64 * x for x in theta] + [0.36 * x for x in ctx])
    rows = {r.v: r for r in m.explain(spark.createDataFrame([(1, 0, v) for v in range(3)], "u long, t int, v long")).collect()}
    for v, r in rows.items():
        a, b = np.dot(theta, phi[v]), np.dot(ctx, phix[v])
        assert np.allclose([r.a, r.b, r.p, r.s1], [a, b, 0.64 * a + 0.36 * b, 0.64 * a / (0.64 * a + 0.36 * b)])
    best = [(r["rank"], r.v) for r in topk.topk(query_vectors(m, q), item_vectors(m), 3).orderBy("rank").collect()]
    assert [v for _, v in best] == sorted(rows, key=lambda v: -rows[v].p)


def test_item_state(spark, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    spark.createDataFrame([("a", 1), ("a", 1), ("a", 2), ("b", 5)], "item string, t long").coalesce(1).write.parquet(str(tmp_path / "in"))
    s = spark.readStream.schema("item string, t long").parquet(str(tmp_path / "in"))
    got = streams.drain(streams.item_state(s), "item_states", "update").collect()
    assert {(r["item"], r["first"], r["total"], r["peak"], r["peak_n"]) for r in got} == {("a", 1, 3, 1, 2), ("b", 5, 1, 5, 1)}


def test_entry(spark, sf):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).count() > 0


@pytest.mark.parametrize("name", ["cuboid_e", "cuboid_d", "weighted_cuboid", "ctm_phi", "wcim_context", "tt_loglik", "topk_walk_cim", "topk_exclude_ever", "metrics_ctm", "topic_over_time", "join_asof", "agg_cube", "win_frame", "stream_sessions"])
def test_queries_equal_their_sql(spark, sf, name):
    import duckdb
    import pandas as pd

    import __spark_entry__ as e

    con = duckdb.connect()
    for t in "customer part orders lineitem events documents conversations nation".split():
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got, want = e.queries()[name](spark, sf).toPandas(), con.execute(e.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    cols = sorted(got.columns)
    norm = lambda df: sorted(repr([None if pd.isna(x) else float(x) if isinstance(x, (int, float)) or hasattr(x, "item") else x for x in r]) for r in df[cols].astype(object).itertuples(index=False, name=None))
    assert norm(got) == norm(want)


def test_measures_cover_every_pair_of_the_test_fold(spark, sf):
    test = Q.split(spark, sf)[1]
    pairs = test.select("u", "t").distinct()
    for name in ("ctm", "wcim", "ut", "tt"):
        assert Q.QUERIES[f"metrics_all_{name}"](spark, sf).first().n_queries == pairs.count(), name
    asked = Q.QUERIES["measures_all"](spark, sf)
    assert asked.count() == pairs.count()
    recs, _ = Q.measured_all(spark, sf, "ctm")
    assert recs.select("u", "t").distinct().count() == pairs.count()


def test_tensor_draws_its_hyperparameters(spark):
    rng = np.random.default_rng(2)
    draws = [factors.normal_wishart(400, x.sum(0), x.T @ x, 2.0, rng) for x in [rng.normal([3.0, -1.0], [0.5, 2.0], (400, 2))] for _ in range(200)]
    assert np.allclose(np.mean([m for m, _ in draws], 0), [3, -1], atol=0.25)
    assert np.allclose(np.diag(np.mean([p for _, p in draws], 0)), [4, 0.25], rtol=0.25)
    # few cells a user, all of them 4: fixed means of 0 and precisions would shrink them
    rows = [(u, t, (7 * u + 3 * t) % 30, 4.0) for u in range(120) for t in range(2)]
    c = Stored(spark, "h").put("c", spark.createDataFrame(rows, "u long, t int, v long, c double"))
    q, i = factors.ensemble(factors.TensorMC(dim=2, burn_in=6, samples=3).fit(c), c.select("u", "t").distinct().select((F.col("u") * 2 + F.col("t")).alias("qid"), "u", "t"))
    qv, iv = {(r.u, r.t): r.qvec for r in q.collect()}, {r.v: r.ivec for r in i.collect()}
    scores = [float(np.dot(qv[u, t], iv[v])) for u, t, v, _ in rows]
    assert abs(np.mean(scores) - 4) < 0.2 and np.std(scores) < 0.5
    zero = factors.TensorMC(dim=2, neg_ratio=2)._empty_cells(Stored(spark, "z"), c)
    assert 0 < zero.count() <= 480 and zero.join(c, ["u", "t", "v"]).count() == 0


def test_tensor_draws_the_same_in_blocks_and_by_joins(spark, monkeypatch):
    rng = np.random.default_rng(8)
    rows = {(int(u), int(t), int(v)): float(c) for u, t, v, c in zip(rng.integers(0, 40, 600) * 2**40, rng.integers(-1, 4, 600), rng.integers(-20, 20, 600), rng.integers(1, 5, 600))}
    c = Stored(spark, "b").put("c", spark.createDataFrame([(*key, x) for key, x in rows.items()], "u long, t int, v long, c double"))
    found = []
    for blocks in (0, 1, 5):
        monkeypatch.setattr(factors._Blocks, "number", staticmethod(lambda cells, n=blocks: n))
        monkeypatch.setattr(factors, "TENSOR_SLICE", 50)
        monkeypatch.setattr(factors, "PIECE", 900)
        kept = factors.TensorMC(dim=3, burn_in=1, samples=2).fit(c)
        found.append([{r.id: r.vec for r in part.collect()} for f in kept for part in (f.users, f.items, f.times)])
    for other in found[1:]:
        for want, got in zip(found[0], other):
            assert want.keys() == got.keys() and all(np.allclose(want[i], got[i], rtol=1e-8, atol=1e-8) for i in want)
    assert len(found[0]) == 6 and not np.allclose(found[0][0][0], found[0][3][0])
    z = factors._normals(1, np.arange(-50_000, 50_000), 7, 3)
    assert np.allclose(z.mean(0), 0, atol=0.02) and np.allclose(np.cov(z.T), np.eye(3), atol=0.02)
    assert np.array_equal(z[:9], factors._normals(1, np.arange(-50_000, -49_991), 7, 3)) and not np.allclose(z, factors._normals(0, np.arange(-50_000, 50_000), 7, 3))


def test_heavy_users_are_not_put_into_one_block(spark, monkeypatch):
    c = spark.range(900).select(F.when(F.col("id") < 800, 1).otherwise(F.col("id")).alias("u"), F.lit(0).alias("t"), F.col("id").alias("v"))
    assert factors._Blocks.number(c) == 1
    monkeypatch.setattr(factors, "TENSOR_CELLS", 100)
    assert factors._Blocks.number(c) == 0 and factors._Blocks.number(c.where("u > 1")) > 0


def test_accuracy_covers_all_models_and_folds(spark, monkeypatch):
    from dualmix.plans import workloads

    seen = []
    monkeypatch.setattr(experiments, "accuracy", lambda c, models, ks: seen.append((set(models), ks)) or spark.createDataFrame([("CTM", f, 1, 0.1, 0.1, 0.1, f / 10, 4) for f in range(5)], "model string, fold int, k int, precision double, recall double, f1 double, ndcg double, n_queries long"))
    monkeypatch.setattr(workloads, "_activity", lambda s, d, n: spark.range(1))
    got = Q.QUERIES["x2_accuracy"](spark, "").where("fold IS NULL").collect()
    assert [(r.n_queries, round(r.ndcg, 6)) for r in got] == [(20, 0.2)]
    assert {"CIM", "CTM", "W-CIM", "W-CTM", "UT", "TT", "PairMF", "TensorMC"} <= seen.pop()[0]
    got = Q.QUERIES["x3_interval_length"](spark, "").collect()
    assert len(got) == 10 and all(m == {"TT", "CIM", "CTM", "W-CIM", "W-CTM", "TensorMC"} for m, _ in seen)


def test_accuracy_asks_five_folds(spark):
    rows = [(u, t, v, 1.0) for u in range(12) for t in range(2) for v in range(u % 3, 12, 2)]
    c = Stored(spark, "five").put("c", spark.createDataFrame(rows, "u long, t int, v long, c double"))
    got = experiments.with_mean(experiments.accuracy(c, {"popular": experiments.popular("interval")}, (5,))).collect()
    assert {r.fold for r in got} == {0, 1, 2, 3, 4, None}
    assert sum(r.n_queries for r in got if r.fold is not None) == next(r.n_queries for r in got if r.fold is None)


def test_topics_are_matched_to_the_nearest_planted_ones(spark):
    truth = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 0.5]), (2, [0.0, 0.5])], "v long, p array<double>")
    found = spark.createDataFrame([(1, [0.5, 0.1, 0.0]), (2, [0.5, 0.0, 0.0]), (0, [0.0, 0.9, 0.5]), (7, [0.0, 0.0, 0.5])], "v long, p array<double>")
    assert [(y, x, round(l1, 9)) for y, x, l1 in topic_recovery(found, truth)] == [(1, 0, 0.0), (0, 1, 0.2)]


def test_planted_topics_and_labels(spark):
    spec = planted.Planted(users=10, items=60, noise_items=6, k1=3, k2=2)
    p = planted.topics(spark, spec, "time").collect()
    assert np.allclose(np.sum([r.p for r in p], 0), 1) and len(p) == 60
    names = {r.v: r.label for r in planted.labels(spark, spec).collect()}
    assert {names[v] for v in range(6)} == {"always"}
    for r in p:
        if r.v >= 6 and max(r.p) > 0:
            assert names[r.v] == f"time {int(np.argmax(r.p))}"


def test_weights_by_segment_count_all_users(spark):
    from types import SimpleNamespace

    users = spark.createDataFrame([(1, 0.2), (2, 0.8), (3, 0.9)], "u long, lam double")
    segments = spark.createDataFrame([(1, "a"), (2, "b"), (3, "b")], "u long, segment string")
    got = {r.segment: (r.n, round(r.fitted, 9), r.share_above_half) for r in experiments.influence_of(SimpleNamespace(users=users), "x", None, segments).collect()}
    assert got == {None: (3, round(1.9 / 3, 9), 2 / 3), "a": (1, 0.2, 0.0), "b": (2, 0.85, 1.0)}


def test_top_item_is_ranked_as_in_sql(spark):
    # item ids over 100,000 outweigh a score in the SQL's order
    c = spark.createDataFrame([(1, 0, 5, 2.0), (2, 0, 300_000, 1.0)], "u long, t int, v long, c double")
    assert relops.activity(c).first().top_item == 300_000


def test_models_of_an_experiment_share_weights_and_search_what_can_be_best(spark, monkeypatch):
    from dualmix.operators import evaluation, weighting

    c = Stored(spark, "shared").put("c", planted.cuboid(spark, planted.Planted(users=60, events=12)))
    make = {"W-CTM": lambda: CTM(2, 2, "full", max_iter=2, seed=5), "W-CTM 3": lambda: CTM(3, 2, "full", max_iter=2, seed=5), "CTM": lambda: CTM(2, 2, max_iter=2, seed=5), "CIM": lambda: CIM(2, max_iter=2, seed=5)}
    weighed, pruned, was, search = [], [], weighting.weighted, topk.topk
    monkeypatch.setattr(weighting, "weighted", lambda *a: weighed.append(a) or was(*a))
    monkeypatch.setattr(topk, "topk", lambda *a, **b: pruned.append(b.get("prune")) or search(*a, **b))
    got = {(r.model, r.k): r for r in experiments.accuracy(c, {n: experiments.mixture(f) for n, f in make.items()}, (1, 5), folds=(0,)).collect()}
    assert len(weighed) == 1 and pruned == [True] * 4
    split = evaluation.folds(c)
    train, test = split.where("fold <> 0").drop("fold"), split.where("fold = 0").drop("fold")
    for name, f in make.items():
        m = f().fit(train)
        recs = search(query_vectors(m, evaluation.queries_of(test), "context_only"), item_vectors(m), 5, "bf", m.context if m.kind == "cim" else None)
        for k in (1, 5):  # all items, one model and one k at a time
            want = evaluation.evaluate(recs, test, [k]).first()
            assert got[name, k].n_queries == want.n_queries and np.allclose([got[name, k][x] for x in experiments.MEASURES], [want[x] for x in experiments.MEASURES], rtol=1e-9)
    none = evaluation.evaluate(recs, test.where("false"), [1, 5]).collect()
    assert [(r.k, r.ndcg, r.n_queries) for r in none] == [(1, None, 0), (5, None, 0)]


def test_folds_fitted_together_are_as_fitted_one_by_one(spark, monkeypatch):
    c = Stored(spark, "together").put("c", planted.cuboid(spark, planted.Planted(users=40, events=8)))
    models = experiments.standard_models(2, 2, 2)
    models = {name: models[name] for name in ("CIM", "W-CTM", "UT", "TT", "popular")} | {"PairMF": experiments.pair_mf(dim=3, epochs=2), "TensorMC": experiments.tensor(dim=2, burn_in=1, samples=2)}
    put, written = Stored.put, []
    monkeypatch.setattr(Stored, "put", lambda self, name, *a: written.append(name) or put(self, name, *a))
    rows = lambda: {(r.model, r.fold, r.k): r for r in experiments.accuracy(c, models, (1, 5), (0, 3), "interval").collect()}
    together = rows()
    assert len(written) <= 6 + len(models)  # the folds, the queries, the weighted cells, the mixtures, two factor models, and what each model recommends, whatever the number of folds
    monkeypatch.setattr(experiments, "WHOLE_CELLS", 0)
    one_by_one = rows()
    assert set(together) == set(one_by_one) and len(together) == 7 * 2 * 2
    for key, r in together.items():
        assert r.n_queries == one_by_one[key].n_queries > 0
        assert np.allclose([r[x] for x in experiments.MEASURES], [one_by_one[key][x] for x in experiments.MEASURES], rtol=1e-9)


def test_hash_of_numbers_is_sparks(spark):
    from dualmix.functions.hashing import spark_xxhash64

    ids = [0, 1, -1, 5, 1 << 40, -(1 << 60), 123456789]
    got = [tuple(r) for r in spark.createDataFrame([(a, a * 3 + 1) for a in ids], "a long, b long").select(F.xxhash64("a"), F.xxhash64("a", "b", F.lit(5)), F.xxhash64("a", F.lit(-7))).collect()]
    a = np.array(ids, np.int64)
    assert got == list(zip(*(x.tolist() for x in (spark_xxhash64(a), spark_xxhash64(a, a * 3 + 1, 5), spark_xxhash64(a, -7)))))
