import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from dualmix.operators import cuboid, em, literal, mixtures, weighting
from dualmix.operators.em import Spec
from dualmix.operators.mixtures import CIM, CTM, Model, TimeTopic, UserTopic, load_model
from dualmix.sources.scratch import Stored

U, T, V = 12, 5, 15


@pytest.fixture(scope="module")
def cells(spark):
    rng = random.Random(1)
    rows = sorted({(u, t, rng.randrange(V)) for u in range(U) for t in range(T) for _ in range(3)})
    return Stored(spark, "cells").put("c", spark.createDataFrame([(u, t, v, float(rng.randint(1, 4))) for u, t, v in rows], "u long, t int, v long, c double"))


def flat(params):
    out = {("theta", r.u): np.array(r.theta) for r in params.users.collect()} | {("lam", r.u): np.array([r.lam]) for r in params.users.collect()}
    for r in params.items.collect():
        out |= {("phi", r.v): np.array(r.phi), ("phix", r.v): np.array(r.phix)}
    for r in params.context.collect():
        d = r.asDict()
        out[("ctx", d.get("t"), d.get("v"))] = np.array(d["ctx"]) if "ctx" in d else np.array([r.p])
    return out


def far(a, b):
    assert a.keys() == b.keys()
    return max(np.abs(a[k] - b[k]).max(initial=0) for k in a)


@pytest.mark.parametrize("kind,spec", [("ctm", Spec(3, 2, "topics", max_iter=1)), ("cim", Spec(3, 0, "items", max_iter=1))])
def test_block_sums_equal_the_posteriors(spark, cells, kind, spec):
    given = em.start(cells, spec)
    engine = em.run(cells, spec, given=given)
    assert far(flat(engine), flat(literal.step(cells, given, kind))) < 1e-12


@pytest.mark.parametrize("block", [7, 40, 10**6])
def test_blocks_do_not_matter(spark, cells, block, monkeypatch):
    spec = Spec(3, 2, max_iter=2, tol=0)
    want = flat(em.run(cells, spec))
    monkeypatch.setattr(em.lay_out, "__defaults__", (block,))
    assert far(flat(em.run(cells, spec)), want) < 1e-12


@pytest.mark.parametrize("kind", ["items", "topics"])
def test_ids_of_any_size_are_told_apart(spark, cells, kind):
    far_off = {v: (v % 5) + (v // 5) * (1 << 44) - (1 << 50) for v in range(V)}  # many agree in their lower bits
    moved = cells.withColumn("v", F.col("v") % 5 + F.floor(F.col("v") / 5).cast("long") * (1 << 44) - (1 << 50)).withColumn("u", F.col("u") * (1 << 45) - 7)
    spec = Spec(3, 2 if kind == "topics" else 0, kind, max_iter=3, tol=0)
    given = em.start(cells, spec)
    back = {v: k for k, v in far_off.items()}
    there = em.Params(
        given.users.withColumn("u", F.col("u") * (1 << 45) - 7),
        given.items.withColumn("v", F.col("v") % 5 + F.floor(F.col("v") / 5).cast("long") * (1 << 44) - (1 << 50)),
        given.context if kind == "topics" else given.context.withColumn("v", F.col("v") % 5 + F.floor(F.col("v") / 5).cast("long") * (1 << 44) - (1 << 50)),
        spec,
    )
    got = flat(em.run(moved, spec, given=there))
    renamed = {}
    for k, x in got.items():
        if k[0] in ("theta", "lam"):
            renamed[k[0], (k[1] + 7) >> 45] = x
        elif k[0] == "ctx":
            renamed["ctx", k[1], back.get(k[2], k[2])] = x
        else:
            renamed[k[0], back[k[1]]] = x
    assert far(renamed, flat(em.run(cells, spec, given=given))) < 1e-12


def test_grid_sends_least():
    assert em.grid(10, 10_000, 3, 5, 8) == (1, 8) and em.grid(10_000, 10, 3, 5, 8) == (8, 1)
    a, s = em.grid(15_000, 20_000, 61, 101, 8)
    assert a * s >= 8 and a * 20_000 * 101 + s * 15_000 * 61 <= 8 * 20_000 * 101


MAKERS = {"cim": lambda **s: CIM(3, **s), "ctm": lambda **s: CTM(3, 2, **s), "wcim": lambda **s: CIM(3, weighting="full", **s), "wctm": lambda **s: CTM(3, 2, "full", **s), "ut": lambda **s: UserTopic(3, **s), "tt": lambda **s: TimeTopic(3, **s)}


@pytest.mark.parametrize("name", MAKERS)
def test_likelihood_never_falls_and_distributions_sum_to_one(spark, cells, name):
    m = MAKERS[name](max_iter=5, tol=0, seed=3).fit(cells)
    trace = [x for _, x in m.trace]
    assert all(b >= a - 1e-9 * abs(a) for a, b in zip(trace, trace[1:]))
    users, items = m.users.collect(), m.items.collect()
    assert all(abs(sum(r.theta) - 1) < 1e-9 and 0 <= r.lam <= 1 for r in users)
    assert np.allclose(np.sum([r.phi for r in items], 0), 1)
    if m.kind == "ctm":
        assert np.allclose(np.sum([r.phix for r in items], 0), 1) and all(abs(sum(r.ctx) - 1) < 1e-9 for r in m.context.collect())
    if m.kind == "cim":
        assert all(abs(r.s - 1) < 1e-9 for r in m.context.groupBy("t").agg(F.sum("p").alias("s")).collect())


def test_probabilities_sum_to_one_and_posteriors_split(spark, cells):
    m = CTM(3, 2, max_iter=2, seed=3).fit(cells)
    grid = cells.select("u", "t").distinct().crossJoin(cells.select("v").distinct())
    assert all(abs(r.s - 1) < 1e-9 for r in m.prob(grid).groupBy("u", "t").agg(F.sum("p").alias("s")).collect())
    for r in m.posteriors(cells).collect():
        assert abs(r.s1 + r.s0 - 1) < 1e-9 and abs(sum(r.pz) - r.s1) < 1e-9 and abs(sum(r.px) - r.s0) < 1e-9
    s, spec = Stored(spark, "ll"), m.params.spec
    layout = em.lay_out(cells, s, spec)
    assert abs(m.log_likelihood(cells).first().log_likelihood - em.step(layout, spec, em.begin(layout, m.params, s), s, "x")[1]) < 1e-6


def test_expected_likelihood_rises_with_the_update(spark, cells):
    spec = Spec(3, 2, max_iter=1)
    old = em.start(cells, spec)
    new = em.run(cells, spec, given=old)
    q = lambda a, b: Model("ctm", a).expected_complete(cells, Model("ctm", b)).first().q
    assert q(old, new) >= q(old, old)


def test_misprinted_context_breaks_the_constraint(spark, cells):
    given = em.start(cells, Spec(3, 0, "items"))
    right = literal.step(cells, given, "cim").context.groupBy("t").agg(F.sum("p").alias("s")).collect()
    wrong = literal.step(cells, given, "cim", literal_context=True).context.groupBy("t").agg(F.sum("p").alias("s")).collect()
    assert all(abs(r.s - 1) < 1e-9 for r in right) and all(r.s > 1.5 for r in wrong)


def test_scaled_scores_change_nothing(spark, cells):
    a, b = (flat(CTM(3, 2, max_iter=2, tol=0).fit(c).params) for c in (cells, cells.withColumn("c", F.col("c") * 7)))
    assert far(a, b) < 1e-12


def test_fixed_lam(spark, cells):
    m = CTM(3, 2, lam=1.0, max_iter=3, tol=0, seed=3).fit(cells)
    u = UserTopic(3, lam_b=0.0, max_iter=3, tol=0, seed=3).fit(cells)
    assert {r.lam for r in m.users.collect()} == {1.0}
    assert abs(m.trace[-1][1] - u.trace[-1][1]) < 1e-6
    context = CTM(3, 2, lam=0.0, max_iter=2, tol=0, seed=3).fit(cells)
    assert {r.lam for r in context.users.collect()} == {0.0} and not any(np.isnan(x).any() for x in flat(context.params).values())


def test_topics_for_each_interval_reach_the_item_context(spark, cells):
    cim = CIM(3, max_iter=3, tol=0, seed=3).fit(cells)
    ts = sorted(r.t for r in cim.context.select("t").distinct().collect())
    p = {(r.t, r.v): r.p for r in cim.context.collect()}
    given = em.Params(cim.users, spark.createDataFrame([(r.v, r.phi, [p.get((t, r.v), 0.0) for t in ts]) for r in cim.items.collect()], "v long, phi array<double>, phix array<double>"), spark.createDataFrame([(t, [float(t == s) for s in ts]) for t in ts], "t int, ctx array<double>"), Spec(3, len(ts), max_iter=2, tol=0))
    again = em.run(cells, given.spec, given=given)
    assert again.trace[0][1] >= cim.trace[-1][1] - 1e-6


def test_degenerate_cuboids(spark):
    one = spark.createDataFrame([(1, 0, 5, 2.0)], "u long, t int, v long, c double")
    for m in (CIM(1, max_iter=3), CTM(1, 1, max_iter=3), UserTopic(1, max_iter=2)):
        assert not any(np.isnan(x).any() for x in flat(m.fit(one).params).values())
    assert CTM(2, 2, max_iter=2).fit(one.limit(0)).users.count() == 0
    all_rated = spark.createDataFrame([(u, t, v, 1.0) for u in range(3) for t in range(2) for v in range(2)] + [(0, 0, 9, 1.0)], "u long, t int, v long, c double")
    assert {r.v for r in CTM(2, 2, "full", max_iter=2).fit(all_rated).items.collect()} == {9}  # items rated by all weigh nothing


def test_unknown_users_and_intervals(spark, cells):
    m = CTM(3, 2, max_iter=2).fit(cells)
    q = spark.createDataFrame([(1, 0, 0), (2, 999, 0), (3, 0, 99)], "qid long, u long, t int")
    got = {how: {r.qid for r in mixtures.query_vectors(m, q, how).collect()} for how in ("known", "context_only", "interest_only")}
    assert got == {"known": {1}, "context_only": {1, 2}, "interest_only": {1, 3}}
    with pytest.raises(Exception, match="unknown user or interval"):
        mixtures.query_vectors(m, q, "error").collect()
    assert m.prob(spark.createDataFrame([(999, 99, 999)], "u long, t int, v long")).first().p == 0


def test_save_and_load(spark, cells, tmp_path):
    m = CTM(3, 2, max_iter=2).fit(cells)
    m.save(str(tmp_path / "m"))
    back = load_model(spark, str(tmp_path / "m"))
    assert far(flat(back.params), flat(m.params)) == 0 and back.trace == m.trace and back.params.spec == m.params.spec


def test_check_value(spark):
    p = CTM(3, 2, max_iter=3, tol=0).fit(cuboid.purchases(spark, "/root/testdata/sf0.01"))
    assert [round(x, 4) for _, x in p.trace] == [-456219.6041, -455007.1100, -454922.1028]


def test_weights_by_hand(spark):
    # item 0: rated by all; item 1: a burst in interval 1; item 2: rare
    rows = [(0, 0, 0), (1, 0, 0), (2, 1, 0), (0, 1, 1), (1, 1, 1), (2, 0, 2)]
    c = spark.createDataFrame([(*r, 1.0) for r in rows], "u long, t int, v long, c double")
    got = {(r.v, r.t): r for r in weighting.weights(c).collect()}
    assert {k: (r.n_v, r.n_tv, r.n_t) for k, r in got.items()} == {(0, 0): (3, 2, 3), (0, 1): (3, 1, 3), (1, 1): (2, 2, 3), (2, 0): (1, 1, 3)}
    assert got[0, 0].iuf == 0 and abs(got[1, 1].iuf - np.log(1.5)) < 1e-12 and abs(got[1, 1].burst - (2 / 3) * (3 / 2)) < 1e-12 and abs(got[2, 0].w - np.log(3)) < 1e-12
    assert {r.v for r in weighting.weighted(c).collect()} == {1, 2}
    assert weighting.weights(c, max_burst=0.5).agg(F.max("burst")).first()[0] == 0.5


def test_entropies(spark, cells):
    exact, most = ({r.v: r.entropy for r in f(cells).collect()} for f in (weighting.entropy, weighting.max_entropy))
    assert all(exact[v] <= most[v] + 1e-12 for v in most)
    even = spark.createDataFrame([(u, 0, 0, 2.0) for u in range(5)], "u long, t int, v long, c double")
    assert abs(weighting.entropy(even).first().entropy - np.log(5)) < 1e-12
