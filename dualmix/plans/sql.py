"""SQL for the engine's queries, written from the definitions: posteriors topic by topic, scores by brute force."""

from __future__ import annotations

import math

PURCHASES = """SELECT CAST(o_custkey AS BIGINT) AS u, CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS INTEGER) AS t, CAST(l_partkey AS BIGINT) AS v,
    CAST(count(*) AS DOUBLE) AS c FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1, 2, 3"""
PURCHASES_QTY = PURCHASES.replace("count(*)", "sum(l_quantity)")
SUPPLIES = PURCHASES.replace("l_partkey", "l_suppkey")
STARS = PURCHASES.replace("count(*)", "max(ceil(l_quantity / 10))")
KINDS = "SELECT event_type, dense_rank() OVER (ORDER BY event_type) - 1 AS kind FROM (SELECT DISTINCT event_type FROM events)"


def activity(days: int = 3, score: str = "count(*)", item: str = "kind * 100 + CAST(regexp_extract(props, '[0-9]+') AS BIGINT)") -> str:
    return f"""SELECT CAST(user_id AS BIGINT) AS u, CAST(floor(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) / {days}.0) AS INTEGER) AS t, CAST({item} AS BIGINT) AS v,
    CAST({score} AS DOUBLE) AS c FROM events JOIN ({KINDS}) k ON events.event_type = k.event_type GROUP BY 1, 2, 3"""


WORDS = """SELECT u, t, v, c FROM (
    SELECT "source", CAST(floor(doc_id * 10 / (top + 1)) AS INTEGER) AS t, token, CAST(count(*) AS DOUBLE) AS c
    FROM (SELECT "source", doc_id, unnest(regexp_extract_all(lower("text"), '[a-z]+')) AS token FROM documents), (SELECT max(doc_id) AS top FROM documents) GROUP BY 1, 2, 3) n
    JOIN (SELECT "source", row_number() OVER (ORDER BY "source") - 1 AS u FROM (SELECT DISTINCT "source" FROM documents)) s ON n."source" = s."source"
    JOIN (SELECT token, row_number() OVER (ORDER BY token) - 1 AS v FROM (SELECT DISTINCT unnest(regexp_extract_all(lower("text"), '[a-z]+')) AS token FROM documents)) w ON n.token = w.token"""
TALK = """SELECT u, t, v, c FROM (
    SELECT conv_id AS u, CAST(turn AS INTEGER) AS t, token, CAST(count(*) AS DOUBLE) AS c
    FROM (SELECT conv_id, turn, unnest(regexp_extract_all(lower("text"), '[a-z]+')) AS token FROM conversations) GROUP BY 1, 2, 3) n
    JOIN (SELECT token, row_number() OVER (ORDER BY token) - 1 AS v FROM (SELECT DISTINCT unnest(regexp_extract_all(lower("text"), '[a-z]+')) AS token FROM conversations)) w ON n.token = w.token"""


def with_(ctes: list[tuple[str, str]], select: str) -> str:
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({s})" for n, s in ctes) + "\n" + select


def counters(base: str = "c") -> list[tuple[str, str]]:
    return [
        ("n_all", f"SELECT count(DISTINCT u) AS n FROM {base}"),
        ("per_v", f"SELECT v, count(DISTINCT u) AS n_v FROM {base} GROUP BY v"),
        ("per_t", f"SELECT t, count(DISTINCT u) AS n_t FROM {base} GROUP BY t"),
        ("per_tv", f"SELECT t, v, count(*) AS n_tv FROM {base} GROUP BY t, v"),
        ("weight", "SELECT per_tv.v, per_tv.t, n_v, n_tv, n_t, ln(CAST(n AS DOUBLE) / n_v) AS iuf, (CAST(n_tv AS DOUBLE) / n_t) * (CAST(n AS DOUBLE) / n_v) AS burst FROM per_tv JOIN per_v ON per_tv.v = per_v.v JOIN per_t ON per_tv.t = per_t.t, n_all"),
    ]


def weighted(base: str, use: str = "iuf * burst") -> list[tuple[str, str]]:
    return [("raw_c", base), *counters("raw_c"), ("c", f"SELECT * FROM (SELECT raw_c.u, raw_c.t, raw_c.v, raw_c.c * ({use}) AS c FROM raw_c JOIN weight ON raw_c.v = weight.v AND raw_c.t = weight.t) WHERE c > 0")]


def folded(base: str) -> list[tuple[str, str]]:
    return [
        ("whole", base),
        ("dealt", "SELECT u, t, v, c, CAST((row_number() OVER (PARTITION BY u, t ORDER BY (u * 31 + t * 17 + v * 7919) % 10007, v) + (u * 13 + t * 7) % 5) % 5 AS INTEGER) AS fold FROM whole"),
        ("test", "SELECT u, t, v FROM dealt WHERE fold = 0"),
        ("train", "SELECT u, t, v, c FROM dealt WHERE fold <> 0"),
    ]


def _raw(a: str, b: str) -> str:
    return f"(1 + ((7919 * {a} + 104729 * ({b})) % 1009) / 1009.0)"


def em(kind: str, k1: int, k2: int, steps: int, c: str = "c", lam_b: float = 0.1, learned: bool = True) -> list[tuple[str, str]]:
    """Tables theta_i, phi_i, lam_i, ctx_i (and phix_i) for i up to ``steps``, like_i and post_i of each step, from table ``c``."""
    out: list[tuple[str, str]] = []
    if kind in ("ut", "tt"):
        axis = "u" if kind == "ut" else "t"
        out.append(("m", f"SELECT CAST({axis} AS BIGINT) AS u, 0 AS t, v, sum(c) AS c FROM {c} GROUP BY 1, 3"))
        out.append(("back", f"SELECT v, sum(c) / (SELECT sum(c) FROM {c}) AS p FROM {c} GROUP BY v"))
    else:
        out.append(("m", f"SELECT u, t, v, c FROM {c}"))
    z, x = f"(SELECT unnest(generate_series(0, {k1 - 1})) AS z)", f"(SELECT unnest(generate_series(0, {max(k2, 1) - 1})) AS x)"
    share = lambda keys, within, frm: f"SELECT {keys}, CASE WHEN s > 0 THEN r / s ELSE 0 END AS p FROM (SELECT {keys}, r, sum(r) OVER (PARTITION BY {within}) AS s FROM ({frm}))"
    out += [
        ("theta_0", share("u, z", "u", f"SELECT u, z, {_raw('u', 'z')} AS r FROM (SELECT DISTINCT u FROM m), {z}")),
        ("phi_0", share("v, z", "z", f"SELECT v, z, {_raw('v', 'z')} AS r FROM (SELECT DISTINCT v FROM m), {z}")),
        ("lam_0", f"SELECT DISTINCT u, CAST({1 - lam_b if kind in ('ut', 'tt') else 0.5} AS DOUBLE) AS lam FROM m"),
    ]
    if kind == "ctm":
        out += [("ctx_0", share("t, x", "t", f"SELECT t, x, {_raw('t', 'x')} AS r FROM (SELECT DISTINCT t FROM m), {x}")), ("phix_0", share("v, x", "x", f"SELECT v, x, {_raw('v', 'x + 7')} AS r FROM (SELECT DISTINCT v FROM m), {x}"))]
    elif kind == "cim":
        out.append(("ctx_0", share("t, v", "t", f"SELECT t, v, {_raw('t', 'v')} AS r FROM (SELECT DISTINCT t, v FROM m)")))
    for i in range(steps):
        n = i + 1
        out.append((f"qz_{i}", f"SELECT m.u, m.t, m.v, m.c, phi_{i}.z, theta_{i}.p * phi_{i}.p AS q FROM m JOIN theta_{i} ON m.u = theta_{i}.u JOIN phi_{i} ON m.v = phi_{i}.v AND theta_{i}.z = phi_{i}.z"))
        out.append((f"a_{i}", f"SELECT u, t, v, any_value(c) AS c, sum(q) AS a FROM qz_{i} GROUP BY u, t, v"))
        if kind == "ctm":
            out.append((f"qx_{i}", f"SELECT tv.t, tv.v, phix_{i}.x, ctx_{i}.p * phix_{i}.p AS q FROM (SELECT DISTINCT t, v FROM m) tv JOIN ctx_{i} ON tv.t = ctx_{i}.t JOIN phix_{i} ON tv.v = phix_{i}.v AND ctx_{i}.x = phix_{i}.x"))
            out.append((f"b_{i}", f"SELECT t, v, sum(q) AS b FROM qx_{i} GROUP BY t, v"))
            b, on = f"b_{i}", "a.t = b.t AND a.v = b.v"
        elif kind == "cim":
            b, on = f"(SELECT t, v, p AS b FROM ctx_{i})", "a.t = b.t AND a.v = b.v"
        else:
            b, on = "(SELECT v, p AS b FROM back)", "a.v = b.v"
        out.append((f"post_{i}", f"SELECT u, t, v, c, a, b, p, CASE WHEN p > 0 THEN lam * a / p ELSE 0 END AS s1, CASE WHEN p > 0 THEN (1 - lam) * b / p ELSE 0 END AS s0 FROM (SELECT a.u, a.t, a.v, a.c, a.a, b.b, lam, lam * a.a + (1 - lam) * b.b AS p FROM a_{i} a JOIN {b} b ON {on} JOIN lam_{i} ON a.u = lam_{i}.u)"))
        out.append((f"like_{i}", f"SELECT sum(c * ln(p)) AS l FROM post_{i} WHERE p > 0"))
        joint = f"SELECT q.u, q.v, q.z, q.c * CASE WHEN a > 0 THEN s1 * q / a ELSE 0 END AS r FROM qz_{i} q JOIN post_{i} o ON q.u = o.u AND q.t = o.t AND q.v = o.v"
        out.append((f"jz_{i}", joint))
        out.append((f"theta_{n}", share("u, z", "u", f"SELECT u, z, sum(r) AS r FROM jz_{i} GROUP BY u, z")))
        out.append((f"phi_{n}", share("v, z", "z", f"SELECT v, z, sum(r) AS r FROM jz_{i} GROUP BY v, z")))
        out.append((f"lam_{n}", f"SELECT u, sum(c * s1) / sum(c) AS lam FROM post_{i} GROUP BY u" if kind in ("cim", "ctm") and learned else f"SELECT * FROM lam_{i}"))
        if kind == "ctm":
            out.append((f"jx_{i}", f"SELECT o.u, q.t, q.v, q.x, o.c * CASE WHEN b > 0 THEN s0 * q / b ELSE 0 END AS r FROM post_{i} o JOIN qx_{i} q ON q.t = o.t AND q.v = o.v"))
            out.append((f"ctx_{n}", share("t, x", "t", f"SELECT t, x, sum(r) AS r FROM jx_{i} GROUP BY t, x")))
            out.append((f"phix_{n}", share("v, x", "x", f"SELECT v, x, sum(r) AS r FROM jx_{i} GROUP BY v, x")))
        elif kind == "cim":
            out.append((f"ctx_{n}", share("t, v", "t", f"SELECT t, v, sum(c * s0) AS r FROM post_{i} GROUP BY t, v")))
    return out


def scores(kind: str, i: int, queries: str, users: str = "u") -> list[tuple[str, str]]:
    """score(qid, u, t, v, score) of every item for ``queries`` (qid, u, t), from the tables of step ``i``."""
    key = "t" if kind == "tt" else "u"
    base = f"SELECT q.qid, q.u, q.t, phi.v, lam.lam * theta.p * phi.p AS s FROM ({queries}) q JOIN theta_{i} theta ON theta.u = q.{key} JOIN lam_{i} lam ON lam.u = q.{key} JOIN phi_{i} phi ON phi.z = theta.z"
    if kind == "ctm":
        other = f"SELECT q.qid, q.u, q.t, phix.v, (1 - lam.lam) * ctx.p * phix.p AS s FROM ({queries}) q JOIN lam_{i} lam ON lam.u = q.u JOIN ctx_{i} ctx ON ctx.t = q.t JOIN phix_{i} phix ON phix.x = ctx.x"
    elif kind == "cim":
        other = f"SELECT q.qid, q.u, q.t, ctx.v, (1 - lam.lam) * ctx.p AS s FROM ({queries}) q JOIN lam_{i} lam ON lam.u = q.u JOIN ctx_{i} ctx ON ctx.t = q.t"
        base += f" WHERE q.t IN (SELECT t FROM ctx_{i})"
    else:
        other = f"SELECT q.qid, q.u, q.t, back.v, (1 - lam.lam) * back.p AS s FROM ({queries}) q JOIN lam_{i} lam ON lam.u = q.{key}, back"
    if kind == "ctm":
        base += f" WHERE q.t IN (SELECT t FROM ctx_{i})"
    return [("score", f"SELECT qid, u, t, v, sum(s) AS score FROM ({base} UNION ALL {other}) GROUP BY qid, u, t, v")]


def ranked(k: int, skip: str = "") -> list[tuple[str, str]]:
    return [("recs", f"SELECT * FROM (SELECT qid, u, t, v, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, v) AS rank FROM score {skip}) WHERE rank <= {k}")]


def measured(k: int) -> list[tuple[str, str]]:
    """metric(u, t, n_test, n_hit, precision, recall, f1, ndcg) for the queries in table ``asked``."""
    ideal = " ".join(f"WHEN {n} THEN {sum(1 / math.log2(i + 2) for i in range(n))!r}" for n in range(1, k + 1))
    return [
        ("have", "SELECT test.u, test.t, count(*) AS n_test FROM test JOIN asked ON test.u = asked.u AND test.t = asked.t GROUP BY test.u, test.t"),
        ("found", f"SELECT recs.u, recs.t, count(*) AS n_hit, sum(1 / log2(recs.rank + 1.0)) AS dcg FROM recs JOIN test ON recs.u = test.u AND recs.t = test.t AND recs.v = test.v WHERE recs.rank <= {k} GROUP BY recs.u, recs.t"),
        ("metric", f"SELECT u, t, n_test, n_hit, n_hit / {k}.0 AS precision, CAST(n_hit AS DOUBLE) / n_test AS recall, CASE WHEN n_hit > 0 THEN 2 * (n_hit / {k}.0) * (CAST(n_hit AS DOUBLE) / n_test) / (n_hit / {k}.0 + CAST(n_hit AS DOUBLE) / n_test) ELSE 0 END AS f1, dcg / (CASE least(n_test, {k}) {ideal} END) AS ndcg FROM (SELECT have.u, have.t, n_test, coalesce(n_hit, 0) AS n_hit, coalesce(dcg, 0) AS dcg FROM have LEFT JOIN found ON have.u = found.u AND have.t = found.t)"),
    ]
