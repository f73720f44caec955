"""Queries for the relational operators and functions around the methods."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dualmix.functions import intervals, udf, vectors
from dualmix.operators import cuboid, em, relops, stats
from dualmix.plans import sql as S
from dualmix.plans.queries import K1, K2, STEPS, asked, kept, model, model_sql, purchases, query, split, topk_sql
from dualmix.sources.scratch import Stored
from dualmix.sources.tables import load
from dualmix.streaming import events as streams

_P = [("c", S.PURCHASES)]
_MONTH = "CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS INTEGER)"

for _table, _cols in {"orders": ("o_orderkey", "o_custkey"), "lineitem": ("l_orderkey", "l_linenumber"), "events": ("event_id", "user_id"), "documents": ("doc_id", "source"), "conversations": ("conv_id", "turn"), "customer": ("c_custkey", "c_mktsegment"), "part": ("p_partkey", "p_brand"), "supplier": ("s_suppkey", "s_name"), "nation": ("n_nationkey", "n_name"), "region": ("r_regionkey", "r_name"), "labels": ("doc_id", "quality"), "benchmark": ("item_id",), "pages": ("page_id", "url"), "embeddings": ("vec_id", "label")}.items():
    query(f"scan_{_table}", "SELECT " + ", ".join(f'"{c}"' for c in _cols) + f" FROM {_table}")(lambda s, d, t=_table, c=_cols: load(s, d, t).select(*c))

query("filter_slice", S.with_(_P, "SELECT u, t, v, c FROM c WHERE t BETWEEN 10 AND 20 AND v IN (1, 2, 3, 5, 8, 13, 21)"))(lambda s, d: relops.slice_(purchases(s, d), 10, 20, [1, 2, 3, 5, 8, 13, 21]))
query("filter_pushed", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderstatus = 'O' AND o_orderpriority LIKE '%U%'")(lambda s, d: load(s, d, "orders").where((F.col("o_orderdate") >= F.lit("1998-01-01").cast("timestamp_ntz")) & (F.col("o_orderstatus") == "O") & F.col("o_orderpriority").like("%U%")).select("o_orderkey", "o_totalprice"))
_JOIN = f"SELECT o_custkey AS u, {_MONTH} AS t, l_partkey AS v, l_linenumber FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
for _name, _hint in {"join_inner_bhj": "broadcast", "join_inner_smj": "merge", "join_inner_shj": "shuffle_hash"}.items():

    def _joined(s: SparkSession, d: str, hint: str = _hint) -> DataFrame:
        orders = load(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
        if hint == "broadcast" and orders.count() > 1_000_000:
            hint = "merge"
        return relops.rating_rows(orders, load(s, d, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber"), hint).select(F.col("o_custkey").alias("u"), intervals.by_month("o_orderdate", cuboid.ORDER_ORIGIN).alias("t"), F.col("l_partkey").alias("v"), "l_linenumber")

    query(_name, _JOIN)(_joined)
query("join_outer", S.with_([("c", S.activity()), ("span", "SELECT v, min(t) AS a, max(t) AS b FROM c GROUP BY v"), ("grid", "SELECT v, CAST(unnest(generate_series(a, b)) AS INTEGER) AS t FROM span")], "SELECT grid.v, grid.t, coalesce(n, 0) AS n_tv FROM grid LEFT JOIN (SELECT v, t, count(*) AS n FROM c GROUP BY v, t) x ON grid.v = x.v AND grid.t = x.t"))(lambda s, d: relops.item_interval_grid(cuboid.activity(s, d)))
query("join_full", "SELECT coalesce(doc_id, vec_id) AS id, quality, label FROM labels FULL JOIN embeddings ON doc_id = vec_id")(lambda s, d: load(s, d, "labels").join(load(s, d, "embeddings"), F.col("doc_id") == F.col("vec_id"), "full").select(F.coalesce("doc_id", "vec_id").alias("id"), "quality", "label"))
query("join_semi", S.with_(_P, "SELECT u, t, v, c FROM c WHERE u IN (SELECT u FROM c GROUP BY u HAVING count(DISTINCT v) >= 30)"))(lambda s, d: relops.active_users(purchases(s, d), 30))
query("join_anti", "SELECT o_orderkey, o_custkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")(lambda s, d: load(s, d, "orders").select("o_orderkey", "o_custkey").join(load(s, d, "lineitem").select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti"))
query("join_range", "SELECT e.event_id, x.c_id FROM events e JOIN (SELECT CAST(i AS INTEGER) AS c_id, i * 7 AS centre FROM (SELECT unnest(generate_series(0, 4)) AS i)) x ON abs(date_diff('day', DATE '2024-01-01', CAST(e.ts AS DATE)) - x.centre) <= 2")(
    lambda s, d: relops.near_interval(load(s, d, "events").select("event_id", intervals.by_days("ts", 1, cuboid.EVENT_ORIGIN).alias("day")), s.range(5).select(F.col("id").cast("int").alias("c_id"), (F.col("id") * 7).alias("centre")), 2).select("event_id", "c_id")
)


@query("join_asof", S.with_([("e", "SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'"), ("v", "SELECT user_id, ts, event_id AS seen FROM events WHERE event_type = 'view'")], "SELECT event_id, user_id, seen FROM (SELECT e.event_id, e.user_id, v.seen, row_number() OVER (PARTITION BY e.event_id ORDER BY v.ts DESC) AS k FROM e LEFT JOIN v ON e.user_id = v.user_id AND v.ts <= e.ts) WHERE k = 1"))
def join_asof(s: SparkSession, d: str) -> DataFrame:
    rows = load(s, d, "events").select("event_id", "user_id", F.col("ts").alias("t"), "event_type")
    views = rows.where("event_type = 'view'").select("user_id", "t", F.col("event_id").alias("seen"))
    return relops.asof(rows.where("event_type = 'purchase'").drop("event_type"), views, "user_id", "seen").select("event_id", "user_id", "seen")


query("agg_activity", S.with_([("c", S.PURCHASES_QTY)], "SELECT t, count(*) AS n, round(sum(c), 4) AS total, round(avg(c), 6) AS mean, min(c) AS least, max(c) AS most, round(stddev_samp(c), 6) AS sd, round(quantile_cont(c, 0.5), 6) AS median, arg_max(v, c * 100000 + v) AS top_item FROM c GROUP BY t"))(lambda s, d: relops.activity(cuboid.purchases(s, d, "sum")))
query("agg_distinct", S.with_(_P, "SELECT count(DISTINCT u) AS users, count(DISTINCT v) AS items, count(DISTINCT t) AS times FROM c"))(lambda s, d: purchases(s, d).agg(F.count_distinct("u").alias("users"), F.count_distinct("v").alias("items"), F.count_distinct("t").alias("times")))


@query("agg_approximate", S.with_(_P, "SELECT count(*) AS intervals, 0 AS off FROM (SELECT DISTINCT t FROM c)"))
def agg_approximate(s: SparkSession, d: str) -> DataFrame:
    """How many intervals' approximate user counts are off by more than four standard errors."""
    exact, approx = stats.interval_users(purchases(s, d)), stats.interval_users(purchases(s, d), 0.02).withColumnRenamed("n_t", "about")
    off = F.abs(F.col("about") - F.col("n_t")) > 4 * 0.02 * F.col("n_t") + 1
    return exact.join(approx, "t").agg(F.count(F.lit(1)).alias("intervals"), F.sum(off.cast("int")).cast("int").alias("off"))


query("agg_vector_sum", S.with_(model_sql("ctm", steps=1), "SELECT u, z, round(sum(c * p), 6) AS total FROM c JOIN phi_0 ON c.v = phi_0.v GROUP BY u, z"))(
    lambda s, d: vectors.vector_sum(purchases(s, d).join(_start(s, d), "v").select("u", vectors.scale(F.col("phi"), F.col("c")).alias("phi")), ["u"], "phi", K1).select("u", F.posexplode("phi").alias("z", "total")).select("u", "z", F.round("total", 6).alias("total"))
)


def _start(s: SparkSession, d: str) -> DataFrame:
    return em.start(purchases(s, d), em.Spec(K1, K2)).items.select("v", "phi")


_CUBE = "FROM (SELECT c_mktsegment AS segment, n_name AS nation, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey)"
for _how, _by in {"gsets": "GROUPING SETS ((segment), (nation), ())", "cube": "CUBE (segment, nation)", "rollup": "ROLLUP (segment, nation)"}.items():
    query(f"agg_{_how}", f"SELECT segment, nation, count(*) AS n, round(sum(o_totalprice), 2) AS spent, CAST(grouping(segment) * 2 + grouping(nation) AS BIGINT) AS gid {_CUBE} GROUP BY {_by}")(
        lambda s, d, how=_how: relops.activity_cube(relops.customer_activity(load(s, d, "orders"), load(s, d, "customer"), load(s, d, "nation")).select("segment", "nation", "o_totalprice"), how)
    )
_TYPES = ["click", "error", "purchase", "signup", "view"]
_PIVOT = "SELECT CAST(floor(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) / 3.0) AS INTEGER) AS t, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{x}') AS {x}" for x in _TYPES) + " FROM events GROUP BY 1"


def _wide(s: SparkSession, d: str) -> DataFrame:
    n = load(s, d, "events").select(intervals.by_days("ts", 3, cuboid.EVENT_ORIGIN).alias("t"), "event_type").groupBy("t", "event_type").agg(F.count(F.lit(1)).alias("n"))
    return relops.pivoted(n, "t", "event_type", "n", _TYPES).fillna(0)


query("agg_pivot", _PIVOT)(_wide)
query("agg_unpivot", S.with_([("w", _PIVOT)], " UNION ALL ".join(f"SELECT t, '{x}' AS kind, {x} AS n FROM w" for x in _TYPES)))(lambda s, d: relops.unpivoted(_wide(s, d), "t", _TYPES, "kind", "n"))
query("win_rank", S.with_([*_P, ("x", "SELECT t, v, sum(c) AS total FROM c GROUP BY t, v")], "SELECT t, v, row_number() OVER (PARTITION BY t ORDER BY total DESC, v) AS r_row, rank() OVER (PARTITION BY t ORDER BY total DESC) AS r_rank, dense_rank() OVER (PARTITION BY t ORDER BY total DESC) AS r_dense, ntile(4) OVER (PARTITION BY t ORDER BY total DESC, v) AS r_tile, round(percent_rank() OVER (PARTITION BY t ORDER BY total DESC), 6) AS r_percent, round(cume_dist() OVER (PARTITION BY t ORDER BY total DESC), 6) AS r_cume FROM x"))(
    lambda s, d: (lambda x, w, o: x.select("t", "v", F.row_number().over(o).cast("long").alias("r_row"), F.rank().over(w).cast("long").alias("r_rank"), F.dense_rank().over(w).cast("long").alias("r_dense"), F.ntile(4).over(o).cast("long").alias("r_tile"), F.round(F.percent_rank().over(w), 6).alias("r_percent"), F.round(F.cume_dist().over(w), 6).alias("r_cume")))(
        purchases(s, d).groupBy("t", "v").agg(F.sum("c").alias("total")), Window.partitionBy("t").orderBy(F.desc("total")), Window.partitionBy("t").orderBy(F.desc("total"), "v")
    )
)
query("win_frame", S.with_([("c", S.activity()), ("x", "SELECT v, t, sum(c) AS n FROM c GROUP BY v, t")], "SELECT v, t, n, lag(n) OVER w AS before, lead(n) OVER w AS after, first_value(n) OVER w AS first, round(avg(n) OVER (PARTITION BY v ORDER BY t ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING), 6) AS trailing, sum(n) OVER (PARTITION BY v ORDER BY t RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS near FROM x WINDOW w AS (PARTITION BY v ORDER BY t)"))(
    lambda s, d: (lambda x, w: x.select("v", "t", "n", F.lag("n").over(w).alias("before"), F.lead("n").over(w).alias("after"), F.first("n").over(w).alias("first"), F.round(F.avg("n").over(w.rowsBetween(-3, -1)), 6).alias("trailing"), F.sum("n").over(w.rangeBetween(-2, 0)).alias("near")))(cuboid.activity(s, d).groupBy("v", "t").agg(F.sum("c").alias("n")), Window.partitionBy("v").orderBy("t"))
)
query("topk_global", S.with_(_P, "SELECT u, total FROM (SELECT u, sum(c) AS total FROM c GROUP BY u ORDER BY total DESC, u LIMIT 25)"))(lambda s, d: relops.topk(purchases(s, d).groupBy("u").agg(F.sum("c").alias("total")), 25, [F.desc("total"), F.col("u")]))
query("topk_group", S.with_(_P, "SELECT t, u, total, rank FROM (SELECT t, u, sum(c) AS total, row_number() OVER (PARTITION BY t ORDER BY sum(c) DESC, u) AS rank FROM c GROUP BY t, u) WHERE rank <= 5"))(lambda s, d: relops.topk(purchases(s, d).groupBy("t", "u").agg(F.sum("c").alias("total")), 5, [F.desc("total"), F.col("u")], ["t"]).withColumn("rank", F.col("rank").cast("long")))
query("set_check_split", S.with_(S.folded(S.PURCHASES), "SELECT count(*) * 0 AS lost, count(*) * 0 AS shared, count(*) * 0 AS extra FROM whole"))(lambda s, d: relops.check_split(purchases(s, d), *split(s, d)))
query("set_except", S.with_(S.folded(S.PURCHASES), "SELECT v FROM whole EXCEPT SELECT v FROM test"))(lambda s, d: purchases(s, d).select("v").subtract(split(s, d)[1].select("v")))
query("set_intersect", S.with_(S.folded(S.PURCHASES), "SELECT u, v FROM train INTERSECT SELECT u, v FROM test"))(lambda s, d: split(s, d)[0].select("u", "v").intersect(split(s, d)[1].select("u", "v")))
query("set_union", "SELECT n_nationkey AS k, n_name AS name FROM nation UNION SELECT r_regionkey, r_name FROM region")(lambda s, d: load(s, d, "nation").select(F.col("n_nationkey").alias("k"), F.col("n_name").alias("name")).unionByName(load(s, d, "region").select(F.col("r_regionkey").alias("k"), F.col("r_name").alias("name"))).distinct())
query("fn_string", "SELECT c_custkey, lower(c_name) AS low, length(c_name) AS n, substring(c_name, 1, 4) AS head, concat_ws('/', c_mktsegment, c_name) AS joined, upper(c_mktsegment) AS up FROM customer")(lambda s, d: load(s, d, "customer").select("c_custkey", F.lower("c_name").alias("low"), F.length("c_name").cast("long").alias("n"), F.substring("c_name", 1, 4).alias("head"), F.concat_ws("/", "c_mktsegment", "c_name").alias("joined"), F.upper("c_mktsegment").alias("up")))
query("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders")(lambda s, d: load(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).alias("days")))
query("fn_math", "SELECT o_orderkey, round(ln(o_totalprice), 6) AS l, round(sqrt(o_totalprice), 6) AS r, round(log2(o_totalprice), 6) AS l2, round(exp(-o_totalprice / 100000), 6) AS e, round(o_totalprice / nullif(CAST(o_custkey % 3 AS DOUBLE), 0), 4) AS q FROM orders")(lambda s, d: load(s, d, "orders").select("o_orderkey", F.round(F.log("o_totalprice"), 6).alias("l"), F.round(F.sqrt("o_totalprice"), 6).alias("r"), F.round(F.log2("o_totalprice"), 6).alias("l2"), F.round(F.exp(-F.col("o_totalprice") / 100000), 6).alias("e"), F.round(F.try_divide(F.col("o_totalprice"), (F.col("o_custkey") % 3).cast("double")), 4).alias("q")))
query("fn_array", S.with_(model_sql("ctm"), f"SELECT u, round(sum(p), 6) AS total, round(max(p), 6) AS largest, arg_max(z, p) AS top, round(sum(p * p), 6) AS norm FROM theta_{STEPS} GROUP BY u"))(lambda s, d: model(s, d, "ctm").users.select("u", F.round(vectors.total(F.col("theta")), 6).alias("total"), F.round(F.array_max("theta"), 6).alias("largest"), vectors.argmax(F.col("theta")).alias("top"), F.round(vectors.dot(F.col("theta"), F.col("theta")), 6).alias("norm")))
query("fn_json", "SELECT event_id, CAST(regexp_extract(props, '[0-9]+') AS BIGINT) AS k FROM events")(lambda s, d: load(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))
query("fn_map", "SELECT event_type, n FROM (SELECT event_type, count(*) AS n FROM events GROUP BY event_type)")(lambda s, d: load(s, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select(F.explode("m").alias("event_type", "n")))  # a row an event type
query("udf_dot", S.with_(model_sql("ctm", steps=STEPS + 1), f"SELECT u, t, v, round(a, 9) AS a FROM post_{STEPS}"))(lambda s, d: purchases(s, d).join(model(s, d, "ctm").users, "u").join(model(s, d, "ctm").items, "v").select("u", "t", "v", F.round(udf.dot_udf("theta", "phi"), 9).alias("a")))
query("udaf_entropy", S.with_(_P, "SELECT v, round(ln(sum(c)) - sum(c * ln(c)) / sum(c), 6) AS entropy FROM (SELECT v, u, sum(c) AS c FROM c GROUP BY v, u) GROUP BY v"))(lambda s, d: purchases(s, d).groupBy("v", "u").agg(F.sum("c").alias("c")).groupBy("v").agg(F.round(udf.entropy_agg("c"), 6).alias("entropy")))


@query("udtf_recommend", topk_sql("ctm"))
def udtf_recommend(s: SparkSession, d: str) -> DataFrame:
    m = model(s, d, "ctm")
    udf.register(s, m)
    udf.query_view(m, asked(purchases(s, d)), "asked_vectors")
    return s.sql("SELECT q.qid, q.u, q.t, CAST(r.rank AS BIGINT) AS rank, r.v, round(r.score, 9) AS score FROM asked_vectors q, LATERAL recommend(q.qvec, 10) r")


@query("sql_score", S.with_(model_sql("ctm", steps=STEPS + 1), f"SELECT u, t, v, round(p, 9) AS p FROM post_{STEPS}"))
def sql_score(s: SparkSession, d: str) -> DataFrame:
    udf.register(s, model(s, d, "ctm"))
    purchases(s, d).createOrReplaceTempView("cells")
    dot = "aggregate(zip_with({}, {}, (x, y) -> x * y), CAST(0 AS DOUBLE), (s, x) -> s + x)"
    return s.sql(f"SELECT c.u, c.t, c.v, round(lam * {dot.format('theta', 'phi')} + (1 - lam) * {dot.format('ctx', 'phix')}, 9) AS p FROM cells c JOIN user_params u ON c.u = u.u JOIN item_params i ON c.v = i.v JOIN context_params x ON c.t = x.t")


# Streams, drained, against the same counts over the whole table.
_TS = "CAST(ts AS TIMESTAMP)"


def _stream(s: SparkSession, d: str) -> DataFrame:
    return streams.events(s, kept_folder(s, d))


def kept_folder(s: SparkSession, d: str) -> str:
    """A folder with the events for the file stream, which reads folders."""
    def make() -> str:
        store = Stored(s, "stream")
        store.put("events", load(s, d, "events"))
        return f"{store.root}/events"

    return kept(s, d, "stream", make)


def _drained(s: SparkSession, df: DataFrame, mode: str = "complete") -> DataFrame:
    return streams.drain(df, "drained_" + uuid.uuid4().hex, mode)


query("stream_interval_counts", "SELECT CAST(floor(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) / 3.0) AS INTEGER) AS t, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: _drained(s, streams.interval_counts(_stream(s, d))).select(F.floor(F.datediff(F.to_date("window.start"), F.lit("2024-01-01").cast("date")) / 3).cast("int").alias("t"), "event_type", "n"))
query("stream_sliding_burst", "SELECT CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) - i AS INTEGER) AS first_day, event_type, count(*) AS n FROM events, (SELECT unnest(generate_series(0, 2)) AS i) GROUP BY 1, 2")(lambda s, d: _drained(s, streams.sliding_counts(_stream(s, d))).select(F.datediff(F.to_date("window.start"), F.lit("2024-01-01").cast("date")).alias("first_day"), "event_type", "n"))
query("stream_sessions", "SELECT user_id, count(*) AS n_sessions, CAST(sum(n) AS BIGINT) AS n_events FROM (SELECT user_id, k, count(*) AS n FROM (SELECT user_id, sum(g) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS k FROM (SELECT user_id, ts, event_id, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= ts - INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS g FROM events)) GROUP BY user_id, k) GROUP BY user_id")(lambda s, d: _drained(s, streams.sessions(streams.ended(_stream(s, d))), "append").groupBy("user_id").agg(F.count(F.lit(1)).alias("n_sessions"), F.sum("n").alias("n_events")))
query("stream_active_users", "SELECT CAST(floor(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) / 3.0) AS INTEGER) AS t, count(DISTINCT user_id) AS n FROM events GROUP BY 1")(lambda s, d: _drained(s, streams.active_users(_stream(s, d))).select(F.floor(F.datediff(F.to_date("w.start"), F.lit("2024-01-01").cast("date")) / 3).cast("int").alias("t"), "n"))
query("stream_view_to_purchase", "SELECT v.user_id AS v_user, v.event_id AS v_id, p.event_id AS p_id FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR WHERE v.event_type = 'view' AND p.event_type = 'purchase'")(lambda s, d: _drained(s, streams.view_to_purchase(_stream(s, d)), "append"))
