"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count()))


def main() -> None:
    from pyspark.sql import functions as F

    from dualmix.operators import cuboid, evaluation, topk, weighting
    from dualmix.operators.mixtures import CIM, CTM, TimeTopic, item_vectors, query_vectors
    from dualmix.plans.experiments import peaked
    from dualmix.session import local, ship
    from dualmix.sources.scratch import Stored

    spark = ship(local(CPUS, os.environ.get("BENCH_MEMORY", "12g"), **{"spark.ui.showConsoleProgress": "false"}))
    spark.sparkContext.setLogLevel("ERROR")
    store, times, extra = Stored(spark, "bench"), {}, {}

    def timed(name, f):
        began = time.perf_counter()
        out = f()
        times[name] = round(time.perf_counter() - began, 3)
        return out

    noop = lambda df: df.write.format("noop").mode("overwrite").save()
    timed("warm_up", lambda: noop(cuboid.purchases(spark, SF)))
    p = timed("cuboid_purchases", lambda: store.put("p", cuboid.purchases(spark, SF)))
    timed("cuboid_words", lambda: noop(cuboid.words(spark, SF)))
    timed("weights", lambda: noop(weighting.weights(p)))
    timed("folds", lambda: noop(evaluation.folds(p)))
    s = {"max_iter": 3, "tol": 0, "seed": 5}
    models = {}
    for name, make in {"cim": lambda: CIM(12, **s), "ctm": lambda: CTM(12, 8, **s), "wctm": lambda: CTM(12, 8, "full", **s), "tt": lambda: TimeTopic(8, **s), "ctm_k60_40": lambda: CTM(60, 40, **s)}.items():
        models[name] = timed(f"train3_{name}", lambda make=make: make().fit(p))
    asked = store.put("asked", evaluation.queries_of(p).where(F.col("qid") % 200 == 0))
    q, items = store.put("q", query_vectors(models["ctm"], asked)), store.put("i", item_vectors(models["ctm"]))
    n = q.count()
    items = timed("index", lambda: store.put("index", topk.index_shards(items)))
    for method in ("bf", "rounds", "walk"):
        r = timed(f"top10_{method}", lambda method=method: topk.topk(q, items, 10, method).groupBy("qid").agg(F.max("examined").alias("e")).agg(F.avg("e")).first()[0])
        extra[f"top10_{method}_examined"] = round(r, 1)
        extra[f"top10_{method}_ms_per_query"] = round(times[f"top10_{method}"] * 1000 / n, 3)
    pq, pi = peaked(spark, 60_000)
    pq, pi = store.put("pq", pq), store.put("pi", topk.index_shards(pi))
    for method in ("bf", "walk"):
        r = timed(f"peaked10_{method}", lambda method=method: topk.topk(pq, pi, 10, method).groupBy("qid").agg(F.max("examined").alias("e")).agg(F.avg("e")).first()[0])
        extra[f"peaked10_{method}_examined"] = round(r, 1)
        extra[f"peaked10_{method}_ms_per_query"] = round(times[f"peaked10_{method}"] * 1000 / 4096, 3)
    recs = timed("top10_recs", lambda: store.put("recs", topk.topk(q, items, 10, "bf")))
    timed("metrics", lambda: evaluation.evaluate(recs, p, [1, 5, 10]).collect())
    extra |= {"queries_asked": n, "cells": p.count(), "items": models["ctm"].items.count()}
    times.pop("warm_up")
    print(json.dumps({"metric": "engine_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF, "cpus": CPUS, "extra": extra}))


if __name__ == "__main__":
    main()
