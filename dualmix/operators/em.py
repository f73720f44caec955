"""EM for mixtures of an interest and a context, over a grid of users and items.

A cell (u, t, v, c) has the interest probability a = theta_u . phi_v and a context probability b, and
p = lam * a + (1 - lam) * b. With r = c / p, every update is a sum of parameters times r, so an iteration
sends only what it must: cells lie in blocks, each of some users and some items, and never move; a block gets the vectors that its cells
name, once each, and returns one partial sum for each. With a grid of A by S blocks that is A times the
items' vectors and S times the users', and A and S are chosen to make it least. No cell is exploded by topic. Vectors travel as bytes; an
iteration is one job with two shuffles and one write.

A context is a distribution over time topics (``topics``), over items (``items``), or one that
stays as it is (``fixed``). With a fixed ``lam`` and a fixed context the same loop fits a plain topic model with a
background.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dualmix.functions.hashing import even_keys, spark_xxhash64
from dualmix.functions.vectors import normalise, vector_sum
from dualmix.sources.scratch import Stored

#: Cells of a block, roughly; a user with many of them is dealt to several blocks.
BLOCK_CELLS = 200_000
#: Cells whose vectors a task holds at a time.
SLICE = 32_768
#: Bytes of vectors that one task sums up, roughly.
SHARD_BYTES = 32 << 20
USER, ITEM, CONTEXT, PLACE, TOTAL = range(5)
#: What a row of kind TOTAL is, by its id: sums over items, the mass of an interval, the likelihood.
BY_TOPIC, BY_INTERVAL, LIKELIHOOD = -1, -2, -3
_STATE = "kind int, id long, place int, blocks array<int>, vec binary, val double, val2 double"
_PARTIAL = "shard int, block int, kind int, id long, place int, vec binary, val double, val2 double"


@dataclass
class Spec:
    """What a model is made of: topics of users and of time, kind of context, and how lam behaves."""

    k1: int = 60
    k2: int = 40
    context: str = "topics"
    max_iter: int = 50
    tol: float = 1e-6
    seed: int | None = None
    lam: float | None = None
    start_lam: float = 0.5

    def __post_init__(self):
        if self.context not in ("topics", "items", "fixed"):
            raise ValueError(f"no such context: {self.context}")
        if self.context != "topics":
            self.k2 = 0


@dataclass
class Params:
    """users (u, theta, lam), items (v, phi, phix), and the context: (t, ctx) or (t, v, p)."""

    users: DataFrame
    items: DataFrame
    context: DataFrame | None
    spec: Spec
    trace: list[tuple[int, float]] = field(default_factory=list)


def raw(a: Column, b: int | Column, seed: int | None) -> Column:
    """Unnormalised starting values: arithmetic ones (the same in any engine) or, with a seed, hashed ones."""
    b = F.lit(b) if isinstance(b, int) else b
    if seed is None:
        return 1 + F.pmod(7919 * a.cast("long") + 104729 * b.cast("long"), F.lit(1009)).cast("double") / 1009.0
    return 0.5 + F.pmod(F.xxhash64(a.cast("long"), b.cast("long"), F.lit(seed)), F.lit(1_000_003)).cast("double") / 1_000_003.0


def _divided(df: DataFrame, column: str, sums: list[float]) -> DataFrame:
    return df.withColumn(column, F.zip_with(column, F.array(*(F.lit(float(s or 0)) for s in sums)).cast("array<double>"), lambda x, s: F.when(s > 0, x / s).otherwise(F.lit(0.0))))


def _over_items(df: DataFrame, column: str, size: int) -> DataFrame:
    """Each topic's entries over their sum over all items (a vector of ``size`` on the driver)."""
    return _divided(df, column, vector_sum(df.select(column), [], column, size).first()[column])


def start(c: DataFrame, spec: Spec, background: DataFrame | None = None, divided: bool = True) -> Params:
    """Starting values; without ``divided`` the items' are left for the loop to divide by their sums."""
    u, v, t = F.col("u"), F.col("v"), F.col("t")

    def vec(a: Column, n: int, shift: int = 0) -> Column:
        return F.transform(F.sequence(F.lit(shift), F.lit(shift + n - 1)), lambda z: raw(a, z, spec.seed)) if n else F.array().cast("array<double>")

    users = c.select("u").distinct().select("u", normalise(vec(u, spec.k1)).alias("theta"), F.lit(spec.lam if spec.lam is not None else spec.start_lam).cast("double").alias("lam"))
    items = c.select("v").distinct().select("v", vec(v, spec.k1).alias("phi"), vec(v, spec.k2, 7).alias("phix"))
    if divided:
        items = _over_items(items, "phi", spec.k1)
        items = _over_items(items, "phix", spec.k2) if spec.k2 else items
    context = background
    if spec.context == "topics":
        context = c.select("t").distinct().select("t", normalise(vec(t, spec.k2)).alias("ctx"))
    elif spec.context == "items":
        pairs = c.select("t", "v").distinct().withColumn("p", raw(t, v, spec.seed))
        context = pairs.join(pairs.groupBy("t").agg(F.sum("p").alias("s")), "t").select("t", "v", (F.col("p") / F.col("s")).alias("p"))
    return Params(users, items, context, spec)


@dataclass
class Layout:
    """Cells dealt to blocks, and the numbers that tell shards apart."""

    cells: DataFrame
    blocks: int
    shards: list[int]


@dataclass
class State:
    """Parameters as rows with the blocks that need them, and what divides them: sums by topic and by interval."""

    rows: DataFrame
    by_topic: np.ndarray
    by_interval: dict[int, float]


def grid(users: int, items: int, k_user: float, k_item: float, blocks: int) -> tuple[int, int]:
    """Stripes of users and of items that make ``blocks`` blocks or a few more and send the fewest numbers."""
    best = min(range(1, blocks + 1), key=lambda a: (a * items * k_item + math.ceil(blocks / a) * users * k_user, a))
    return best, math.ceil(blocks / best)


def lay_out(c: DataFrame, store: Stored, spec: Spec, block_cells: int = BLOCK_CELLS) -> Layout:
    spark = c.sparkSession
    c = store.put("rated", c.select(F.col("u").cast("long"), F.col("t").cast("int"), F.col("v").cast("long"), F.col("c").cast("double")).where("c > 0"))
    places = F.approx_count_distinct(F.struct("t", "v")) if spec.context == "items" else F.lit(0)
    total, users, items, places = c.agg(F.count(F.lit(1)), F.approx_count_distinct("u"), F.approx_count_distinct("v"), places).first()
    cores = int(spark.sparkContext.defaultParallelism)
    blocks = max(1, math.ceil(total / block_cells), min(cores, total // 75_000))
    k_item = spec.k1 + spec.k2 + 1
    # what an item and interval need goes where the item goes
    a, s = grid(users, items, spec.k1 + 1, k_item + 4 * places / max(items, 1), blocks)
    # heavy users' cells are dealt to stripes by item and interval as well; there are at most 4 x blocks such users
    heavy = c.groupBy("u").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > block_cells / 4).select("u", F.ceil(F.col("n") / F.lit(block_cells / 4)).cast("int").alias("k"))
    spread = F.coalesce(F.pmod(F.xxhash64("v", "t"), F.col("k")), F.lit(0))
    at = F.pmod(F.xxhash64("u") + spread, F.lit(a)) * s + F.pmod(F.xxhash64("v", F.lit(1)), F.lit(s))
    keys = F.array(*(F.lit(k) for k in even_keys(a * s)))
    dealt = c.join(F.broadcast(heavy), "u", "left").select(F.get(keys, at.cast("int")).alias("block"), "u", "t", "v", "c")
    moved = 8 * (a * (items * k_item + 4 * places) + s * users * (spec.k1 + 1))
    return Layout(dealt.repartition(a * s, "block").persist(), a * s, even_keys(max(cores, math.ceil(moved / SHARD_BYTES))))


def _matrix(vec: pa.ChunkedArray, width: int) -> np.ndarray:
    """Vectors kept as bytes."""
    if not len(vec) or not width:
        return np.zeros((len(vec), width))
    arr = vec.combine_chunks()
    off = np.frombuffer(arr.buffers()[1], np.int32)[arr.offset : arr.offset + len(arr) + 1]
    return np.frombuffer(arr.buffers()[2], np.uint8)[off[0] : off[-1]].view(np.float64).reshape(len(arr), width)


def _bytes(rows: np.ndarray) -> pa.Array:
    n, w = rows.shape
    data = np.ascontiguousarray(rows, dtype=np.float64)
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(np.arange(n + 1, dtype=np.int32) * (8 * w)), pa.py_buffer(data)])


def _runs(sorted_: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.append(True, sorted_[1:] != sorted_[:-1])) if len(sorted_) else np.zeros(0, np.int64)


def _add_by(out: np.ndarray, order: np.ndarray, index: np.ndarray, rows: Callable[[np.ndarray], np.ndarray]) -> None:
    """Add ``rows(cells)`` to ``out`` by ``index``, a slice of cells at a time in the given order (ascending by index)."""
    for a in range(0, len(order), SLICE):
        cells = order[a : a + SLICE]
        at = index[cells]
        first = _runs(at)
        out[at[first]] += np.add.reduceat(rows(cells), first, axis=0)


def _over(x: np.ndarray, by: np.ndarray) -> np.ndarray:
    return np.divide(x, by, out=np.zeros_like(x), where=np.broadcast_to(by > 0, x.shape))


def _shard_of(ids: np.ndarray, shards: list[int]) -> np.ndarray:
    mixed = ids.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)
    return np.array(shards, np.int32)[(mixed % np.uint64(len(shards))).astype(np.int64)]


def _partial(block: int, shards: list[int], kind: int, ids: np.ndarray, place: np.ndarray, by: np.ndarray, vec: np.ndarray, val: np.ndarray, val2: np.ndarray) -> pa.Table:
    n = len(ids)
    columns = [_shard_of(by, shards), np.full(n, block, np.int32), np.full(n, kind, np.int32), ids.astype(np.int64), place.astype(np.int32), _bytes(vec), val.astype(float), val2.astype(float)]
    return pa.table([pa.array(x) if isinstance(x, np.ndarray) else x for x in columns], names=[f.split()[0] for f in _PARTIAL.split(", ")])


def step_kernel(spec: Spec, by_topic: np.ndarray, by_interval: dict[int, float], shards: list[int]) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """The partial sums of one block, given its cells and the parameters they need."""
    k1, k2, kind = spec.k1, spec.k2, spec.context

    def run(cells: pa.Table, given: pa.Table) -> pa.Table:
        kinds = given["kind"].to_numpy()
        part = {k: given.filter(pa.array(kinds == k)) for k in range(4)}
        u, t, v, c = (cells[x].to_numpy() for x in ("u", "t", "v", "c"))
        block = cells["block"][0].as_py() if len(u) else 0

        def known(k: int, column: str) -> tuple[np.ndarray, np.ndarray]:
            ids = part[k][column].to_numpy()
            order = np.argsort(ids)
            return ids[order], order

        uid, order = known(USER, "id")
        theta, lam = _matrix(part[USER]["vec"], k1)[order], part[USER]["val"].to_numpy()[order]
        vid, order = known(ITEM, "id")
        both = _over(_matrix(part[ITEM]["vec"], k1 + k2)[order], by_topic)
        phi, phix = np.ascontiguousarray(both[:, :k1]), np.ascontiguousarray(both[:, k1:])
        spread = part[ITEM]["val"].to_numpy()[order]
        ui, vi = np.searchsorted(uid, u), np.searchsorted(vid, v)
        tid = np.unique(t)
        ti = np.searchsorted(tid, t)
        if kind == "topics":
            times, order = known(CONTEXT, "place")
            ctx = _matrix(part[CONTEXT]["vec"], k2)[order][np.searchsorted(times, tid)]
        elif kind == "items":
            pv, pt, was = part[PLACE]["id"].to_numpy(), part[PLACE]["place"].to_numpy(), part[PLACE]["val"].to_numpy()
            was = was / np.array([by_interval.get(x, 0.0) or np.inf for x in tid.tolist()])[np.searchsorted(tid, pt)]
            pair = np.searchsorted(vid, pv) * len(tid) + np.searchsorted(tid, pt)  # numbers within the block
            order = np.argsort(pair)
            pi = order[np.searchsorted(pair, vi * len(tid) + ti, sorter=order)]
        n = len(u)
        h, g, a, b = np.zeros(n), np.zeros(n), np.zeros(n), np.zeros(n)
        by_u, by_v = np.argsort(ui, kind="stable"), np.argsort(vi, kind="stable")
        by_user = np.zeros((len(uid), k1))
        likelihood, lost = 0.0, 0
        for at in range(0, n, SLICE):
            o = by_u[at : at + SLICE]
            mine, near = lam[ui[o]], phi[vi[o]]
            a[o] = interest = np.einsum("ij,ij->i", theta[ui[o]], near)
            if kind == "topics":
                other = np.einsum("ij,ij->i", ctx[ti[o]], phix[vi[o]])
            else:
                other = was[pi[o]] if kind == "items" else spread[vi[o]]
            b[o] = other
            p = mine * interest + (1 - mine) * other
            ok = p > 0
            r = np.where(ok, c[o] / np.where(ok, p, 1), 0)
            h[o], g[o] = r * mine, r * (1 - mine)
            likelihood, lost = likelihood + float(np.sum(c[o][ok] * np.log(p[ok]))), lost + int((~ok).sum())
            near *= h[o][:, None]
            first = _runs(ui[o])
            by_user[ui[o][first]] += np.add.reduceat(near, first, axis=0)
        by_user *= theta
        mass = np.bincount(ui, h * a, len(uid))
        by_user[mass <= 0] = theta[mass <= 0]  # without interest mass a user keeps the old interest
        by_item = np.zeros((len(vid), k1 + k2))
        _add_by(by_item[:, :k1], by_v, vi, lambda o: h[o][:, None] * theta[ui[o]])
        if k2:
            _add_by(by_item[:, k1:], by_v, vi, lambda o: g[o][:, None] * ctx[ti[o]])
        by_item *= both
        zero = np.zeros
        out = [
            (USER, uid, zero(len(uid)), uid, by_user, mass, np.bincount(ui, c, len(uid))),
            (ITEM, vid, zero(len(vid)), vid, by_item, spread, zero(len(vid))),
            (TOTAL, np.array([LIKELIHOOD]), zero(1), np.array([block]), zero((1, 0)), np.array([likelihood]), np.array([float(lost)])),
        ]
        if kind == "topics":
            by_time = zero((len(tid), k2))
            _add_by(by_time, np.argsort(ti, kind="stable"), ti, lambda o: g[o][:, None] * phix[vi[o]])
            out.append((CONTEXT, zero(len(tid)), tid, tid, ctx * by_time, zero(len(tid)), zero(len(tid))))
        elif kind == "items":
            out.append((PLACE, pv, pt, pv, zero((len(pv), 0)), np.bincount(pi, g * b, len(pv)), zero(len(pv))))
        return pa.concat_tables(_partial(block, shards, *x) for x in out)

    return run


def _state(kind: int, ids: np.ndarray, place: np.ndarray, blocks: tuple[np.ndarray, np.ndarray] | None, vec: np.ndarray, val: np.ndarray, val2: np.ndarray) -> pa.Table:
    n = len(ids)
    needed = pa.nulls(n, pa.list_(pa.int32())) if blocks is None else pa.ListArray.from_arrays(pa.array(np.append(blocks[1], len(blocks[0])).astype(np.int32)), pa.array(blocks[0].astype(np.int32)))
    columns = [np.full(n, kind, np.int32), ids.astype(np.int64), place.astype(np.int32), needed, _bytes(vec), val.astype(float), val2.astype(float)]
    return pa.table([pa.array(x) if isinstance(x, np.ndarray) else x for x in columns], names=[f.split()[0] for f in _STATE.split(", ")])


def merge_kernel(spec: Spec) -> Callable[[pa.Table], pa.Table]:
    """New parameters of one shard from its partial sums. Blocks that sent a sum are those that need the parameter."""
    width = {USER: spec.k1, ITEM: spec.k1 + spec.k2, CONTEXT: spec.k2, PLACE: 0}

    def run(rows: pa.Table) -> pa.Table:
        kinds, out, zero = rows["kind"].to_numpy(), [], np.zeros
        for kind, w in width.items():
            part = rows.filter(pa.array(kinds == kind))
            if not part.num_rows:
                continue
            ids, place, block, val, val2 = (part[x].to_numpy() for x in ("id", "place", "block", "val", "val2"))
            order = np.lexsort((place, ids))
            ids, place, block, val, val2 = ids[order], place[order], block[order], val[order], val2[order]
            first = np.flatnonzero(np.append(True, (ids[1:] != ids[:-1]) | (place[1:] != place[:-1])))
            vec = _matrix(part["vec"], w)[order]
            add = lambda x: np.add.reduceat(x, first, axis=0)  # noqa: B023, E731
            ids, place, needed = ids[first], place[first], (block, first)
            if kind == USER:
                mass, all_ = add(val), add(val2)
                some = np.repeat(mass > 0, np.diff(np.append(first, len(val))))
                theta = add(np.where((some & (val <= 0))[:, None], 0, vec))
                lam = mass / all_ if spec.lam is None else np.full(len(ids), spec.lam)
                out.append(_state(USER, ids, place, needed, _over(theta, theta.sum(1)[:, None]), lam, all_))
            elif kind == ITEM:
                vec = add(vec)
                out.append(_state(ITEM, ids, place, needed, vec, val[first], zero(len(ids))))
                out.append(_state(TOTAL, np.array([BY_TOPIC]), zero(1), None, vec.sum(0)[None], zero(1), zero(1)))
            elif kind == CONTEXT:
                vec = add(vec)
                out.append(_state(CONTEXT, ids, place, needed, _over(vec, vec.sum(1)[:, None]), zero(len(ids)), zero(len(ids))))
            else:
                mass = add(val)
                out.append(_state(PLACE, ids, place, needed, zero((len(ids), 0)), mass, zero(len(ids))))
                times, at = np.unique(place, return_inverse=True)
                out.append(_state(TOTAL, np.full(len(times), BY_INTERVAL), times, None, zero((len(times), 0)), np.bincount(at, mass), zero(len(times))))
        part = rows.filter(pa.array(kinds == TOTAL))
        if part.num_rows:
            out.append(_state(TOTAL, np.array([LIKELIHOOD]), zero(1), None, zero((1, 0)), np.array([part["val"].to_numpy().sum()]), np.array([part["val2"].to_numpy().sum()])))
        return pa.concat_tables(out)

    return run


def _read(rows: DataFrame, spec: Spec) -> tuple[State, float, int]:
    """A state's rows with its totals: as many rows as shards, and as intervals."""
    totals = rows.where(F.col("kind") == TOTAL).where(F.col("id") != BY_INTERVAL).select("id", "vec", "val", "val2").collect()
    by_topic = np.zeros(spec.k1 + spec.k2)
    for r in totals:
        if r.id == BY_TOPIC:
            by_topic += np.frombuffer(r.vec, np.float64)
    by_interval = {}
    if spec.context == "items":
        by_interval = {r.place: r.m for r in rows.where((F.col("kind") == TOTAL) & (F.col("id") == BY_INTERVAL)).groupBy("place").agg(F.sum("val").alias("m")).collect()}
    like = [r for r in totals if r.id == LIKELIHOOD]
    return State(rows, by_topic, by_interval), math.fsum(r.val for r in like), int(sum(r.val2 for r in like))


def begin(layout: Layout, params: Params, store: Stored, name: str = "at-0") -> State:
    """Parameters as rows for the blocks whose cells name them; topics' and intervals' sums need not be 1."""
    spec, none, zero = params.spec, F.array().cast("array<double>"), F.lit(0)
    asked = lambda *keys: layout.cells.groupBy(*keys).agg(F.collect_set("block").alias("blocks"))

    def side(df: DataFrame, kind: int, id_: Column, place: Column, vec: Column, val: Column) -> DataFrame:
        return df.select(F.lit(kind).alias("kind"), id_.cast("long").alias("id"), place.cast("int").alias("place"), "blocks", vec.alias("vec"), val.cast("double").alias("val"))

    items = params.items.join(params.context.select("v", "p"), "v") if spec.context == "fixed" else params.items
    out = side(asked("u").join(params.users, "u"), USER, F.col("u"), zero, F.col("theta"), F.col("lam"))
    out = out.union(side(asked("v").join(items, "v"), ITEM, F.col("v"), zero, F.concat("phi", "phix"), F.col("p") if spec.context == "fixed" else zero))
    if spec.context == "topics":
        out = out.union(side(asked("t").join(params.context, "t"), CONTEXT, zero, F.col("t"), F.col("ctx"), zero))
    elif spec.context == "items":
        out = out.union(side(asked("t", "v").join(params.context, ["t", "v"]), PLACE, F.col("v"), F.col("t"), none, F.col("p")))

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = pa.Table.from_batches([batch])
            kinds = rows["kind"].to_numpy()
            for kind in np.unique(kinds).tolist():
                part = rows.filter(pa.array(kinds == kind)).combine_chunks()
                n = part.num_rows
                vec = part["vec"].combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(float).reshape(n, -1)
                needed = part["blocks"].combine_chunks()
                first = needed.offsets.to_numpy()
                yield from _state(kind, part["id"].to_numpy(), part["place"].to_numpy(), (needed.flatten().to_numpy(), first[:-1] - first[0]), vec, part["val"].to_numpy(), np.zeros(n)).to_batches()
                if kind == ITEM:
                    yield from _state(TOTAL, np.array([BY_TOPIC]), np.zeros(1), None, vec.sum(0)[None], np.zeros(1), np.zeros(1)).to_batches()
                elif kind == PLACE:
                    times, at = np.unique(part["place"].to_numpy(), return_inverse=True)
                    yield from _state(TOTAL, np.full(len(times), BY_INTERVAL), times, None, np.zeros((len(times), 0)), np.bincount(at, part["val"].to_numpy()), np.zeros(len(times))).to_batches()

    return _read(store.put(name, out.mapInArrow(packed, _STATE)), spec)[0]


def step(layout: Layout, spec: Spec, state: State, store: Stored, name: str) -> tuple[State, float, int]:
    """One iteration: new parameters, and the log-likelihood under the old ones with the number of cells of no probability."""
    needed = state.rows.where(F.col("kind") < TOTAL).select(F.explode("blocks").alias("block"), "kind", "id", "place", "vec", "val")
    kernel = step_kernel(spec, state.by_topic, state.by_interval, layout.shards)
    sums = layout.cells.groupBy("block").cogroup(needed.groupBy("block")).applyInArrow(kernel, _PARTIAL)
    return _read(store.put(name, sums.groupBy("shard").applyInArrow(merge_kernel(spec), _STATE)), spec)


def loop_kernel(spec: Spec, state: State) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """All iterations of a cuboid that is one block, by the kernels of the distributed loop; a likelihood row for each."""
    merge, by_topic, by_interval = merge_kernel(spec), state.by_topic, state.by_interval

    def run(cells: pa.Table, given: pa.Table) -> pa.Table:
        topics, times, rows, traced, before = by_topic, by_interval, given, [], None
        for i in range(spec.max_iter):
            rows = merge(step_kernel(spec, topics, times, [0])(cells, rows))
            kinds, ids = rows["kind"].to_numpy(), rows["id"].to_numpy()
            total = lambda x: rows.filter(pa.array((kinds == TOTAL) & (ids == x)))  # noqa: B023, E731
            topics, mass, like = _matrix(total(BY_TOPIC)["vec"], spec.k1 + spec.k2).sum(0), total(BY_INTERVAL), total(LIKELIHOOD)
            times = dict(zip(mass["place"].to_pylist(), mass["val"].to_pylist()))
            now = like["val"][0].as_py()
            traced.append(_state(TOTAL, np.array([LIKELIHOOD]), np.array([i]), None, np.zeros((1, 0)), np.array([now]), like["val2"].to_numpy()))
            if converged(before, now, spec.tol):
                break
            before = now
        return pa.concat_tables([rows.filter(pa.array((kinds != TOTAL) | (ids != LIKELIHOOD))), *traced])

    return run


def _raw(a: np.ndarray, b: np.ndarray, seed: int | None) -> np.ndarray:
    """:func:`raw` of numbers."""
    a, b = a.astype(np.int64), b.astype(np.int64)
    if seed is None:
        return 1 + np.mod(7919 * a + 104729 * b, 1009) / 1009.0
    return 0.5 + np.mod(spark_xxhash64(a, b, seed), 1_000_003) / 1_000_003.0


def fit_whole(cells: pa.Table, spec: Spec) -> pa.Table:
    """A fit of ``spec`` to cells (u, t, v, c and, for a fixed context, p) in one task, from the starting values of :func:`start`: rows (kind, id, place, vec, vec2, val)."""
    u, t, v, c = (cells[x].to_numpy() for x in ("u", "t", "v", "c"))
    some = c > 0
    u, t, v, c = u[some].astype(np.int64), t[some].astype(np.int32), v[some].astype(np.int64), c[some].astype(float)
    uid, (vid, first), tid = np.unique(u), np.unique(v, return_index=True), np.unique(t)
    k1, k2, zero = spec.k1, spec.k2, np.zeros
    vec = lambda ids, n, shift=0: _raw(ids[:, None], np.arange(shift, shift + n)[None], spec.seed) if n else zero((len(ids), 0))
    share = lambda x: _over(x, x.sum(1)[:, None])
    items = np.column_stack([vec(vid, k1), vec(vid, k2, 7)])
    spread = cells["p"].to_numpy()[some][first] if spec.context == "fixed" else zero(len(vid))
    rows = [
        _state(USER, uid, zero(len(uid)), None, share(vec(uid, k1)), np.full(len(uid), spec.lam if spec.lam is not None else spec.start_lam), zero(len(uid))),
        _state(ITEM, vid, zero(len(vid)), None, items, spread, zero(len(vid))),
    ]
    by_interval: dict[int, float] = {}
    if spec.context == "topics":
        rows.append(_state(CONTEXT, zero(len(tid)), tid, None, share(vec(tid, k2)), zero(len(tid)), zero(len(tid))))
    elif spec.context == "items":
        pairs = np.unique(np.searchsorted(vid, v) * len(tid) + np.searchsorted(tid, t))
        pv, pt = vid[pairs // len(tid)], tid[pairs % len(tid)]
        p = _raw(pt, pv, spec.seed)
        by_interval = dict(zip(tid.tolist(), np.bincount(pairs % len(tid), p, len(tid)).tolist()))
        rows.append(_state(PLACE, pv, pt, None, zero((len(pv), 0)), p, zero(len(pv))))
    state, by_topic = pa.concat_tables(rows), items.sum(0)
    if spec.max_iter:
        dealt = pa.table({"block": pa.array(np.zeros(len(u), np.int32)), "u": u, "t": t, "v": v, "c": c})
        state = loop_kernel(spec, State(None, by_topic, by_interval))(dealt, state)
        by_topic, by_interval = zero(k1 + k2), {}
        for r in state.filter(pa.array(state["kind"].to_numpy() == TOTAL)).to_pylist():
            if r["id"] == BY_TOPIC:
                by_topic += np.frombuffer(r["vec"], np.float64)
            elif r["id"] == BY_INTERVAL:
                by_interval[r["place"]] = by_interval.get(r["place"], 0.0) + r["val"]
    done = _unpacked(spec, by_topic, by_interval)
    return pa.Table.from_batches([x for b in state.filter(pa.array(state["kind"].to_numpy() < TOTAL)).combine_chunks().to_batches() for x in done([b])])


def _unpacked(spec: Spec, by_topic: np.ndarray, by_interval: dict[int, float]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Rows of a state as (kind, id, place, vec, vec2, val) with arrays, divided by their sums."""
    k1, k2 = spec.k1, spec.k2

    def unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrays = lambda x: pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(np.ascontiguousarray(x).reshape(-1)))
        for batch in batches:
            rows = pa.Table.from_batches([batch])
            kinds = rows["kind"].to_numpy()
            for kind in np.unique(kinds).tolist():
                part = rows.filter(pa.array(kinds == kind)).combine_chunks()
                n, val, place = part.num_rows, part["val"].to_numpy(), part["place"].to_numpy()
                vec = _matrix(part["vec"], {USER: k1, ITEM: k1 + k2, CONTEXT: k2, PLACE: 0}[kind])
                second = np.zeros((n, 0))
                if kind == ITEM:
                    vec = _over(vec, by_topic)
                    vec, second = vec[:, :k1], vec[:, k1:]
                elif kind == PLACE:
                    val = val / np.array([by_interval.get(x, 0.0) or np.inf for x in place.tolist()])
                yield from pa.table({"kind": part["kind"], "id": part["id"], "place": part["place"], "vec": arrays(vec), "vec2": arrays(second), "val": pa.array(val)}).to_batches()

    return unpacked


#: What :func:`fit_whole` returns.
FITTED = "kind int, id long, place int, vec array<double>, vec2 array<double>, val double"


def as_params(table: DataFrame, spec: Spec, trace: list[tuple[int, float]], by: Sequence[str] = ()) -> Params:
    """Rows of ``FITTED`` as parameters."""
    of = lambda kind: table.where(F.col("kind") == kind)
    if spec.context == "topics":
        context = of(CONTEXT).select(*by, F.col("place").alias("t"), F.col("vec").alias("ctx"))
    elif spec.context == "items":
        context = of(PLACE).select(*by, F.col("place").alias("t"), F.col("id").alias("v"), F.col("val").alias("p"))
    else:
        context = of(ITEM).select(*by, F.col("id").alias("v"), F.col("val").alias("p"))
    return Params(of(USER).select(*by, F.col("id").alias("u"), F.col("vec").alias("theta"), F.col("val").alias("lam")), of(ITEM).select(*by, F.col("id").alias("v"), F.col("vec").alias("phi"), F.col("vec2").alias("phix")), context, spec, trace)


def _final(state: State, spec: Spec, store: Stored, trace: list[tuple[int, float]]) -> Params:
    """The parameters as tables of arrays, written as one."""
    rows = state.rows.where(F.col("kind") < TOTAL).select("kind", "id", "place", "vec", "val")
    return as_params(store.put("final", rows.mapInArrow(_unpacked(spec, state.by_topic, state.by_interval), FITTED)), spec, trace)


def converged(before: float | None, now: float, tol: float) -> bool:
    return before is not None and abs(now - before) <= tol * max(1.0, abs(before))


def run(c: DataFrame, spec: Spec, background: DataFrame | None = None, given: Params | None = None, label: str = "em") -> Params:
    """Fit ``spec`` to the cuboid ``c``, from ``given`` parameters or from starting values.

    Parameters are written after every iteration, or at the end where one block holds all cells and one task does the iterations; the trace
    holds the log-likelihood before each update.
    """
    store = Stored(c.sparkSession, label)
    layout = lay_out(c, store, spec)
    params = given or start(store.spark.read.parquet(f"{store.root}/rated"), spec, store.put("background", background) if background is not None else None, divided=False)
    state, trace, before = begin(layout, params, store), [*params.trace], None
    if layout.blocks == 1 and spec.max_iter:
        needed = state.rows.where(F.col("kind") < TOTAL).select(F.explode("blocks").alias("block"), "kind", "id", "place", "vec", "val")
        rows = store.put("at-all", layout.cells.groupBy("block").cogroup(needed.groupBy("block")).applyInArrow(loop_kernel(spec, state), _STATE))
        state = _read(rows, spec)[0]
        trace += [(r.place, r.val) for r in rows.where((F.col("kind") == TOTAL) & (F.col("id") == LIKELIHOOD)).orderBy("place").collect()]
    for i in range(spec.max_iter if layout.blocks > 1 else 0):
        new, likelihood, _ = step(layout, spec, state, store, f"at-{i + 1}")
        store.drop(f"at-{i}")
        state = new
        trace.append((i, likelihood))
        if converged(before, likelihood, spec.tol):
            break
        before = likelihood
    out = _final(state, spec, store, trace)
    layout.cells.unpersist()
    return out
