"""Exact top-k of items for query vectors: brute force, and threshold algorithms that stop early.

A score is the product of a query's and an item's vectors. For vectors without negative entries, lists of items sorted
by each entry bound the score of every item not yet met, so a walk down the lists may stop. Items are dealt to shards of a
bounded size, each one row with its vectors and its sorted lists (:func:`index_shards`, which may be stored and read by many searches). A task
reads a shard once and answers the queries that stream through it; nothing is broadcast. Equal scores are
ordered by the smaller item. With ``prune`` a search reads only the items that can be among any query's k best (:mod:`dualmix.operators.band`). ``context`` adds, for each interval, a list of its own: rows (t, v, p) that count with the last entry of the
query's vector.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dualmix.functions.hashing import even_keys
from dualmix.operators.band import SURE, band
from dualmix.sources.scratch import Stored, shared_dir

SHARD_BYTES = 64 << 20
#: Queries that go down the lists in step.
IN_STEP = 256
RECS = "qid long, u long, t int, v long, score double, examined long, accesses long, bound double, early boolean, shard int, rank int"
_ROW = "key int, kind int, shard int, payload binary, qid long, u long, t int, v long, p double, qvec array<double>, skip array<long>"


def ranked_lists(items: DataFrame, depth: int | None = None) -> DataFrame:
    """(topic, rank, v, p): items by descending weight in each entry of ``items`` (v, ivec), from rank 1."""
    long = items.select("v", F.posexplode("ivec").alias("topic", "p"))
    rank = F.row_number().over(Window.partitionBy("topic").orderBy(F.desc("p"), "v"))
    out = long.withColumn("rank", rank)
    return (out if depth is None else out.where(F.col("rank") <= depth)).select("topic", "rank", "v", "p")


class Index:
    """Item vectors of a shard, and their order in each list. One interval's own list may stand after the others."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, lists: np.ndarray | None = None):
        if lists is None:
            by_id = np.argsort(ids, kind="stable")
            ids, vectors = ids[by_id], vectors[by_id]
        self.ids, self.x, self.width = ids, vectors, vectors.shape[1]
        self._lists, self._values, self.own = lists, None, None
        self._bands: dict[int, np.ndarray] = {}
        self._less: dict[int, Index] = {}
        self._short: tuple | None = None

    @property
    def lists(self) -> np.ndarray:
        """Items of each list in order; a last row has room for an interval's own."""
        if self._lists is None:
            own = np.arange(len(self.ids)) if self.own is None else np.argsort(-self.own, kind="stable")
            self._lists = np.concatenate([np.argsort(-self.x, axis=0, kind="stable").T, own[None]]).astype(np.int32)  # ties: the smaller item first
        return self._lists

    @property
    def values(self) -> np.ndarray:
        if self._values is None:
            self._values = np.zeros(self.lists.shape)
            for z in range(self.width):
                self._values[z] = self.x[self.lists[z], z]
            if self.own is not None:
                self._values[-1] = self.own[self.lists[-1]]
        return self._values

    def with_own(self, items: np.ndarray, weights: np.ndarray) -> "Index":
        """Put an interval's list after the others, in the place of the one before; no vector is copied."""
        self.own = np.zeros(len(self.ids))
        self.own[np.searchsorted(self.ids, items)] = weights
        if self._lists is not None:
            order = np.argsort(-self.own, kind="stable")
            if not self._lists.flags.writeable:
                self._lists = self._lists.copy()
            self.lists[-1], self.values[-1] = order, self.own[order]
        return self

    def narrowed(self, k: int) -> "Index":
        """The items that can be among the ``k`` best of a query without negative weights, with the interval's list."""
        if k not in self._bands:
            self._bands[k] = band(self.x, k)
        some = self._bands[k]
        if self.own is not None:  # an item without a weight of the interval's own is beaten as before
            some = np.union1d(some, np.flatnonzero(self.own))
            some = some[band(np.column_stack([self.x[some], self.own[some]]), k)]
        if len(some) == len(self.ids):
            return self
        out = Index(self.ids[some], self.x[some])
        out.own = None if self.own is None else self.own[some]
        return out

    def lessened(self, k: int) -> "Index":
        """:meth:`narrowed`, kept for the next query; without an interval's list."""
        if k not in self._less:
            self._less[k] = self.narrowed(k)
        return self._less[k]

    def short(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, float] | None:
        """(vectors in single precision with a last entry of 1, the longest first; their places; what each entry was divided by; the greatest length), or None where entries aren't finite."""
        if self._short is None:
            top = np.abs(self.x).max(0)
            if not np.isfinite(top).all():
                return None
            top[top == 0] = 1.0
            length = np.sqrt(np.square(self.x / top).sum(1))
            place = np.argsort(-length, kind="stable")
            self._short = np.column_stack([self.x[place] / top, np.ones(len(place))]).astype(np.float32), place, top, float(length.max(initial=0))
        return self._short

    def order(self, z: int) -> np.ndarray:
        return self.lists[z]

    def entry(self, items: np.ndarray | int, z: int):
        return self.own[items] if z == self.width else self.x[items, z]

    def score(self, items: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Scores added up entry by entry in one order, so a bound added up alike is never below one."""
        out = np.zeros(len(items))
        for z in range(len(q)):
            if q[z]:
                out += self.entry(items, z) * q[z]
        return out

    def payload(self, ordered: bool) -> bytes:
        head = np.array([len(self.ids), self.width, ordered], np.int64)
        parts = [head, self.ids.astype(np.int64), np.ascontiguousarray(self.x, np.float64)]
        return b"".join(x.tobytes() for x in (parts + [self.lists] if ordered else parts))


def load_index(payload: bytes) -> Index:
    n, width, ordered = np.frombuffer(payload, np.int64, 3).tolist()
    ids = np.frombuffer(payload, np.int64, n, 24)
    x = np.frombuffer(payload, np.float64, n * width, 24 + 8 * n).reshape(n, width)
    lists = np.frombuffer(payload, np.int32, n * (width + 1), 24 + 8 * n * (1 + width)).reshape(width + 1, n) if ordered else None
    return Index(ids, x, lists)


def _best(scores: np.ndarray, k: int) -> np.ndarray:
    if len(scores) > k:
        kth = np.partition(scores, len(scores) - k)[len(scores) - k]
        pick = np.flatnonzero(scores >= kth)
    else:
        pick = np.arange(len(scores))
    return pick[np.lexsort((pick, -scores[pick]))][:k]


def scan(index: Index, q: np.ndarray, k: int, skip: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, tuple]:
    score = index.score(np.arange(len(index.ids)), q)
    if skip is not None and len(skip):
        score[skip] = -np.inf
    best = _best(score, k)
    best = best[score[best] > -np.inf]
    return best, score[best], (len(score), len(score), -math.inf, False)


def _refuse_negative(index: Index, q: np.ndarray, active: list[int] | np.ndarray) -> None:
    if (q < 0).any() or any((index.entry(np.arange(len(index.ids)), z) < 0).any() for z in active):
        raise ValueError("lists bound scores only if no entry is negative")


def walk(index: Index, q: np.ndarray, k: int, skip: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, tuple]:
    """Go down the list whose next item scores best; stop once the k-th result beats the bound of all items not met.

    Lists of no weight say nothing about scores or the bound and aren't read. ``examined`` counts distinct items that were scored,
    ``accesses`` the steps down lists.
    """
    n = len(index.ids)
    active = [z for z in range(len(q)) if q[z] > 0]
    if not active or not n:
        return scan(index, q, k, skip)
    _refuse_negative(index, q, active)
    lists = {z: index.order(z) for z in active}
    at = dict.fromkeys(active, 0)
    known: dict[int, float] = {}
    seen: set[int] = set() if skip is None else set(skip.tolist())
    results: list[tuple[float, int]] = []  # least score first, of equals the larger item
    accesses, early = len(active), False

    def score(i: int) -> float:
        if i not in known:
            s = 0.0
            for z in active:
                s += index.entry(i, z) * q[z]
            known[i] = float(s)
        return known[i]

    def bound() -> float:
        s = 0.0
        for z in active:
            s += index.entry(lists[z][at[z]], z) * q[z]
        return float(s)

    heads = [(-score(int(lists[z][0])), z) for z in active]
    heapq.heapify(heads)
    last = math.inf
    while heads:
        _, z = heapq.heappop(heads)
        i = int(lists[z][at[z]])
        if i not in seen:
            if len(results) == k:
                last = bound()
                if results[0][0] > last:
                    early = True
                    break
            seen.add(i)
            entry = (score(i), -i)
            if len(results) < k:
                heapq.heappush(results, entry)
            elif entry > results[0]:
                heapq.heapreplace(results, entry)
        at[z] += 1
        if at[z] == n:  # a whole list was read: every item has been met
            break
        accesses += 1
        heapq.heappush(heads, (-score(int(lists[z][at[z]])), z))
    best = sorted(results, key=lambda r: (-r[0], -r[1]))
    return np.array([-i for _, i in best], np.int64), np.array([s for s, _ in best]), (len(known), accesses, last, early)


def deepen(index: Index, q: np.ndarray, k: int, skip: np.ndarray | None = None, start: int = 64) -> tuple[np.ndarray, np.ndarray, tuple]:
    """The same a set at a time: score all items down to a depth of every list, test the bound there, double the depth."""
    n = len(index.ids)
    active = [z for z in range(len(q)) if q[z] > 0]
    if not active or not n:
        return scan(index, q, k, skip)
    _refuse_negative(index, q, active)
    depth = max(start, k)
    while True:
        depth = min(depth, n)
        met = np.unique(np.concatenate([index.order(z)[:depth] for z in active]))
        if skip is not None and len(skip):
            met = met[~np.isin(met, skip)]
        score = index.score(met, q)
        best = _best(score, k)
        last = -math.inf
        if depth < n:
            last = 0.0
            for z in active:
                last += float(index.entry(index.order(z)[depth], z)) * q[z]
        if depth == n or len(best) == k and score[best[-1]] > last:
            return met[best], score[best], (len(met), depth * len(active), last, depth < n)
        depth *= 2


Found = tuple[np.ndarray, np.ndarray, tuple]


def scan_many(index: Index, qs: np.ndarray, k: int, skips: list[np.ndarray | None]) -> list[Found]:
    """:func:`scan` for many queries: a product of matrices finds those near the k-th best, which are scored again in the one order."""
    n, w = len(index.ids), index.width
    out = []
    for at in range(0, len(qs), 64):
        q = qs[at : at + 64]
        near = q[:, :w] @ index.x.T
        if q.shape[1] > w:
            near += q[:, w:] * index.own
        for i, skip in enumerate(skips[at : at + 64]):
            if skip is not None:
                near[i, skip] = -np.inf
        kth = np.partition(near, n - k, axis=1)[:, n - k] if n > k else np.full(len(q), -np.inf)
        for i in range(len(q)):
            edge = kth[i] - 1e-9 * abs(kth[i])
            some = np.flatnonzero((near[i] >= edge) & (near[i] > -np.inf))
            score = index.score(some, q[i])
            best = _best(score, k)
            out.append((some[best], score[best], (n, n, -math.inf, False)))
    return out


Rows = tuple[np.ndarray, np.ndarray, np.ndarray, tuple[np.ndarray, ...]]


def _as_rows(results: list[Found]) -> Rows:
    """(query, item, score, counts) of results, a row an item."""
    each = [len(r[0]) for r in results]
    counts = tuple(np.repeat(np.array([r[2][i] for r in results]), each) for i in range(4))
    return np.repeat(np.arange(len(results)), each), np.concatenate([r[0] for r in results]).astype(np.int64), np.concatenate([r[1] for r in results]), counts


def scan_rows(index: Index, qs: np.ndarray, k: int) -> Rows:
    """:func:`scan_many` of more than ``k`` items for queries without a skip, a block of them at a time: the k-th best of the strongest items bounds what is scored again."""
    n = len(index.ids)
    x = index.x if qs.shape[1] == index.width else np.column_stack([index.x, index.own])
    top = x.max(0)
    core = np.argsort(-(x / np.where(top > 0, top, 1)).sum(1), kind="stable")[: 32 * k]
    out = []
    step = max(1, min(IN_STEP, (8 << 20) // n))
    for a in range(0, len(qs), step):
        q = qs[a : a + step]
        near = q @ x.T
        kth = np.partition(near[:, core], len(core) - k, axis=1)[:, len(core) - k]
        r, i = np.nonzero(near >= (kth - 1e-9 * np.abs(kth))[:, None])
        score = np.zeros(len(r))
        for z in range(q.shape[1]):  # in the one order
            score += x[i, z] * q[r, z]
        order = np.lexsort((i, -score, r))
        each = np.bincount(r, minlength=len(q))
        best = order[((np.cumsum(each) - each)[:, None] + np.arange(k)).reshape(-1)]
        out.append((r[best] + a, i[best], score[best]))
    r, i, score = (np.concatenate(c) for c in zip(*out))
    m = len(r)
    return r, i, score, (np.full(m, n), np.full(m, n), np.full(m, -math.inf), np.zeros(m, bool))


#: Items and queries whose scores :func:`scan_short` holds at a time.
TILE, LANES = 2_048, 256


def scan_short(index: Index, qs: np.ndarray, k: int) -> Rows:
    """:func:`scan_many` for queries without a skip: all items are scored in single precision, and those that its error leaves possible again in the one order.

    An item whose score is below the k-th best so far by more than the error has k others above it, so it needs no second look. Where that leaves
    too many to hold, as among equal scores, the queries are scanned in double precision.
    """
    n, out = len(index.ids), []
    for a in range(0, len(qs), LANES):
        q = qs[a : a + LANES]
        found = _possible(index, q, k)
        if found is None and 4 * k < n <= TILE:
            found = scan_rows(index, q, k)[:3]
        elif found is None:
            found = _as_rows(scan_many(index, q, k, [None] * len(q)))[:3]
        else:
            r, i, score = found
            order = np.lexsort((i, -score, r))
            each = np.bincount(r, minlength=len(q))
            best = order[((np.cumsum(each) - each)[:, None] + np.arange(k)).reshape(-1)]
            found = r[best], i[best], score[best]
        out.append((found[0] + a, *found[1:]))
    r, i, score = (np.concatenate(c) for c in zip(*out))
    m = len(r)
    return r, i, score, (np.full(m, n), np.full(m, n), np.full(m, -math.inf), np.zeros(m, bool))


def _possible(index: Index, qs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
    """(query, item, score) of all that can be among the ``k`` best; None if they are too many, or single precision can't tell."""
    n, w, m = len(index.ids), index.width, len(qs)
    short = index.short() if n > TILE >= 4 * k else None
    if short is None or not np.isfinite(qs).all():
        return None
    x, place, top, longest = short
    q = qs * top
    most = np.abs(q).max(1)
    if not ((most > SURE) & (most < 1 / SURE)).all():
        return None
    q /= most[:, None]
    # rounding of both entries, of the edge, their products and the sum, twice over; and what single precision can't hold at all
    error = (w + 4) * 2.0**-22 * np.sqrt(np.square(q).sum(1)) * longest + w * 1e-37
    lanes = np.concatenate([q.T, np.zeros((1, m))]).astype(np.float32)
    scores, above = np.empty((TILE, m), np.float32), np.empty((TILE, m), bool)
    np.matmul(x[:TILE], lanes, out=scores)
    edge = np.partition(scores, TILE - k, axis=0)[TILE - k] - 2 * error
    new = [np.flatnonzero(scores >= edge.astype(np.float32))]
    lanes[w] = -edge
    r, i, score = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    room, some, look = (2_000 + 64 * k) * m, 0, TILE
    for at in range(0, n, TILE):
        part = x[at : at + TILE]
        if at:  # every item beyond the first ones
            np.matmul(part, lanes, out=scores[: len(part)])
            np.greater_equal(scores[: len(part)], 0, out=above[: len(part)])
            new.append(np.flatnonzero(above[: len(part)]) + at * m)
        some += len(new[-1])
        if at + TILE >= look or some > room or at + TILE >= n:  # a better k-th best, after twice as many items each time
            look *= 2
            if some > room:
                return None
            hit = np.concatenate(new)
            rows, items = hit % m, place[hit // m]
            exact = np.zeros(len(hit))
            for z in range(w):  # in the one order
                exact += index.x[items, z] * qs[rows, z]
            r, i, score = np.append(r, rows), np.append(i, items), np.append(score, exact)
            order = np.lexsort((-score, r))
            each = np.bincount(r, minlength=m)
            kth = score[order[np.cumsum(each) - each + k - 1]]
            keep = score >= kth[r]
            r, i, score = r[keep], i[keep], score[keep]
            lanes[w] = error - kth / most
            new, some = [], len(r)
    return r, i, score


def walk_many(index: Index, qs: np.ndarray, k: int, skips: list[np.ndarray | None]) -> list[Found]:
    """:func:`walk` for many queries in step: each goes down the list whose next item scores best for it.

    Scores and bounds may differ from the one order's in the last digits, so a query stops only where its k-th result is above the bound by more than that.
    """
    n, m, width = len(index.ids), len(qs), qs.shape[1]
    active = qs > 0
    if not n or not active.any(1).all():
        walks = active.any(1) & (n > 0)
        found = iter(walk_many(index, qs[walks], k, [x for x, y in zip(skips, walks) if y]) if walks.any() else [])
        rest = iter(scan_many(index, qs[~walks], k, [x for x, y in zip(skips, walks) if not y]))
        return [next(found) if y else next(rest) for y in walks]
    _refuse_negative(index, qs, np.flatnonzero(active.any(0)))
    lists, values, x, own = index.lists, index.values, index.x, index.own
    if width == index.width:
        own = None

    def scores(rows: np.ndarray, items: np.ndarray) -> np.ndarray:
        out = np.einsum("ij,ij->i", x[items], qs[rows, : index.width])
        return out if own is None else out + own[items] * qs[rows, -1]

    pos = np.zeros((m, width), np.int64)
    item = np.broadcast_to(lists[:width, 0], (m, width)).copy()
    r, z = np.nonzero(active)
    head = np.full((m, width), -np.inf)
    head[r, z] = scores(r, item[r, z])
    bound = (qs * values[:width, 0]).sum(1)
    seen, known = np.zeros((m, n), bool), np.zeros((m, n), bool)
    known[r, item[r, z]] = True
    for i, skip in enumerate(skips):
        if skip is not None:
            seen[i, skip] = True
    got, got_score = np.full((m, k), n, np.int64), np.full((m, k), -np.inf)
    worst, worst_at, count = np.full(m, -np.inf), np.zeros(m, np.int64), np.zeros(m, np.int64)
    accesses, early, last = active.sum(1), np.zeros(m, bool), np.full(m, math.inf)
    examined = known.sum(1)
    live = np.arange(m)
    lists_z = np.arange(width)
    while len(live):
        z = head[live].argmax(1)
        i = item[live, z]
        fresh = ~seen[live, i]
        stop = fresh & (count[live] == k) & (worst[live] > bound[live] * (1 + 1e-9))
        if stop.any():
            rows = live[stop]
            exact = (qs[rows] * values[lists_z, pos[rows]]).sum(1)
            sure = worst[rows] > exact * (1 + 1e-12)
            last[rows], bound[rows], early[rows] = exact, exact, sure
            stop[stop] = sure
        add = np.flatnonzero(fresh & ~stop)
        if len(add):
            rows, new = live[add], i[add]
            seen[rows, new] = True
            score = head[rows, z[add]]
            room = count[rows] < k
            better = room | (score > worst[rows]) | ((score == worst[rows]) & (new < got[rows, worst_at[rows]]))
            rows, new, score, room = rows[better], new[better], score[better], room[better]
            at = np.where(room, count[rows], worst_at[rows])
            got[rows, at], got_score[rows, at] = new, score
            count[rows] += room
            full = rows[count[rows] == k]
            low = got_score[full].min(1)
            at = np.where(got_score[full] == low[:, None], got[full], -1).argmax(1)  # of equals the larger item
            worst[full], worst_at[full] = low, at
        go = ~stop
        live, z = live[go], z[go]
        pos[live, z] += 1
        go = pos[live, z] < n  # a whole list was read: every item has been met
        live, z = live[go], z[go]
        at = pos[live, z]
        new = lists[z, at]
        accesses[live] += 1
        bound[live] += qs[live, z] * (values[z, at] - values[z, at - 1])
        item[live, z] = new
        head[live, z] = scores(live, new)
        examined[live] += ~known[live, new]
        known[live, new] = True
    out = []
    for i in range(m):
        some = np.sort(got[i, : count[i]])
        score = index.score(some, qs[i])
        best = _best(score, k)
        out.append((some[best], score[best], (int(examined[i]), int(accesses[i]), float(last[i]), bool(early[i]))))
    return out


def deepen_many(index: Index, qs: np.ndarray, k: int, skips: list[np.ndarray | None]) -> list[Found]:
    return [deepen(index, q, k, skip) for q, skip in zip(qs, skips)]


def _shard(shards: int, part: F.Column | None) -> F.Column:
    shard = F.pmod(F.xxhash64("v"), F.lit(shards)).cast("int")
    return shard if part is None else shard + part * shards


METHODS: dict[str, Callable] = {"bf": scan_many, "walk": walk_many, "rounds": deepen_many}


def shards_of(items: DataFrame, ordered: bool = True, by: str | None = None) -> int:
    """Shards of a bounded size for the vectors and, where ``ordered``, the lists of ``items`` (v, ivec); with ``by``, of the largest of many sets."""
    size = (items.groupBy(by) if by else items).agg(F.count(F.lit(1)).alias("n"), F.max(F.size("ivec")).alias("w")).agg(F.max("n").alias("n"), F.max("w").alias("w")).first()
    return max(1, math.ceil((size.n or 0) * ((size.w or 0) + 1) * (12 if ordered else 8) / SHARD_BYTES))


def index_shards(items: DataFrame, shards: int | None = None, ordered: bool = True, part: F.Column | None = None) -> DataFrame:
    """(shard, of, payload): the items of each shard with their vectors and, where ``ordered``, the sorted lists.

    Written to a table once, it serves any number of searches in the place of ``items``. ``part`` tells apart sets of items that have shards of their own.
    """
    shards = shards or shards_of(items, ordered)

    def run(rows: pa.Table) -> pa.Table:
        x = rows["ivec"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(rows.num_rows, -1)
        index = Index(rows["v"].to_numpy(), x)
        return pa.table({"shard": rows["shard"][:1].cast(pa.int32()), "of": pa.array([shards], pa.int32()), "payload": pa.array([index.payload(ordered)], pa.binary())})

    return items.select("v", "ivec", _shard(shards, part).alias("shard")).groupBy("shard").applyInArrow(run, "shard int, of int, payload binary")


def best_of(index: Index, q: np.ndarray, k: int) -> Iterator[tuple[int, int, float]]:
    """(rank, item, score) of one query, from the items that can be among the ``k`` best if these prove to be enough."""
    less = index.lessened(k) if (q >= 0).all() else index
    found, scores, _ = scan(less, q, k)
    if less is not index and (len(found) < k or scores[-1] <= SURE):
        less = index
        found, scores, _ = scan(index, q, k)
    for rank, (v, s) in enumerate(zip(less.ids[found].tolist(), scores.tolist()), 1):
        yield rank, v, s


INDEX, OWN, QUERY = range(3)


def _answers(k: int, method: str, has_context: bool, prune: bool = False) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A shard's row and then, by interval where there are contexts, an interval's list and its queries, in this order, make the answers; only the shard and one list are held."""
    find = METHODS[method]
    names = [f.split()[0] for f in RECS.split(", ")]

    def narrow(index: Index, less: Index, qs: np.ndarray, skips: list[np.ndarray | None]) -> Rows:
        """The search among the band's items; queries that it can't serve, or whose k-th score is too small to prove it, are asked of all items."""
        free = (qs >= 0).all(1) & np.array([x is None for x in skips], bool)
        parts = []
        if free.any():
            at = np.flatnonzero(free)
            found = scan_rows(less, qs[at], k) if method == "bf" and len(less.ids) > k else _as_rows(find(less, qs[at], k, [None] * len(at)))
            least = np.full(len(at), np.inf)
            np.minimum.at(least, found[0], found[2])
            sure = (least > SURE) & (np.bincount(found[0], minlength=len(at)) == k)
            free[at[~sure]] = False
            keep = sure[found[0]]
            parts.append((at[found[0]][keep], less.ids[found[1][keep]], found[2][keep], tuple(c[keep] for c in found[3])))
        if not free.all():
            at = np.flatnonzero(~free)
            found = _as_rows(find(index, qs[at], k, [skips[i] for i in at]))
            parts.append((at[found[0]], index.ids[found[1]], found[2], found[3]))
        return tuple(np.concatenate(c) for c in zip(*(x[:3] for x in parts))) + (tuple(np.concatenate(c) for c in zip(*(x[3] for x in parts))),)

    def answer(index: Index, less: Index | None, shard: int, rows: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        qs = rows.column("qvec").flatten().to_numpy(zero_copy_only=False).reshape(rows.num_rows, -1)
        skips: list[np.ndarray | None] = [None] * rows.num_rows
        if rows.column("skip").null_count < rows.num_rows:
            for i, held in enumerate(rows.column("skip").to_pylist()):
                if held:
                    at = np.searchsorted(index.ids, held)
                    skips[i] = at[index.ids[np.minimum(at, len(index.ids) - 1)] == held]
        step = IN_STEP if less is None else max(IN_STEP, min(16 * IN_STEP, (16 << 20) // max(1, len(less.ids))))
        for a in range(0, rows.num_rows, step):
            q, skip = qs[a : a + step], skips[a : a + step]
            if less is not None:
                r, v, score, counts = narrow(index, less, q, skip)
            else:
                plain = method == "bf" and q.shape[1] == index.width and all(x is None for x in skip)
                r, i, score, counts = scan_short(index, q, k) if plain else _as_rows(find(index, q, k, skip))
                v = index.ids[i]
            if not len(r):
                continue
            first = np.append(True, r[1:] != r[:-1])  # a query's rows lie together, the best first
            rank = np.arange(len(r)) - np.maximum.accumulate(np.where(first, np.arange(len(r)), 0)) + 1
            examined, accesses, bound, early = counts
            who = pa.array(r + a)
            columns = [*(rows.column(c).take(who) for c in ("qid", "u", "t")), v.astype(np.int64), score, examined.astype(np.int64), accesses.astype(np.int64), bound.astype(float), early.astype(bool), np.full(len(r), shard, np.int32), rank.astype(np.int32)]
            yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in columns], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index, less, key, shard, when = None, None, None, 0, None
        own: list[tuple] = []
        for batch in batches:
            key_, kind_ = batch.column("key").to_numpy(), batch.column("kind").to_numpy()
            t_ = batch.column("t").fill_null(-(1 << 31)).to_numpy() if has_context else np.zeros(batch.num_rows, int)
            new = (np.diff(key_) != 0) | (np.diff(kind_) != 0) | (np.diff(t_) != 0)
            cuts = np.append(np.append(0, np.flatnonzero(new) + 1), batch.num_rows).tolist()
            for a, b in zip(cuts[:-1], cuts[1:]) if batch.num_rows else ():
                rows, now, kind, t = batch.slice(a, b - a), int(key_[a]), int(kind_[a]), int(t_[a])
                if now != key:
                    index, less, key, own, when = None, None, now, [], None
                if kind == INDEX:
                    index, shard = load_index(rows.column("payload")[0].as_py()), rows.column("shard")[0].as_py()
                    if has_context and not prune:
                        index.lists  # noqa: B018  lists are in place before the intervals' own
                    continue
                if index is None:
                    continue  # a shard without items
                if t != when:
                    own, less, when = [], None, t
                if kind == OWN:
                    own.append(tuple(rows.column(c).to_numpy() for c in ("v", "p")))
                    less = None
                    continue
                if less is None:
                    if has_context:
                        index.with_own(*(np.concatenate(c) for c in zip(*own)) if own else (np.zeros(0, np.int64), np.zeros(0)))
                    less = index.narrowed(k) if prune else index
                yield from answer(index, less if prune else None, shard, rows)

    return run


def topk(queries: DataFrame, items: DataFrame, k: int, method: str = "walk", context: DataFrame | None = None, shards: int | None = None, prune: bool = False, by: tuple[str, Sequence[int]] | None = None) -> DataFrame:
    """(qid, u, t, rank, v, score, examined, accesses) of the ``k`` best items of every query.

    ``queries`` has qid, u, t, qvec and perhaps ``skip``, an array of items to leave out. ``items`` is (v, ivec) or what :func:`index_shards` made of it. Each shard gives its own k
    best, of which the k best overall are kept; counts are summed over shards. ``prune`` leaves out the items that can't be among any query's k best,
    so the results are the same and the counts are of fewer items. ``by``, an integer column and its values, makes one search of many: queries, items and contexts of a value are searched by themselves.
    """
    spark = queries.sparkSession
    name, values = by or (None, (0,))
    part = F.element_at(F.create_map(*(F.lit(x) for p in enumerate(values) for x in p[::-1])), F.col(name)) if by else None
    if "payload" in items.columns:
        index = items
        shards = (items.agg(F.max("of")).first()[0]) or 1
    else:
        ordered = method != "bf" and not prune
        shards = shards or shards_of(items, ordered, name)
        index = index_shards(items, shards, ordered, part)
    # few shards are read by several tasks each, which share the queries; an interval's list and its queries meet in one of them
    copies = max(1, math.ceil(int(spark.sparkContext.defaultParallelism) * (1 if context is None else 2) / (shards * len(values))))
    keys = F.array(*(F.lit(x) for x in even_keys(shards * len(values) * copies)))
    each = lambda m: F.explode(F.sequence(F.lit(0), F.lit(m - 1)))
    if "skip" not in queries.columns:
        queries = queries.withColumn("skip", F.lit(None).cast("array<bigint>"))
    none = {f.split()[0]: F.lit(None).cast(f.split()[1]) for f in _ROW.split(", ")}

    def rows(df: DataFrame, kind: int, shard: F.Column, copy: F.Column) -> DataFrame:
        have = df.withColumn("shard", shard).withColumn("_copy", copy)
        key = F.get(keys, F.col("shard") * copies + F.col("_copy"))
        given = {"key": key, "kind": F.lit(kind), "shard": F.col("shard").cast("int")}
        return have.select(*((given[c] if c in given else F.col(c).cast(x.dataType) if (x := have.schema[c] if c in have.columns else None) else none[c]).alias(c) for c in none))

    all_ = rows(index.select("shard", "payload"), INDEX, F.col("shard"), each(copies))
    copy = F.pmod(F.xxhash64("qid"), F.lit(copies)).cast("int")
    if context is not None:  # few intervals are shared by several tasks too
        parts = max(1, copies // max(1, context.select("t").distinct().count())) if copies > 1 else 1
        at = F.xxhash64(F.col("t").cast("int"))
        copy = F.pmod(at + F.pmod(F.xxhash64("qid"), F.lit(parts)), F.lit(copies)).cast("int")
        lists = context.select(*[name] * bool(by), "t", F.col("v").cast("long").alias("v"), "p", each(parts).alias("_part"))
        all_ = all_.union(rows(lists, OWN, _shard(shards, part), F.pmod(at + F.col("_part"), F.lit(copies)).cast("int")))
    asked = queries.select(*[name] * bool(by), "qid", "u", "t", "qvec", "skip")
    if by:  # a generator stands by itself
        asked = asked.withColumn("_shard", each(shards)).withColumn("_shard", F.col("_shard") + part * shards)
    all_ = all_.union(rows(asked, QUERY, F.col("_shard") if by else each(shards), copy))
    order = ("kind",) if context is None else ("t", "kind")  # a shard's row has no interval and so comes first
    dealt = all_.repartition(shards * len(values) * copies, "key").sortWithinPartitions("key", *order)
    ranked = dealt.mapInArrow(_answers(k, method, context is not None, prune), RECS)
    if by:
        ranked = ranked.withColumn(name, F.get(F.array(*(F.lit(x) for x in values)), (F.col("shard") / shards).cast("int")))
    if shards > 1:  # a single shard's ranks are the queries'
        w = Window.partitionBy("qid", *[name] * bool(by))
        # a shard's counts stand in each of its rows for a query: take them once, from the shard's best
        ranked = ranked.withColumn("_once", F.col("rank") == 1)
        ranked = ranked.withColumn("rank", F.row_number().over(w.orderBy(F.desc("score"), "v")))
        for c in ("examined", "accesses"):
            ranked = ranked.withColumn(c, F.sum(F.when(F.col("_once"), F.col(c)).otherwise(F.lit(0))).over(w))
        ranked = ranked.withColumn("early", F.max("early").over(w))
    return ranked.where(F.col("rank") <= k).select(*[name] * bool(by), "qid", "u", "t", "rank", "v", "score", "examined", "accesses", "early")


def candidates(items: DataFrame, k: int) -> DataFrame:
    """The rows of ``items`` (v, ivec) that can be among the ``k`` best of a query without negative weights: those of each partition, and of these once more those of all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if held:
            rows = pa.concat_tables(held)
            x = rows["ivec"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(rows.num_rows, -1)
            yield from rows.take(pa.array(band(x, k))).to_batches()

    items = items.select("v", "ivec")
    return items.mapInArrow(run, items.schema).coalesce(1).mapInArrow(run, items.schema)


def cross_score(queries: DataFrame, items: DataFrame, k: int, most: int = 100_000) -> DataFrame:
    """The scan as relational operators: a cross join of queries and items, and a window.

    Only :func:`candidates` are joined with all queries, sent to every task where they are ``most`` at the highest. Queries whose k-th score doesn't
    prove that these were enough are joined with all items.
    """
    store = Stored(queries.sparkSession, "cross")
    asked = store.put("asked", queries.select("qid", "u", "t", "qvec"))
    few = store.put("few", candidates(items, k))
    dot = F.aggregate(F.zip_with("qvec", "ivec", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)

    def best(q: DataFrame, i: DataFrame) -> DataFrame:
        scored = q.crossJoin(i).select("qid", "u", "t", "v", dot.alias("score"))
        return scored.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("score"), "v"))).where(F.col("rank") <= k)

    spread = asked.where(~F.exists("qvec", lambda x: x < 0)).repartition(4 * int(queries.sparkSession.sparkContext.defaultParallelism), "qid")
    found = store.put("found", best(spread, F.broadcast(few) if few.count() <= most else few))
    sure = found.groupBy("qid").agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("least")).where((F.col("n") == k) & (F.col("least") > SURE)).select("qid")
    rest = store.put("rest", asked.join(sure, "qid", "left_anti"))
    if rest.isEmpty():
        return found
    return found.join(rest, "qid", "left_anti").unionByName(best(rest, items.select("v", "ivec")))


def rounds(queries: DataFrame, lists: DataFrame, items: DataFrame, k: int, start: int = 64) -> DataFrame:
    """The threshold test as DataFrame jobs: every round doubles the depth for the queries that aren't done.

    ``lists`` as :func:`ranked_lists` has them. Each round is a filter on rank, joins and a window. A query without any weight
    scores all items 0, so the smallest ``k`` items are its answer.
    """
    shared_dir(queries.sparkSession)
    n = items.count()
    todo, depth = queries.select("qid", "u", "t", "qvec"), max(start, k)
    weighs = F.exists("qvec", lambda x: x > 0)
    least = items.orderBy("v").limit(k).select("v").withColumn("rank", F.row_number().over(Window.orderBy("v")))  # k rows
    done = todo.where(~weighs).crossJoin(F.broadcast(least)).select("qid", "u", "t", "rank", "v", F.lit(0.0).alias("score"), F.lit(n).cast("long").alias("examined"), F.lit(n).cast("long").alias("depth"))
    todo = todo.where(weighs)
    dot = F.aggregate(F.zip_with("qvec", "ivec", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    while True:
        depth = min(depth, n)
        weights = todo.select("qid", F.posexplode("qvec").alias("topic", "q")).where("q > 0")
        met = weights.join(lists.where(F.col("rank") <= depth), "topic").select("qid", "v").distinct()
        scored = met.join(todo, "qid").join(items, "v").select("qid", "u", "t", "v", dot.alias("score"))
        w = Window.partitionBy("qid")
        best = scored.withColumn("examined", F.count(F.lit(1)).over(w)).withColumn("rank", F.row_number().over(w.orderBy(F.desc("score"), "v"))).where(F.col("rank") <= k)
        edge = weights.join(lists.where(F.col("rank") == depth + 1), "topic").groupBy("qid").agg(F.sum(F.col("q") * F.col("p")).alias("bound"))
        kth = best.groupBy("qid").agg(F.min("score").alias("kth"), F.count(F.lit(1)).alias("got"))
        ready = kth.join(edge, "qid", "left").where((F.col("got") >= min(k, n)) & (F.lit(depth >= n) | (F.col("kth") > F.col("bound")))).select("qid")
        part = best.join(ready, "qid", "left_semi").select("qid", "u", "t", "rank", "v", "score", "examined", F.lit(depth).cast("long").alias("depth"))
        part = part.checkpoint()
        done = done.unionByName(part)
        if depth >= n:
            return done
        todo = todo.join(part.select("qid").distinct(), "qid", "left_anti").checkpoint()
        if todo.isEmpty():
            return done
        depth *= 2
