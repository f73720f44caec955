"""Factor baselines: pairwise-ranking matrix factorisation and a Bayesian tensor with chained time factors.

Both keep their factors as tables and update them block by block, so no step needs all of them in one place.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dualmix.functions.hashing import even_keys
from dualmix.functions.vectors import vector_sum
from dualmix.sources.scratch import Stored


def _vec(rows: np.ndarray) -> pa.Array:
    n, w = rows.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * w), pa.array(np.ascontiguousarray(rows, dtype=float).reshape(-1)))


def _mat(t: pa.Table, column: str = "vec") -> np.ndarray:
    flat = t[column].combine_chunks().flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(t.num_rows, -1).copy()


def _draw(kind: int, ids: np.ndarray, seed: int, dim: int) -> np.ndarray:
    """Standard normals that depend on the row's kind and id only."""
    return np.stack([np.random.Generator(np.random.Philox(key=[seed * 1009 + kind, int(i) & (1 << 63) - 1])).standard_normal(dim) for i in ids]) if len(ids) else np.zeros((0, dim))


def _mixed(x: np.ndarray) -> np.ndarray:
    """Well-spread 64-bit numbers for any given ones."""
    x = x + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ x >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ x >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
    return x ^ x >> np.uint64(31)


def _normals(kind: int, ids: np.ndarray, seed: int, dim: int) -> np.ndarray:
    """As :func:`_draw`, other numbers, for all rows at once."""
    key = _mixed(np.array([(seed * 1009 + kind) & (1 << 64) - 1], np.uint64))
    row = _mixed(np.ascontiguousarray(ids, np.int64).view(np.uint64) ^ key)
    unit = lambda j: ((_mixed(row + np.uint64(j) * np.uint64(0xD1342543DE82EF95)) >> np.uint64(11)).astype(float) + 0.5) * 2.0**-53
    out = np.empty((len(row), dim + dim % 2))
    with np.errstate(over="ignore"):
        for j in range(0, dim, 2):
            far, turn = np.sqrt(-2 * np.log(unit(j))), 2 * np.pi * unit(j + 1)
            out[:, j], out[:, j + 1] = far * np.cos(turn), far * np.sin(turn)
    return out[:, :dim]


@dataclass
class Factors:
    """users (id, vec) and items (id, vec); score = user . item (the user's last entry is 1 where items carry a bias there)."""

    users: DataFrame
    items: DataFrame
    times: DataFrame | None = None


def _pair_steps(seed: int, rate: float, reg: float):
    """Stochastic steps over one task's pairs, on the vectors of its user block and its item block."""

    def run(cells: pa.Table, given: pa.Table) -> pa.Table:
        is_user = given["kind"].to_numpy() == 0
        ut, vt = given.filter(pa.array(is_user)).sort_by("id"), given.filter(pa.array(~is_user)).sort_by("id")
        if ut.num_rows and vt.num_rows and cells.num_rows:
            cells = cells.sort_by([("u", "ascending"), ("v", "ascending")])
            p, q = _mat(ut), _mat(vt)
            uid, vid = ut["id"].to_numpy(), vt["id"].to_numpy()
            ui, vi = np.searchsorted(uid, cells["u"].to_numpy()), np.searchsorted(vid, cells["v"].to_numpy())
            seen = np.sort(ui * len(vid) + vi)
            rng = np.random.default_rng([seed, int(cells["task"][0].as_py())])
            order = rng.permutation(len(ui))
            for s in range(0, len(order), 1024):
                i, j = ui[order[s : s + 1024]], vi[order[s : s + 1024]]
                other = rng.integers(0, len(vid), len(i))
                at = np.searchsorted(seen, i * len(vid) + other)
                free = seen[np.minimum(at, len(seen) - 1)] != i * len(vid) + other
                i, j, other = i[free], j[free], other[free]
                x = np.einsum("ij,ij->i", p[i], q[j] - q[other])
                g = (rate / (1 + np.exp(x)))[:, None]
                du, dj, do = g * (q[j] - q[other]) - rate * reg * p[i], g * p[i] - rate * reg * q[j], -g * p[i] - rate * reg * q[other]
                du[:, -1] = 0
                np.add.at(p, i, du)
                np.add.at(q, j, dj)
                np.add.at(q, other, do)
            ut, vt = ut.set_column(ut.schema.get_field_index("vec"), "vec", _vec(p)), vt.set_column(vt.schema.get_field_index("vec"), "vec", _vec(q))
        return pa.concat_tables([ut.select(["kind", "id", "b", "vec"]), vt.select(["kind", "id", "b", "vec"])])

    return run


#: Pairs that one round of a block of users goes through, all rounds of an epoch together.
PAIR_CELLS = 2_000_000


@dataclass
class PairMF:
    """Maximises how surely chosen items score above others, by stochastic steps; time plays no part.

    Users and items are dealt to ``blocks`` blocks each (by default as many as keep a round's tasks at ``PAIR_CELLS`` / blocks pairs). In a round, task w holds user block w and item
    block w + round, so no two tasks touch a vector; items not chosen are drawn from the task's own block.
    """

    dim: int = 32
    rate: float = 0.05
    reg: float = 0.01
    epochs: int = 20
    blocks: int | None = None
    seed: int = 7

    def fit(self, c: DataFrame) -> Factors:
        store = Stored(c.sparkSession, "pairmf")
        dim, rate, reg, seed = self.dim, self.rate, self.reg, self.seed
        pairs = store.put("all", c.select("u", "v").distinct())
        # a round's tasks each hold a block of pairs; blocks x blocks of them make all
        b = self.blocks or max(2, math.ceil(pairs.count() / PAIR_CELLS))
        of = lambda x: F.pmod(F.xxhash64(x), F.lit(b)).cast("int")
        pairs = store.put("pairs", pairs.select("u", "v", of("u").alias("ub"), of("v").alias("vb")))

        def begin(kind: int):
            def run(batches):
                for batch in batches:
                    ids = batch.column("id").to_numpy()
                    rows = 0.1 * _draw(kind, ids, seed, dim)
                    yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("b"), _vec(np.column_stack([rows, np.ones(len(ids)) if kind == 0 else np.zeros(len(ids))]))], names=["id", "b", "vec"])

            return run

        kind = "id long, b int, vec array<double>"
        users = store.put("users-0", pairs.select(F.col("u").alias("id"), F.col("ub").alias("b")).distinct().mapInArrow(begin(0), kind))
        items = store.put("items-0", pairs.select(F.col("v").alias("id"), F.col("vb").alias("b")).distinct().mapInArrow(begin(1), kind))
        k = 0
        for epoch in range(self.epochs):
            for shift in range(b):
                task = F.pmod(F.col("b") - shift, F.lit(b)).cast("int")
                side = users.select("id", "b", "vec", F.col("b").alias("task"), F.lit(0).alias("kind")).union(items.select("id", "b", "vec", task.alias("task"), F.lit(1).alias("kind")))
                mine = pairs.where(F.pmod(F.col("ub") + shift, F.lit(b)) == F.col("vb")).select("u", "v", F.col("ub").alias("task"))
                step_seed = seed + 7919 * (epoch * b + shift)

                both = store.put(f"both-{k + 1}", mine.groupBy("task").cogroup(side.groupBy("task")).applyInArrow(_pair_steps(step_seed, rate, reg), "kind int, id long, b int, vec array<double>"))
                users, items = both.where("kind = 0").drop("kind"), both.where("kind = 1").drop("kind")
                store.drop(f"both-{k}" if k else "users-0")
                k += 1
        return Factors(users.select("id", "vec"), items.select("id", "vec"))

    def fit_together(self, c: DataFrame, by: str, values: Sequence[int], store: Stored) -> tuple[DataFrame, DataFrame]:
        """Users and items (by, id, vec) of each of the cuboids that ``c`` holds by the integer column ``by`` (``values``), the same as fitted one by one.

        A task goes through all steps of one cuboid, so it is for cuboids that a task can hold and whose pairs need no more than the least number of blocks.
        """
        b, dim, rate, reg, seed, epochs = self.blocks or 2, self.dim, self.rate, self.reg, self.seed, self.epochs
        of = lambda x: F.pmod(F.xxhash64(x), F.lit(b)).cast("int")

        def fit(pairs: pa.Table) -> list[tuple[int, np.ndarray, np.ndarray]]:
            u, v, ub, vb = (pairs[x].to_numpy() for x in ("u", "v", "ub", "vb"))
            held: dict[tuple[int, int], pa.Table] = {}
            for kind, (own, at) in enumerate(((u, ub), (v, vb))):
                ids, first = np.unique(own, return_index=True)
                rows = np.column_stack([0.1 * _draw(kind, ids, seed, dim), np.ones(len(ids)) if kind == 0 else np.zeros(len(ids))])
                for block in range(b):
                    some = at[first] == block
                    held[kind, block] = pa.table({"kind": pa.array(np.full(some.sum(), kind, np.int32)), "id": ids[some], "b": pa.array(np.full(some.sum(), block, np.int32)), "vec": _vec(rows[some])})
            for k in range(epochs * b):
                for task in range(b):
                    block = (task + k) % b
                    some = (ub == task) & (vb == block)
                    both = pa.concat_tables([held[0, task], held[1, block]])
                    if both.num_rows:
                        both = _pair_steps(seed + 7919 * k, rate, reg)(pa.table({"u": u[some], "v": v[some], "task": np.full(some.sum(), task)}), both)
                    is_user = both["kind"].to_numpy() == 0
                    held[0, task], held[1, block] = both.filter(pa.array(is_user)), both.filter(pa.array(~is_user))
            return [(kind, t["id"].to_numpy(), _mat(t)) for (kind, _), t in held.items() if t.num_rows]

        pairs = c.select(by, F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v")).distinct().select("*", of("u").alias("ub"), of("v").alias("vb"))
        return _fitted_together(pairs, by, values, fit, store)


def _fitted_together(cells: DataFrame, by: str, values: Sequence[int], fit: Callable[[pa.Table], list[tuple[int, np.ndarray, np.ndarray]]], store: Stored) -> tuple[DataFrame, ...]:
    """(by, id, vec) of users, of items and of intervals, by a task for each value of ``by``."""
    keys = even_keys(len(values))
    value = dict(zip(keys, values))

    def run(rows: pa.Table) -> pa.Table:
        out = []
        for kind, ids, vec in fit(rows):
            out.append(pa.table({by: pa.array(np.full(len(ids), value[rows["key"][0].as_py()], np.int32)), "kind": pa.array(np.full(len(ids), kind, np.int32)), "id": pa.array(ids.astype(np.int64)), "vec": _vec(vec)}))
        return pa.concat_tables(out)

    key = F.element_at(F.create_map(*(F.lit(x) for p in zip(values, keys) for x in p)), F.col(by))
    dealt = cells.select(key.alias("key"), *(x for x in cells.columns if x != by)).repartition(len(keys), "key")
    table = store.put("factors", dealt.groupBy("key").applyInArrow(run, f"{by} int, kind int, id long, vec array<double>"))
    return tuple(table.where(F.col("kind") == kind).drop("kind") for kind in range(3))


def normal_wishart(n: int, total: np.ndarray, outer: np.ndarray, strength: float, rng: np.random.Generator, more: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """A mean and a precision given ``n`` vectors by their sum and the sum of their outer products.

    The prior has mean 0 with weight 1 and, with as many degrees of freedom as entries, an expected precision of ``strength``.
    ``more`` differences of mean 0 may be in ``outer`` too; they tell of the precision only.
    """
    d = len(total)
    scatter = d / strength * np.eye(d) + outer - np.outer(total, total) / (n + 1)
    low = np.tril(rng.standard_normal((d, d)), -1)
    low[np.diag_indices(d)] = np.sqrt(rng.chisquare(d + n + more - np.arange(d)))
    half = np.linalg.cholesky(np.linalg.inv((scatter + scatter.T) / 2)) @ low
    precision = half @ half.T
    return total / (n + 1) + np.linalg.solve(half.T, rng.standard_normal(d)) / np.sqrt(n + 1), precision


#: Cells of a block of the tensor, roughly, and how many more a block may have before its cells are joined instead.
TENSOR_CELLS, UNEVEN = 1_000_000, 4
#: Cells whose products a task holds at a time.
TENSOR_SLICE = 65_536
#: Bytes of a row of a block, and how many of them (or of messages, which are about as long) a reader holds.
PIECE, PIECES = 1 << 20, 8
_BLOCK = "key int, piece int, payload binary"
_SENT = "key int, sender int, vec binary, ids binary, own binary, note binary"


def _pairs(d: int) -> tuple[np.ndarray, np.ndarray]:
    return np.triu_indices(d)


def _square(m: np.ndarray, d: int) -> np.ndarray:
    """Symmetric matrices from the entries on and above the diagonal, in the last axis of ``m``."""
    i, j = _pairs(d)
    out = np.zeros((*m.shape[:-1], d, d))
    out[..., i, j] = out[..., j, i] = m[..., : len(i)]
    return out


def _posterior(m: np.ndarray, mu: np.ndarray, lam: np.ndarray, alpha: float, noise: np.ndarray) -> np.ndarray:
    """A draw for each row of moments ``m`` (sums of q q' and of c q)."""
    d = len(mu)
    prec = lam + alpha * _square(m, d)
    mean = np.linalg.solve(prec, (lam @ mu + alpha * m[:, -d:])[..., None])
    return (mean + np.linalg.solve(np.linalg.cholesky(prec).transpose(0, 2, 1), noise[..., None]))[..., 0]


def _bytes(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x).tobytes()


def _block_kernel(blocks: int):
    """One block's cells (key, own, t, other, its block, c) as bytes in pieces: sorted by own id, with places in what the other side's blocks will send, and what to send them."""

    def run(rows: pa.Table) -> pa.Table:
        own, other, at = (rows[x].to_numpy() for x in ("own", "other", "at"))
        ids, mine = np.unique(own, return_inverse=True)
        order = np.argsort(mine, kind="stable")
        mine, other, at = mine[order], other[order], at[order]
        starts = np.flatnonzero(np.append(True, mine[1:] != mine[:-1]))
        # a block sends the vectors of its ids that share a cell with the receiver, ascending; both sides see the same cells
        named, place = np.unique(other, return_inverse=True)
        by = np.zeros(len(named), np.int64)
        by[place] = at
        rank = np.empty(len(named), np.int32)
        rank[np.argsort(by, kind="stable")] = np.arange(len(named))
        send = np.unique(at.astype(np.int64) * len(ids) + mine)
        counts = np.bincount(send // len(ids), minlength=blocks)
        head = np.array([len(ids), len(own), len(send), blocks], np.int64)
        c, t = rows["c"].to_numpy()[order], rows["t"].to_numpy()[order]
        parts = (head, ids, starts, counts, c, t.astype(np.int32), rank[place], (send % len(ids)).astype(np.int32))
        data = b"".join(_bytes(x) for x in parts)
        pieces = [data[a : a + PIECE] for a in range(0, len(data), PIECE)]
        return pa.table({"key": pa.array([rows["key"][0].as_py()] * len(pieces), pa.int32()), "piece": pa.array(range(len(pieces)), pa.int32()), "payload": pa.array(pieces, pa.binary())})

    return run


def _opened(pieces: pa.Table) -> tuple[np.ndarray, ...]:
    """ids, where each one's cells start, how many vectors go to each block, c, t, each cell's place in what is received, places of what is sent."""
    data = b"".join(x.as_buffer() for x in pieces.sort_by("piece")["payload"])
    n, m, sent, blocks = np.frombuffer(data, np.int64, 4).tolist()
    out, at = [], 32
    for size, kind in ((n, np.int64), (n, np.int64), (blocks, np.int64), (m, np.float64), (m, np.int32), (m, np.int32), (sent, np.int32)):
        out.append(np.frombuffer(data, kind, size, at))
        at += out[-1].nbytes
    return tuple(out)


class _Blocks:
    """The tensor's cells in blocks of users and, once more, in blocks of items, which never move.

    A user's block gets the vectors of the items that its cells name, once each, draws its users, and sends each block of items the vectors that it names, and so back.
    """

    def __init__(self, store: Stored, cells: DataFrame, blocks: int, d: int, seed: int):
        self.store, self.d, self.seed, self.blocks = store, d, seed, blocks
        self.keys = even_keys(blocks)
        keys = F.array(*(F.lit(x) for x in self.keys))
        of = (F.pmod(F.xxhash64("u"), F.lit(blocks)).cast("int"), F.pmod(F.xxhash64("v", F.lit(1)), F.lit(blocks)).cast("int"))
        self.cells, self.state = [], [None, None]
        for kind, (own, other) in enumerate((("u", "v"), ("v", "u"))):
            dealt = cells.select(F.get(keys, of[kind]).alias("key"), F.col(own).cast("long").alias("own"), F.col("t").cast("int").alias("t"), F.col(other).cast("long").alias("other"), of[1 - kind].alias("at"), "c")
            rows = store.put(f"block-{own}", dealt.groupBy("key").applyInArrow(_block_kernel(blocks), _BLOCK), PIECES)
            self.cells.append(rows.repartition(blocks, "key").persist())
        for kind in (0, 1):
            self._put(kind, "0", self.cells[kind].groupBy("key").applyInArrow(self._kernel(kind, None), _SENT))

    @staticmethod
    def number(cells: DataFrame) -> int:
        """How many blocks, or 0 where some users or items have so many cells that blocks would be too uneven."""
        total, cores = cells.count(), int(cells.sparkSession.sparkContext.defaultParallelism)
        blocks = max(1, min(cores, total // 50_000), math.ceil(total / TENSOR_CELLS))
        sizes = [cells.groupBy(F.pmod(F.xxhash64(*x), F.lit(blocks))).count().agg(F.max("count")).first()[0] or 0 for x in (("u",), ("v", F.lit(1)))]
        return blocks if max(sizes) <= UNEVEN * TENSOR_CELLS else 0

    def _kernel(self, kind: int, given: tuple | None):
        d, seed, keys = self.d, self.seed, self.keys
        number = {key: i for i, key in enumerate(keys)}
        first, second = _pairs(d)
        width = len(first) + d

        def moments(x: np.ndarray, c: np.ndarray) -> np.ndarray:
            out = np.empty((width, len(x)))
            y = np.ascontiguousarray(x.T)
            for a, (i, j) in enumerate(zip(first, second)):
                np.multiply(y[i], y[j], out=out[a])
            np.multiply(y, c, out=out[len(first) :])
            return out

        def run(cells: pa.Table, sent: pa.Table | None = None) -> pa.Table:
            ids, starts, counts, c, t, place, send = _opened(cells)
            out = {f.split()[0]: [] for f in _SENT.split(", ")}
            me = number[cells["key"][0].as_py()]

            def row(**values: object) -> None:
                for name in out:
                    out[name].append(values.get(name))

            if given is None:
                x = 0.3 * _normals(kind, ids, seed, d) + 0.7
            else:
                k, alpha, mu, lam, times = given
                sent = sent.sort_by("sender")
                inbox = np.concatenate([np.frombuffer(v.as_buffer(), np.float64) for v in sent["vec"]]).reshape(-1, d)
                ts = np.array(sorted(times), np.int64)
                tv, when = np.array([times[i] for i in ts.tolist()]), np.searchsorted(ts, t)
                ends = np.append(starts[1:], len(c))
                m, a = np.empty((len(ids), width)), 0
                while a < len(ids):  # a slice of cells at a time, whole ids
                    b = max(a + 1, int(np.searchsorted(ends, starts[a] + TENSOR_SLICE, "right")))
                    some = slice(int(starts[a]), int(ends[b - 1]))
                    m[a:b] = np.add.reduceat(moments(inbox[place[some]] * tv[when[some]], c[some]), starts[a:b] - starts[a], axis=1).T
                    a = b
                x = _posterior(m, mu, lam, alpha, _normals(kind, ids, seed + 31 * (k + 1), d))
                if kind == 1:  # both sides are new: what the intervals are drawn from
                    by, mine = np.zeros((len(ts), width + 2)), np.repeat(np.arange(len(ids)), ends - starts)
                    for a in range(0, len(c), TENSOR_SLICE):
                        some = slice(a, a + TENSOR_SLICE)
                        w = c[some]
                        for z, y in enumerate((*moments(inbox[place[some]] * x[mine[some]], w), w * w, np.ones(len(w)))):
                            by[:, z] += np.bincount(when[some], y, minlength=len(ts))
                    row(note=_bytes(by), sender=-1)
            ends = np.cumsum(counts)
            if kind == 1 or given is not None:  # users begin with numbers that only their spread is taken from
                for to, (a, b) in enumerate(zip((ends - counts).tolist(), ends.tolist())):
                    if b > a:
                        row(key=keys[to], sender=me, vec=_bytes(x[send[a:b]]))
            row(ids=_bytes(ids), own=_bytes(x))
            row(note=_bytes(np.concatenate([[len(x)], x.sum(0), (x.T @ x).reshape(-1)])))
            kinds = {"key": pa.int32(), "sender": pa.int32()}
            return pa.table({name: pa.array(values, kinds.get(name, pa.binary())) for name, values in out.items()})

        return run if given is not None else lambda cells: run(cells)  # grouped, not cogrouped

    def _put(self, kind: int, name: str, rows: DataFrame) -> None:
        self.state[kind] = self.store.put(f"{'uv'[kind]}-{name}", rows, PIECES)
        self.store.settle()

    def _notes(self, kind: int, sender: bool) -> list[np.ndarray]:
        """A few numbers of each block."""
        rows = self.state[kind].where(F.col("note").isNotNull()).where(F.col("sender").isNotNull() if sender else F.col("sender").isNull()).select("note").collect()
        return [np.frombuffer(r.note) for r in rows]

    def spread(self, kind: int) -> tuple[int, np.ndarray, np.ndarray]:
        """How many vectors, their sum, and the sum of their outer products."""
        got, d = np.sum(self._notes(kind, False), 0), self.d
        return int(got[0]), got[1 : d + 1], got[d + 1 :].reshape(d, d)

    def draw(self, kind: int, k: int, alpha: float, mu: np.ndarray, lam: np.ndarray, times: dict) -> None:
        sent = self.state[1 - kind].where(F.col("vec").isNotNull()).select("key", "sender", "vec")
        self._put(kind, str(k + 1), self.cells[kind].groupBy("key").cogroup(sent.groupBy("key")).applyInArrow(self._kernel(kind, (k, alpha, mu, lam, times)), _SENT))

    def intervals(self, ts: list[int]) -> dict[int, tuple[np.ndarray, float, int]]:
        got = np.sum(self._notes(1, True), 0).reshape(len(ts), -1)
        return {t: (row[:-2], float(row[-2]), int(row[-1])) for t, row in zip(ts, got)}

    def factors(self, kind: int) -> DataFrame:
        d = self.d

        def run(batches):
            for batch in batches:
                for ids, own in zip(batch.column("ids"), batch.column("own")):
                    x = np.frombuffer(own.as_buffer()).reshape(-1, d)
                    yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(ids.as_buffer(), np.int64)), _vec(x)], names=["id", "vec"])

        return self.state[kind].where(F.col("ids").isNotNull()).select("ids", "own").mapInArrow(run, "id long, vec array<double>")

    def close(self) -> None:
        for rows in self.cells:
            rows.unpersist()


class _Whole(_Blocks):
    """One block of each side, in one task's memory."""

    def __init__(self, cells: pa.Table, d: int, seed: int):
        self.d, self.seed, self.blocks, self.keys = d, seed, 1, even_keys(1)
        key, at = pa.array(np.full(cells.num_rows, self.keys[0], np.int32)), pa.array(np.zeros(cells.num_rows, np.int32))
        self.cells = [_block_kernel(1)(pa.table({"key": key, "own": cells[own], "t": cells["t"], "other": cells[other], "at": at, "c": cells["c"]})) for own, other in (("u", "v"), ("v", "u"))]
        self.state = [self._kernel(kind, None)(self.cells[kind]) for kind in (0, 1)]

    def _rows(self, kind: int, column: str) -> pa.Table:
        return self.state[kind].filter(pa.compute.is_valid(self.state[kind][column]))

    def _notes(self, kind: int, sender: bool) -> list[np.ndarray]:
        rows = self._rows(kind, "note")
        return [np.frombuffer(x.as_buffer()) for x, s in zip(rows["note"], rows["sender"].to_pylist()) if (s is not None) == sender]

    def draw(self, kind: int, k: int, alpha: float, mu: np.ndarray, lam: np.ndarray, times: dict) -> None:
        self.state[kind] = self._kernel(kind, (k, alpha, mu, lam, times))(self.cells[kind], self._rows(1 - kind, "vec").select(["key", "sender", "vec"]))

    def vectors(self, kind: int) -> tuple[np.ndarray, np.ndarray]:
        row = self._rows(kind, "ids")
        return np.frombuffer(row["ids"][0].as_buffer(), np.int64), np.frombuffer(row["own"][0].as_buffer()).reshape(-1, self.d)


class _Joins:
    """The same by joins and grouped sums, for cells of users or items that would fill more than a block."""

    def __init__(self, store: Stored, cells: DataFrame, d: int, seed: int):
        self.store, self.cells, self.d, self.seed = store, cells, d, seed
        self.upper = list(zip(*(x.tolist() for x in _pairs(d))))

        def begin(kind: int):
            def run(batches):
                for batch in batches:
                    yield pa.RecordBatch.from_arrays([batch.column("id"), _vec(0.3 * _normals(kind, batch.column("id").to_numpy(), seed, d) + 0.7)], names=["id", "vec"])

            return run

        self.state = [store.put(f"{x}-0", cells.select(F.col(x).cast("long").alias("id")).distinct().mapInArrow(begin(kind), "id long, vec array<double>")) for kind, x in enumerate("uv")]

    def _sums(self, key: list[str], q: DataFrame, *more: Column) -> DataFrame:
        x, upper = F.col("q"), self.upper
        moments = F.concat(F.array(*(F.get(x, F.lit(i)) * F.get(x, F.lit(j)) for i, j in upper)), F.transform(x, lambda e: e * F.col("c")))
        return vector_sum(q.withColumn("m", moments), key, "m", len(upper) + self.d, *more)

    def spread(self, kind: int) -> tuple[int, np.ndarray, np.ndarray]:
        r = self._sums([], self.state[kind].select(F.col("vec").alias("q"), F.lit(1.0).alias("c")), F.count(F.lit(1)).alias("n")).first()
        return r.n, np.array(r.m[-self.d :]), _square(np.array(r.m), self.d)

    def draw(self, kind: int, k: int, alpha: float, mu: np.ndarray, lam: np.ndarray, times: dict) -> None:
        d, seed = self.d, self.seed

        def run(batches):
            for batch in batches:
                ids = batch.column("id").to_numpy()
                x = _posterior(_mat(pa.Table.from_batches([batch]), "m"), mu, lam, alpha, _normals(kind, ids, seed + 31 * (k + 1), d)) if len(ids) else np.zeros((0, d))
                yield pa.RecordBatch.from_arrays([batch.column("id"), _vec(x)], names=["id", "vec"])

        own, other = ("u", "v") if kind == 0 else ("v", "u")
        table = self.cells.sparkSession.createDataFrame([(int(t), [float(x) for x in v]) for t, v in times.items()], "t int, tv array<double>")
        base = self.cells.join(F.broadcast(table), "t")  # a row an interval
        q = base.join(self.state[1 - kind].select(F.col("id").alias(other), "vec"), other).select(own, "c", F.zip_with("tv", "vec", lambda x, y: x * y).alias("q"))
        sums = self._sums([own], q).select(F.col(own).cast("long").alias("id"), "m")
        self.state[kind] = self.store.put(f"{own}-{k + 1}", sums.mapInArrow(run, "id long, vec array<double>"))

    def intervals(self, ts: list[int]) -> dict[int, tuple[np.ndarray, float, int]]:
        users, items = (self.state[kind].select(F.col("id").alias(x), F.col("vec").alias(f"{x}vec")) for kind, x in enumerate("uv"))
        q = self.cells.join(users, "u").join(items, "v").select("t", "c", F.zip_with("uvec", "vvec", lambda x, y: x * y).alias("q"))
        got = self._sums(["t"], q, F.sum(F.col("c") * F.col("c")).alias("cc"), F.count(F.lit(1)).alias("n")).collect()  # a row an interval
        return {r.t: (np.array(r.m), r.cc, r.n) for r in got}

    def factors(self, kind: int) -> DataFrame:
        return self.state[kind]

    def close(self) -> None:
        pass


@dataclass
class TensorMC:
    """c ~ Normal(sum of user x item x interval factors, 1 / alpha), drawn by Gibbs steps; intervals are chained to their neighbours.

    Each sweep draws mean and precision of users, items and intervals from their Normal-Wishart conditionals
    (``prior`` is the precision expected before) and alpha from its Gamma conditional (it starts at ``alpha``).
    A user's (or item's) conditional needs its cells' sums of q q' and c q only, dim^2 + dim entries, which are taken block by block.
    The few intervals are drawn in order on the driver. Trained on observed cells and, where ``neg_ratio`` asks for
    them, as many drawn cells of count 0 for each.
    """

    dim: int = 8
    burn_in: int = 5
    samples: int = 10
    alpha: float = 2.0
    prior: float = 2.0
    seed: int = 7
    neg_ratio: int = 0

    def _empty_cells(self, store: Stored, cells: DataFrame) -> DataFrame:
        """Cells of count 0: items drawn for the (u, t) of each cell, without those observed."""
        spark, ids = cells.sparkSession, cells.select("v").distinct()
        numbered = store.put("numbers", spark.createDataFrame(ids.rdd.map(lambda r: r.v).zipWithIndex(), "v long, at long"))
        n = numbered.count()
        drawn = cells.select("u", "t", F.col("v").alias("own"), F.explode(F.sequence(F.lit(1), F.lit(self.neg_ratio))).alias("j"))
        drawn = drawn.select("u", "t", F.pmod(F.xxhash64("u", "t", "own", "j", F.lit(self.seed)), F.lit(n)).alias("at"))
        return drawn.join(numbered, "at").select("u", "t", "v").distinct().join(cells, ["u", "t", "v"], "left_anti").withColumn("c", F.lit(0.0))

    def fit(self, c: DataFrame) -> list[Factors]:
        """Kept samples; a score is the mean over them."""
        store, d, seed = Stored(c.sparkSession, "tensor"), self.dim, self.seed
        cells = store.put("cells", c.select("u", "t", "v", F.col("c").cast("double").alias("c")))
        if self.neg_ratio:
            cells = store.put("all-cells", cells.unionByName(self._empty_cells(store, cells)))
        blocks = _Blocks.number(cells)
        sides = _Blocks(store, cells, blocks, d, seed) if blocks else _Joins(store, cells, d, seed)
        kept: list[Factors] = []
        for k, times in self._sweeps(sides, sorted(r.t for r in cells.select("t").distinct().collect())):
            if k >= self.burn_in:
                frozen = c.sparkSession.createDataFrame([(int(t), [float(x) for x in v]) for t, v in times.items()], "id int, vec array<double>")
                kept.append(Factors(store.put(f"users-{k}", sides.factors(0)), store.put(f"items-{k}", sides.factors(1)), frozen))
            store.drop(f"u-{k}")
            store.drop(f"v-{k}")
        sides.close()
        return kept

    def fit_together(self, c: DataFrame, by: str, values: Sequence[int], store: Stored) -> tuple[DataFrame, DataFrame, DataFrame]:
        """Users, items and intervals (by, id, vec) of each of the cuboids that ``c`` holds by the integer column ``by`` (``values``), an id's vectors in all kept samples end to end.

        A task makes all sweeps of one cuboid, so it is for cuboids that a task can hold.
        """
        if self.neg_ratio:
            raise ValueError("cells of count 0 are drawn for one cuboid at a time")

        def fit(cells: pa.Table) -> list[tuple[int, np.ndarray, np.ndarray]]:
            sides, kept = _Whole(cells, self.dim, self.seed), []
            ts = np.unique(cells["t"].to_numpy()).tolist()
            for k, times in self._sweeps(sides, ts):
                if k >= self.burn_in:
                    kept.append((sides.vectors(0), sides.vectors(1), (np.array(ts), np.array([times[t] for t in ts]))))
            return [(kind, kept[0][kind][0], np.column_stack([x[kind][1] for x in kept])) for kind in range(3)]

        cells = c.select(by, *(F.col(x).cast(y).alias(x) for x, y in (("u", "long"), ("t", "int"), ("v", "long"), ("c", "double"))))
        return _fitted_together(cells, by, values, fit, store)

    def _sweeps(self, sides: _Blocks | _Joins, ts: list[int]):
        """(number, factors of intervals) after each sweep over ``sides``."""
        d, seed, alpha, prior = self.dim, self.seed, self.alpha, self.prior
        times = dict(zip(ts, 0.3 * _normals(2, np.array(ts), seed, d) + 0.7))

        def spread(kind: int, k: int) -> tuple[np.ndarray, np.ndarray]:
            """Mean and precision of a mode."""
            return normal_wishart(*sides.spread(kind), prior, np.random.default_rng([seed, k, kind]))

        for k in range(self.burn_in + self.samples):
            for kind in (0, 1):
                sides.draw(kind, k, alpha, *spread(kind, k), times)
            got = sides.intervals(ts)
            # the first interval and the steps from each to the next share one precision; the prior mean is the first one's
            chain = np.array([times[t] for t in ts])
            jumps, rng = np.diff(chain, axis=0), np.random.default_rng([seed, k, 2])
            mu, lam = normal_wishart(1, chain[0], np.outer(chain[0], chain[0]) + jumps.T @ jumps, prior, rng, len(jumps))
            noise = dict(zip(ts, _normals(2, np.array(ts), seed + 31 * (k + 1), d)))
            for n, t in enumerate(ts):
                near = [times[ts[n + s]] for s in (-1, 1) if 0 <= n + s < len(ts)]
                if n == 0:
                    near.append(mu)
                times[t] = _posterior(got[t][0][None], np.mean(near, 0), len(near) * lam, alpha, noise[t][None])[0]
            residual = sum(cc - 2 * times[t] @ m[-d:] + times[t] @ _square(m, d) @ times[t] for t, (m, cc, _) in got.items())
            alpha = float(rng.gamma((1 + sum(n for _, _, n in got.values())) / 2, 2 / (1 + max(residual, 0.0))))
            yield k, times


def factor_queries(f: Factors, queries: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """Query vectors of a factor model: the user's, times the interval's where it has one."""
    out = queries.join(f.users.select(*by, F.col("id").alias("u"), F.col("vec").alias("qvec")), [*by, "u"])
    if f.times is None:
        return out.select(*by, "qid", "u", "t", "qvec")
    return out.join(f.times.select(*by, F.col("id").cast("int").alias("t"), F.col("vec").alias("tv")), [*by, "t"]).select(*by, "qid", "u", "t", F.zip_with("qvec", "tv", lambda x, y: x * y).alias("qvec"))


def ensemble(samples: list[Factors], queries: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Query and item vectors whose product is the mean score over samples: the samples' vectors end to end."""
    q, items = None, None
    for n, f in enumerate(samples):
        one = factor_queries(f, queries).withColumnRenamed("qvec", f"q{n}")
        own = f.items.select(F.col("id").alias("v"), F.col("vec").alias(f"i{n}"))
        q = one if q is None else q.join(one.select("qid", f"q{n}"), "qid")
        items = own if items is None else items.join(own, "v")
    scale = 1.0 / len(samples)
    return q.select("qid", "u", "t", F.transform(F.concat(*(f"q{n}" for n in range(len(samples)))), lambda x: x * scale).alias("qvec")), items.select("v", F.concat(*(f"i{n}" for n in range(len(samples)))).alias("ivec"))
