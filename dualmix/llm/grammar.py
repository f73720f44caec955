"""Token ids in a grammar-compressed file format with random access.

Documents are written in ascending order of doc_id. A block holds the ids of some
consecutive documents as a straight-line grammar by Re-Pair: the most frequent pair of neighbouring symbols is
replaced by a new symbol, until no pair occurs twice, never across the end of a document. A block
stores the pairs, the length each expands to, and the shortened sequence. The files
are Parquet with one binary payload a block, so any store that Spark reaches will do.

Null and empty texts are one end id. Rows with equal doc_id come in the order of their
texts' hashes; null ids come first. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dualmix.llm.common import BATCH_BYTES, Stored, parts, text_slices
from dualmix.llm.tokens import END_ID, encoder

MAGIC = b"GRB2"
BLOCK = "shard int, block int, first_doc long, n_docs long, before long, n_ids long, payload binary"
#: A round replaces all pairs whose count is within this share of the highest, the most frequent first.
TIER = 0.5
_HEAD = "<4sIIIIIIB"


def _gather(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    out = np.repeat(begin - (np.cumsum(size) - size), size)
    out += np.arange(len(out))
    return out


class Grown:
    """Numbers in an array that grows at its end."""

    def __init__(self, room: int = 1 << 16):
        self.held, self.n = np.empty(room, np.int32), 0

    def add(self, values: np.ndarray) -> None:
        end = self.n + len(values)
        if end > len(self.held):
            self.held = np.append(self.held[: self.n], np.empty(max(end, 2 * self.n) - self.n, np.int32))
        self.held[self.n : end] = values
        self.n = end

    @property
    def all(self) -> np.ndarray:
        return self.held[: self.n]


def _grouped(key: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys and their places, in the order of the keys and then of the places."""
    shift = int(at.max()).bit_length()
    if int(key.max()).bit_length() + shift > 63:
        order = np.lexsort((at, key))
        return key[order], at[order]
    both = key << shift | at
    both.sort()
    at = both & (1 << shift) - 1
    both >>= shift
    return both, at


class Pairs:
    """A sequence under replacement: symbols in a list linked both ways, and every pair's number and occurrences.

    Places are held in 32 bits and used in 64, which NumPy takes as they are.
    A pair's number is looked up by place. A round makes new symbols only, and leaves no occurrence
    of the pairs that it replaces, so pairs that it brings are none of the old ones and are numbered after them.
    """

    def __init__(self, ids: np.ndarray, bounds: np.ndarray, first: int):
        n = len(ids)
        self.sym = ids.astype(np.int32)
        self.next = np.arange(1, n + 1, dtype=np.int32)
        self.prev = np.arange(-1, n - 1, dtype=np.int32)
        ends = bounds[1:][bounds[1:] > bounds[:-1]] - 1
        self.next[ends] = -1
        self.prev[np.append(0, ends[:-1] + 1) if len(ends) else ends] = -1
        self.alive = np.ones(n, bool)
        self.code = np.full(n, -1, np.int32)
        self.counts, self.start, self.size, self.pool = Grown(), Grown(), Grown(), Grown(n + 1)
        self.known = first
        self._number(np.flatnonzero(self.next >= 0))

    def _number(self, at: np.ndarray) -> None:
        """Give the pairs at these places numbers of their own; one that occurs once gets none."""
        if not len(at):
            return
        key = self.sym.take(at).astype(np.int64)
        key *= self.known
        key += self.sym.take(self.next.take(at))
        key, at = _grouped(key, at)
        lead = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        count = np.diff(np.append(lead, len(key)))
        often = count > 1
        if not often.any():
            return
        at, count = at.compress(np.repeat(often, count)), count.compress(often)
        self.code[at] = np.repeat(np.arange(self.counts.n, self.counts.n + len(count), dtype=np.int32), count)
        self.start.add(self.pool.n + np.cumsum(count) - count)
        self.counts.add(count)
        self.size.add(count)
        self.pool.add(at)

    def _places(self, codes: np.ndarray) -> np.ndarray:
        """Where these pairs stand now, ascending."""
        size = self.size.all[codes]
        at = self.pool.all.take(_gather(self.start.all[codes], size))
        at = at.compress(self.code.take(at) == np.repeat(codes.astype(np.int32), size))
        at.sort()
        return at.astype(np.intp)

    def _apart(self, at: np.ndarray, rank: np.ndarray) -> np.ndarray:
        """Which of the occurrences to replace: none overlaps another, the least rank has its way, and no more would fit."""
        chosen = np.ones(len(at), bool)
        left = np.arange(len(at))
        tied = self.next.take(at[:-1]) == at[1:]  # an occurrence and the next overlap
        alone = np.ones(len(at), bool)
        alone[1:] &= ~tied
        alone[:-1] &= ~tied
        left = left.compress(~alone)
        chosen[left] = False
        while len(left):
            a, r = at[left], rank[left]
            tied = self.next.take(a[:-1]) == a[1:]
            before, after = np.append(False, tied), np.append(tied, False)
            same = np.append(False, tied & (r[1:] == r[:-1]))
            lead = np.flatnonzero(~same)  # runs of one pair that overlaps itself, such as aaaa
            run = np.cumsum(~same) - 1
            late = before[lead] & (r[np.maximum(lead - 1, 0)] < r[lead])
            step = np.arange(len(left)) - lead[run] - late[run]
            take = (step & 1 == 0) & (step >= 0)
            take &= ~(after & ~np.append(same[1:], False) & (np.append(r[1:], 0) < r))
            gone = take.copy()
            gone[1:] |= take[:-1] & tied
            gone[:-1] |= take[1:] & tied
            chosen[left.compress(take)] = True
            left = left.compress(~gone)
        return chosen

    def round(self) -> np.ndarray | None:
        """Replace the pairs that are most frequent now; their symbols (n, 2), or None if no pair repeats."""
        while True:
            counts = self.counts.all
            top = int(counts.max(initial=0))
            if top < 2:
                return None
            codes = np.flatnonzero(counts >= max(2, int(top * TIER)))
            at = self._places(codes)
            codes = codes[np.argsort(-counts[codes], kind="stable")]
            rank = np.full(len(counts), -1, np.int32)
            rank[codes] = np.arange(len(codes))
            mine, used = rank.take(self.code.take(at)), np.ones(len(codes), bool)
            chosen = self._apart(at, mine)
            run = np.cumsum(np.append(True, self.next.take(at[:-1]) != at[1:])) - 1  # occurrences that overlap one another
            while True:  # a pair that gets one place only waits for a later round
                few = used & (np.bincount(mine.compress(chosen), minlength=len(codes)) < 2)
                if not few.any():
                    break
                used &= ~few
                out = few[mine]
                again = np.zeros(len(at), bool)
                again[run[out]] = True
                again = np.flatnonzero(again[run] & used[mine])  # the other runs stay as they are
                chosen[out] = False
                chosen[again] = self._apart(at[again], mine[again])
            if chosen.any():
                return self._replace(at.compress(chosen), mine.compress(chosen), codes)
            counts[codes[0]] = 0
            self._forget(codes)

    def _forget(self, codes: np.ndarray) -> None:
        """Leave out the pairs that occur twice only where they overlap themselves: two equal symbols, whose places meet no other such pair's."""
        at = self._places(codes)
        at = at[self.sym[at] == self.sym[self.next[at]]]
        code, counts = self.code[at], self.counts.all
        got = np.bincount(code[self._apart(at, code)], minlength=len(counts))
        code = np.unique(code)
        counts[code[got[code] < 2]] = 0

    def _replace(self, i: np.ndarray, rank: np.ndarray, codes: np.ndarray) -> np.ndarray:
        where = np.full(len(codes), -1, np.int64)
        where[rank] = i  # any place of each
        some = where >= 0
        new = (np.cumsum(some, dtype=np.int32) - 1).take(rank)
        j, where = self.next.take(i).astype(np.intp), where[some]
        pairs = np.stack([self.sym[where], self.sym[self.next[where]]], 1)
        h, k = self.prev.take(i), self.next.take(j)
        self.code[i] = -1
        lost = [self.code.take(j)]
        self.code[j] = -1
        h = h.compress(h >= 0).astype(np.intp)
        lost.append(self.code.take(h))
        self.code[h] = -1
        code, counts = np.concatenate(lost), self.counts.all
        code = code.compress(code >= 0)
        if 8 * len(code) < len(counts):
            np.subtract.at(counts, code, np.int32(1))
        else:
            counts -= np.bincount(code, minlength=len(counts)).astype(np.int32)
        counts[codes[some]] = 0  # an occurrence that isn't replaced overlapped one that is
        self.alive[j] = False
        new += np.int32(self.known)
        self.sym[i] = new
        self.next[i] = k
        inner = k >= 0
        led = i.compress(inner)
        self.prev[k.compress(inner).astype(np.intp)] = led
        h = self.prev.take(i)
        apart = h >= 0
        apart[1:] &= h[1:] != i[:-1]
        self.known += len(where)
        self._number(np.concatenate([led, h.compress(apart)]))
        return pairs


def compress(ids: np.ndarray, bounds: np.ndarray, first: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Shortened sequence, its bounds by document, the pairs (n, 2) by symbol (from ``first`` on), and the rounds' first pairs.

    Rounds go on until no pair occurs twice in the sequence, other than across documents or over itself.
    """
    state, rules = Pairs(ids, bounds, first), []
    while (made := state.round()) is not None:
        rules.append(made)
    before = np.append(0, np.cumsum(state.alive))
    pairs = np.concatenate(rules) if rules else np.zeros((0, 2), np.int64)
    return state.sym[state.alive], before[bounds], pairs, np.append(0, np.cumsum([len(r) for r in rules])).astype(np.int64)


def sizes(pairs: np.ndarray, rounds: np.ndarray, first: int) -> np.ndarray:
    """How many ids each pair stands for; the pairs of a round are made of earlier ones' symbols."""
    out = np.ones(first + len(pairs), np.int64)
    for a, b in zip(rounds[:-1].tolist(), rounds[1:].tolist()):
        out[first + a : first + b] = out[pairs[a:b]].sum(1)
    return out[first:]


def expansions(pairs: np.ndarray, rounds: np.ndarray, size: np.ndarray, first: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids 0 to ``first`` and then those that each pair stands for, one after another; where each symbol's begin."""
    at = np.append(np.arange(first), first + np.cumsum(size) - size)
    each = np.append(np.ones(first, np.int64), size)
    flat = np.empty(first + int(size.sum()), np.uint32)
    flat[:first] = np.arange(first)
    for a, b in zip(rounds[:-1].tolist(), rounds[1:].tolist()):
        parts_ = pairs[a:b].reshape(-1)
        flat[at[first + a] : at[first + a] + int(size[a:b].sum())] = flat[_gather(at[parts_], each[parts_])]
    return flat, at


def dump(docs: list[int | None], ids: np.ndarray, bounds: np.ndarray, first: int) -> bytes:
    """A block's payload. ``first`` is the first number that is no id of the tokenizer; documents without an id lead."""
    seq, seq_bounds, pairs, rounds = compress(ids, bounds, first)
    known = first + len(pairs)
    wide = "<u4" if known > 1 << 16 else "<u2"
    nulls = sum(d is None for d in docs)
    head = struct.pack(_HEAD, MAGIC, len(docs), nulls, first, len(seq), len(pairs), len(rounds), 4 if wide == "<u4" else 2)
    number = np.array([d or 0 for d in docs], "<i8")
    return b"".join([head, number.tobytes(), bounds.astype("<i8").tobytes(), seq_bounds.astype("<u4").tobytes(), rounds.astype("<u4").tobytes(), pairs.astype("<u4").tobytes(), sizes(pairs, rounds, first).astype("<u4").tobytes(), seq.astype(wide).tobytes()])


class Block:
    """Reads one payload; ``ids(start, stop)`` expands no more of the sequence than it must."""

    def __init__(self, payload: bytes):
        magic, n, self.nulls, self.first, m, k, r, wide = struct.unpack_from(_HEAD, payload)
        if magic != MAGIC:
            raise ValueError("not a grammar block")
        at = struct.calcsize(_HEAD)

        def take(kind: str, count: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(payload, kind, count, at)
            at += out.nbytes
            return out

        self.docs, self.bounds, self.seq_bounds, rounds = take("<i8", n), take("<i8", n + 1), take("<u4", n + 1), take("<u4", r)
        self.pairs, self.size = take("<u4", 2 * k).reshape(k, 2).astype(np.int64), take("<u4", k).astype(np.int64)
        self.seq = take("<u2" if wide == 2 else "<u4", m)
        self.flat, self.at = expansions(self.pairs, rounds, self.size, self.first)
        self.each = np.append(np.ones(self.first, np.int64), self.size)
        self.before = np.append(0, np.cumsum(self.each[self.seq]))

    def ids(self, start: int = 0, stop: int | None = None) -> np.ndarray:
        stop = int(self.before[-1]) if stop is None else stop
        if stop <= start:
            return np.zeros(0, np.uint32)
        a, b = int(np.searchsorted(self.before, start, "right")) - 1, int(np.searchsorted(self.before, stop, "left"))
        seq = self.seq[a:b]
        return self.flat[_gather(self.at[seq], self.each[seq])][start - self.before[a] : stop - self.before[a]]


def write(docs: DataFrame, path: str, tokenizer: str, end: int = END_ID) -> None:
    """Encode ``docs`` (doc_id, text) in ascending order and write its blocks to ``path``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, shard, k, before = encoder(tokenizer), TaskContext.get().partitionId(), 0, 0
        for batch in batches:
            for part in text_slices(batch, limit=BATCH_BYTES):
                ids, bounds = enc.encode(part.column("text"), end)
                doc = part.column("doc_id").to_pylist()
                row = {"shard": shard, "block": k, "first_doc": doc[0], "n_docs": len(doc), "before": before, "n_ids": len(ids), "payload": dump(doc, ids, bounds, max(enc.vocabulary, end + 1))}
                kinds = {"shard": pa.int32(), "block": pa.int32(), "payload": pa.binary()}
                yield pa.RecordBatch.from_arrays([pa.array([v], kinds.get(c, pa.int64())) for c, v in row.items()], names=list(row))
                k, before = k + 1, before + len(ids)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("_t", F.xxhash64("text"))
    rows = rows.repartitionByRange(parts(docs), "doc_id", "_t").sortWithinPartitions("doc_id", "_t", "text")
    rows.select("doc_id", "text").mapInArrow(run, BLOCK).write.parquet(path)


def read(spark, path: str) -> DataFrame:
    """One row a document, from the files alone: its place among all ids, size and checksum."""
    blocks = spark.read.schema(BLOCK).parquet(path)
    shards = blocks.groupBy("shard").agg(F.max(F.col("before") + F.col("n_ids")).alias("n")).orderBy("shard").collect()  # a row for each shuffle partition
    begin, total = {}, 0
    for shard, n in shards:
        begin[shard] = total
        total += n
    given = spark.sparkContext.broadcast(begin)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, before, payload in zip(*(batch.column(c).to_pylist() for c in ("shard", "before", "payload"))):
                b = Block(payload)
                raw = memoryview(b.ids().astype("<u4").tobytes())
                at = b.bounds.tolist()
                crc = [zlib.crc32(raw[4 * x : 4 * y]) for x, y in zip(at[:-1], at[1:])]
                yield pa.RecordBatch.from_arrays([pa.array(b.docs, mask=np.arange(len(b.docs)) < b.nulls), pa.array(b.bounds[:-1] + (given.value[shard] + before)), pa.array(np.diff(b.bounds)), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return blocks.select("shard", "before", "payload").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def round_trip(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Write ``docs`` to a folder of the shared storage and read the files back."""
    store = Stored(docs.sparkSession, "grammar")
    path = f"{store.root}/blocks"
    write(docs, path, tokenizer)
    return read(docs.sparkSession, path)
