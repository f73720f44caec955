"""Best-two-fit packing of tokenized documents into fixed-size sequences.

Only sizes matter to a packing, so the driver packs the histogram of sizes (one count
for each size up to the capacity) into patterns with multiplicities. Rows then
find their place by their rank among the rows of their size: a salted, two-level rank, so
no size, however common, meets in one task.

Nulls and empty texts are one end token. Repeated rows are packed as often as
they come. An empty table gives no rows. Extra columns of the input are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dualmix.llm.common import BATCH_BYTES, Stored, parts, text_slices
from dualmix.llm.tokens import END_ID, encoder

CAPACITY = 1024
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def _best_pair(free: np.ndarray, low: int, high: int) -> tuple[int, int] | None:
    """Two sizes with free documents whose sum is the largest in (low, high]."""
    have = free > 0
    for total in range(high, max(low, 1), -1):
        b = np.arange(1, total // 2 + 1)
        fits = have[b] & have[total - b]
        if total % 2 == 0:
            fits[-1] = free[total // 2] > 1
        if fits.any():
            small = int(b[np.flatnonzero(fits)[-1]])
            return total - small, small
    return None


def pack_histogram(counts: np.ndarray, capacity: int = CAPACITY) -> list[tuple[list[int], int]]:
    """Patterns (sizes in a bin) and how many bins have each, for ``counts[size]`` documents of each size.

    A bin takes the largest document that fits until none does. While two free documents
    fill the gap left without its smallest document more tightly than that one, they replace
    it. The bin is then repeated as often as the counts allow, as no decision would change.
    """
    left = np.asarray(counts, np.int64).copy()
    assert len(left) == capacity + 1 and left[0] == 0
    out: list[tuple[list[int], int]] = []
    while left.any():
        free, bin_, gap = left.copy(), [], capacity
        while gap and (fit := np.flatnonzero(free[: gap + 1])).size:
            size = int(fit[-1])
            n = min(gap // size, int(free[size]))
            bin_ += [size] * n
            free[size] -= n
            gap -= n * size
        while gap:
            least = min(bin_)
            free[least] += 1
            pair = _best_pair(free, least, gap + least)
            free[least] -= 1
            if pair is None or least in pair and free[least] < 1 + (pair[0] == pair[1]):
                break
            bin_.remove(least)
            bin_ += pair
            free[least] += 1
            np.subtract.at(free, list(pair), 1)
            gap += least - sum(pair)
        bin_.sort(reverse=True)
        use = np.bincount(bin_, minlength=capacity + 1)
        n = int((left[use > 0] // use[use > 0]).min())
        left -= n * use
        out.append((bin_, n))
    return out


def lay_out(patterns: list[tuple[list[int], int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of ranks that share a slot: key (size << 40 | first rank), first sequence, offset."""
    taken: dict[int, int] = {}
    rows, sequence = [], 0
    for bin_, n in patterns:
        for size, end in zip(bin_, accumulate(bin_)):
            first = taken.get(size, 0)
            rows.append((size << 40 | first, sequence - first, end - size))
            taken[size] = first + n
        sequence += n
    rows.sort()
    key, shift, offset = np.array(rows or np.zeros((0, 3)), np.int64).reshape(-1, 3).T
    return key, shift, offset


def cut(size: int, capacity: int) -> Iterator[tuple[int, int]]:
    """Start and length of a document's pieces; only the first may be shorter than the capacity."""
    start = 0
    if size > capacity and size % capacity:
        yield 0, size % capacity
        start = size % capacity
    while start < size:
        yield start, min(capacity, size - start)
        start += capacity


def pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end: int = END_ID) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer)
        for batch in batches:
            for part in text_slices(batch, limit=BATCH_BYTES):
                ids, bounds = enc.encode(part.column("text"), end)
                raw = memoryview(ids.astype("<u4").tobytes())
                rows = [
                    (doc, k, s, n, zlib.crc32(raw[4 * (a + s) : 4 * (a + s + n)]))
                    for doc, a, b in zip(part.column("doc_id").to_pylist(), bounds[:-1].tolist(), bounds[1:].tolist())
                    for k, (s, n) in enumerate(cut(b - a, capacity))
                ]
                doc, k, s, n, crc = zip(*rows)
                yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(k, pa.int32()), pa.array(s, pa.int64()), pa.array(n, pa.int64()), pa.array(crc, pa.int64())], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(run, PIECES)


def pack(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """The sequence and offset of every piece of ``docs`` (doc_id, text)."""
    spark = docs.sparkSession
    store = Stored(spark, "packing")
    salts = parts(docs)
    rows = store.put("pieces", pieces(docs, tokenizer, capacity)).withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)).cast("int"))
    counts = np.zeros((capacity + 1, salts), np.int64)
    for size, salt, n in rows.groupBy("length", "_salt").count().collect():  # capacity x salts rows at most
        counts[size, salt] = n
    key, shift, offset = lay_out(pack_histogram(counts.sum(1), capacity))
    before = np.cumsum(counts, 1) - counts
    ranked = rows.withColumn("_rank", F.row_number().over(Window.partitionBy("length", "_salt").orderBy("doc_id", "piece", "start", "ids_crc32")).cast("long") - 1)
    given = spark.sparkContext.broadcast((key, shift, offset, before))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, shift, offset, before = given.value
        for b in batches:
            size, salt, rank = (b.column(c).to_numpy() for c in ("length", "_salt", "_rank"))
            rank = rank + before[size, salt]
            at = np.searchsorted(key, size << 40 | rank, "right") - 1
            kept = [b.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(shift[at] + rank), pa.array(offset[at])], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(place, f"{PIECES}, sequence_id long, offset long")
