"""Helpers shared by the corpus operators: shared storage, text slices, hashing."""

from __future__ import annotations

import ctypes
import gc
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dualmix.session import ship
from dualmix.sources.scratch import Stored, shared_dir

__all__ = ["Stored", "shared_dir"]

#: Text bytes that a Python worker handles at a time, whatever the size of its Arrow batch; whatever is counted by word takes many times as much.
SLICE_BYTES = 1 << 20
#: The same for tokenizers, which meet a chunk more than once in a larger slice, and the size of Arrow batches.
BATCH_BYTES = 4 << 20


def prepared(spark: SparkSession) -> SparkSession:
    """``spark`` with this package on its executors and Arrow batches of a few MB, as rows of text are wide.

    A size that the session was given stays.
    """
    size = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(size) in ("67108864b", "64m", "64MB"):  # the default
        spark.conf.set(size, f"{BATCH_BYTES}b")
    return ship(spark)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return prepared(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def parts(df: DataFrame) -> int:
    """Shuffle partitions the session asks for."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def salted(df: DataFrame, by: str, salts: int) -> DataFrame:
    return df.withColumn("salt", F.pmod(F.xxhash64(by), F.lit(salts)).cast("int"))


def spread_join(left: DataFrame, right: DataFrame, keys: list[str], by: str) -> DataFrame:
    """``left`` with ``right`` (unique by ``keys``), where a key of ``left`` may hold any share of its rows.

    Rows of a key are told apart by ``by``: what ``right`` has is sent on to the salts that a key has, one row each.
    """
    left = salted(left, by, parts(left))
    marks = left.select(*keys, "salt").distinct().join(right, keys)  # as many rows a key as there are salts
    return left.join(marks, [*keys, "salt"]).drop("salt")


#: What operators keep in a Python worker from task to task, by operator.
KEPT: dict[str, dict] = {}


def hold(owner: str) -> dict:
    """What this worker keeps for ``owner``; what it kept for others is let go, as workers outlive their stages."""
    others = [k for k in KEPT if k != owner]
    for k in others:
        KEPT.pop(k).clear()
    if others or owner not in KEPT:
        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # another C library
            pass
    return KEPT.setdefault(owner, {})


def text_slices(batch: pa.RecordBatch, column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Consecutive slices of ``batch`` of about ``limit`` text bytes, one row at least; a little more than one slice is one."""
    n = batch.num_rows
    if not n:
        return
    arr = batch.column(column)
    off = np.frombuffer(arr.buffers()[1], np.int64 if pa.types.is_large_string(arr.type) else np.int32)[arr.offset : arr.offset + n + 1]
    at = 0
    limit = max(1, math.ceil((off[-1] - off[0]) / max(1, round((off[-1] - off[0]) / limit))))
    while at < n:
        end = max(at + 1, int(np.searchsorted(off, off[at] + limit, "right")) - 1)
        yield batch.slice(at, end - at)
        at = end


def text_bytes(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a text column and int64 offsets from 0; null counts as empty."""
    if arr.null_count:
        arr = arr.fill_null("")
    large = pa.types.is_large_string(arr.type)
    bufs = arr.buffers()
    off = np.frombuffer(bufs[1], np.int64 if large else np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    data = np.frombuffer(bufs[2], np.uint8) if bufs[2] is not None and bufs[2].size else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


_C1, _C2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values (shift-multiply finaliser)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= _C1
    x ^= x >> np.uint64(27)
    x *= _C2
    x ^= x >> np.uint64(31)
    return x


_WORD_SPACE = np.zeros(256, bool)
_WORD_SPACE[[0x20, 9, 10, 11, 12, 13]] = True


def word_bounds(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the runs without blanks (x20, x09-x0D), and each text's first word (n+1)."""
    keep = np.zeros(len(data) + 2, bool)
    np.logical_not(_WORD_SPACE[data], out=keep[1:-1])
    turn = keep[1:] != keep[:-1]
    cut = np.zeros(len(data) + 1, bool)
    inner = off[1:-1]
    both = inner[(inner > 0) & (inner < len(data))]
    cut[both] = keep[both] & keep[both + 1]  # a word ends and one begins where two texts meet
    starts = np.flatnonzero((turn & keep[1:]) | cut)
    ends = np.flatnonzero((turn & keep[:-1]) | cut)
    return starts, ends, np.searchsorted(starts, off)


_R = 0x9E3779B97F4A7C15 | 1
_POW: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POW[0]) < n:
        n = max(n, 1 << 16)
        inv = pow(_R, -1, 1 << 64)
        for k, base in enumerate((_R, inv)):
            step = np.full(n, base & (1 << 64) - 1, np.uint64)
            step[0] = 1
            _POW[k] = np.cumprod(step, dtype=np.uint64)
    return _POW[0], _POW[1]


def span_hash(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each values[start:end]: equal sequences have equal hashes wherever they stand."""
    p, inv = _powers(len(values) + 1)
    total = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values.astype(np.uint64) * p[: len(values)], dtype=np.uint64, out=total[1:])
    return mix64((total[ends] - total[starts]) * inv[starts] + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


_BYTE = mix64(np.arange(1, 257, dtype=np.uint64))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    return span_hash(_BYTE[data], starts, ends)


def crc_fold(column: str | F.Column) -> F.Column:
    """crc32 of an id's decimal text."""
    return F.crc32((F.col(column) if isinstance(column, str) else column).cast("string"))
