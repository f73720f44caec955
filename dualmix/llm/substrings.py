"""Exact substring deduplication: every run of words that occurs twice anywhere is removed.

A window is 35 consecutive words of a text. Each window names as its anchor the one of its
runs of eight words whose hash is least, so equal windows have equal anchors, and consecutive
windows mostly share one. Anchors are counted first. The windows of each anchor that occurs twice or more make a segment,
and segments are dealt by anchor to shards of bounded size; an anchor with very many occurrences is dealt
window by window, by content. Segments of equal words are one, with a count: hashes bring them together, and their words are
compared (two texts of one 64-bit hash end the job with an error). Each shard is an
FM-index of its distinct segments, weighted by their counts; all of them stream through
it, and matches of 35 words or more that weigh two or more are what repeats. Every window is in one segment only, so it counts once.

Null texts have no words; texts shorter than a window lose nothing. Repeated rows are
repeats of each other. Rows without a doc_id are told apart by their texts. An empty table gives no
rows. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dualmix.llm.common import Stored, parts, span_hash, spread_join, text_bytes, text_slices, word_bounds, word_hashes
from dualmix.llm.fmindex import FMIndex

WINDOW = 35
GRAM = 8
#: Occurrences of an anchor from which its windows are dealt by content.
HOT = 10_000
SHARD_WORDS = 600_000


def _least(value: np.ndarray, width: int) -> np.ndarray:
    """Position of the least of each ``width`` consecutive values, the leftmost of equals."""
    at, span = np.arange(len(value)), 1
    while span < width:
        step = min(span, width - span)
        a, b = at[: len(at) - step], at[step:]
        at = np.where(value[b] < value[a], b, a)
        span += step
    return at


def anchors(words: np.ndarray, first: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Text number, anchor hash, first and last window of every maximal run of windows with one anchor."""
    none = np.zeros(0, np.int64)
    if len(words) < window:
        return none, none, none, none
    grams = span_hash(words, np.arange(len(words) - gram + 1), np.arange(gram, len(words) + 1))
    at = _least(grams, window - gram + 1)
    count = np.maximum(np.diff(first) - window + 1, 0)
    of = np.repeat(np.arange(len(count)), count)
    start = np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count) + first[:-1][of]
    at = at[start]
    new = np.flatnonzero(np.append(True, (at[1:] != at[:-1]) | (of[1:] != of[:-1]))) if len(of) else none
    return of[new], grams[at[new]].view(np.int64), start[new], start[np.append(new[1:], len(of)) - 1] if len(of) else none


def _split(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    data, off = text_bytes(texts)
    starts, ends, first = word_bounds(data, off)
    return data, starts, ends, first


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("_d"), F.xxhash64(text).alias("_t"), text.alias("text"))


def anchored(docs: DataFrame, window: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                data, starts, ends, first = _split(part.column("text"))
                of, a, _, _ = anchors(word_hashes(data, starts, ends), first, window)
                off = np.searchsorted(of, np.arange(part.num_rows + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column("_d"), part.column("_t"), pa.ListArray.from_arrays(pa.array(off), pa.array(a))], names=["_d", "_t", "anchors"])

    return docs.mapInArrow(run, "_d long, _t long, anchors array<long>")


def said_alike(a: bytes, b: bytes) -> None:
    if a != b and a.split() != b.split():
        raise ValueError("two different runs of words have one hash")


def counted(key: np.ndarray, content: np.ndarray, raw: bytes, start: list[int], end: list[int]) -> np.ndarray:
    """How many segments of equal words the first of them stands for; 0 for the others."""
    held = np.zeros(len(key), np.int64)
    if not len(key):
        return held
    order = np.lexsort((content, key))
    new = np.append(True, (key[order[1:]] != key[order[:-1]]) | (content[order[1:]] != content[order[:-1]]))
    first = np.flatnonzero(new)
    held[order[first]] = np.diff(np.append(first, len(order)))
    lead = order[first][np.cumsum(new) - 1]
    for a, b in zip(lead[~new].tolist(), order[~new].tolist()):
        said_alike(raw[start[a] : end[a]], raw[start[b] : end[b]])
    return held


def segments(picked: DataFrame, window: int) -> DataFrame:
    """A row for each picked run of windows: its shard key, content hash, place, and (once a slice) its words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                data, starts, ends, first = _split(part.column("text"))
                words = word_hashes(data, starts, ends)
                of, a, lo, hi = anchors(words, first, window)
                base = np.searchsorted(of, np.arange(part.num_rows))
                picks = part.column("picks")
                n = np.diff(picks.offsets.to_numpy())
                flat = picks.flatten()
                which = flat.field("idx").to_numpy() + np.repeat(base, n)
                hot = flat.field("parts").to_numpy()
                # runs of a hot anchor fall into single windows
                many = np.where(hot > 1, hi[which] - lo[which] + 1, 1)
                k = np.repeat(np.arange(len(which)), many)
                inner = np.arange(len(k)) - np.repeat(np.cumsum(many) - many, many)
                single = hot[k] > 1
                s = lo[which[k]] + inner
                e = np.where(single, s, hi[which[k]]) + window
                content = span_hash(words, s, e).view(np.int64)
                key = a[which[k]]
                key = np.where(single, (key.view(np.uint64) * np.uint64(31) + (content.view(np.uint64) % np.maximum(hot[k], 1).astype(np.uint64))).view(np.int64), key)
                raw, from_, to = data.tobytes(), starts[s].tolist(), ends[e - 1].tolist()
                held = counted(key, content, raw, from_, to)
                text = [raw[x:y] if h else None for x, y, h in zip(from_, to, held.tolist())]
                doc = of[which[k]]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(key), pa.array(content), part.column("_d").take(pa.array(doc)), part.column("_t").take(pa.array(doc)), pa.array((s - first[doc]).astype(np.int32)), pa.array(held), pa.array(text, pa.binary())],
                    names=["key", "content", "_d", "_t", "start", "n", "words"],
                )

    return picked.mapInArrow(run, "key long, content long, _d long, _t long, start int, n long, words binary")


def match_shard(words: list[bytes], counts: np.ndarray, window: int = WINDOW) -> list[list[tuple[int, int]]]:
    """For each distinct segment: runs (first, last) of windows that occur again in the shard."""
    texts = pa.array([w.decode() for w in words], pa.large_string())
    data, starts, ends, first = _split(texts)
    n = np.diff(first)
    offsets = np.empty(2 * len(starts), np.int64)
    offsets[0::2], offsets[1::2] = starts, ends
    # words and the blanks between them alternate; the words' codes are the symbols
    bounds = np.append(offsets, len(data)) if len(offsets) else np.zeros(1, np.int64)
    coded = pa.Array.from_buffers(pa.large_binary(), len(offsets), [None, pa.py_buffer(bounds), pa.py_buffer(np.ascontiguousarray(data))]).take(pa.array(np.arange(0, len(offsets), 2))).dictionary_encode()
    symbol = coded.indices.to_numpy().astype(np.int64) + 1
    begin = first[:-1] + np.arange(len(n))
    text = np.zeros(len(symbol) + len(n), np.int64)
    text[np.arange(len(symbol)) + np.repeat(np.arange(len(n)), n)] = symbol
    stats = FMIndex(text, counts).matching_statistics(text, begin, begin + n)
    out = []
    for a, m in zip(begin.tolist(), n.tolist()):
        hit = stats[a : a + m] >= window
        edge = np.flatnonzero(np.diff(np.concatenate([[0], hit.astype(np.int8), [0]])))
        out.append([(int(x), int(y) - 1) for x, y in edge.reshape(-1, 2)])
    return out


def matched(pieces: DataFrame, window: int) -> DataFrame:
    """Runs of repeated windows of each distinct segment that has any."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], list] = {}
        room, last = 0, None

        def flush() -> pa.RecordBatch:
            keys = list(held)
            runs = match_shard([held[k][1] for k in keys], np.array([held[k][0] for k in keys]), window)
            some = [(k, r) for k, r in zip(keys, runs) if r]
            kind = pa.list_(pa.struct([("lo", pa.int32()), ("hi", pa.int32())]))
            return pa.RecordBatch.from_arrays([pa.array([k[0] for k, _ in some], pa.int64()), pa.array([k[1] for k, _ in some], pa.int64()), pa.array([[{"lo": a, "hi": b} for a, b in r] for _, r in some], kind)], names=["key", "content", "runs"])

        for batch in batches:
            for key, content, n, words in zip(*(batch.column(c).to_pylist() for c in ("key", "content", "n", "words"))):
                if key != last and room >= SHARD_WORDS:
                    yield flush()
                    held, room = {}, 0
                last = key
                if (key, content) in held:
                    said_alike(held[key, content][1], words)
                    held[key, content][0] += n
                else:
                    held[key, content] = [n, words]
                    room += words.count(b" ") + 2
        if held:
            yield flush()

    kind = "key long, content long, runs array<struct<lo:int,hi:int>>"
    return pieces.repartition(parts(pieces), "key").sortWithinPartitions("key", "content").mapInArrow(run, kind)


def repeats(docs: DataFrame, store: Stored, window: int = WINDOW, hot: int = HOT) -> DataFrame:
    """_d, _t (the document's key) and its runs of repeated windows, for documents that have any."""
    keyed = _keyed(docs)
    rows = store.put("anchors", anchored(keyed, window))
    each = rows.select("_d", "_t", F.posexplode("anchors").alias("idx", "a"))
    often = each.groupBy("a").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("a", F.ceil(F.col("n") / F.lit(hot)).cast("int").alias("parts"))
    picks = store.put("picks", spread_join(each, often, ["a"], "_d").groupBy("_d", "_t").agg(F.array_sort(F.collect_set(F.struct("idx", "parts"))).alias("picks")))
    store.drop("anchors")
    store.settle()
    pieces = store.put("segments", segments(keyed.join(picks, ["_d", "_t"]), window))
    store.drop("picks")
    store.settle()
    runs = store.put("runs", matched(pieces.where("words is not null").select("key", "content", "n", "words"), window))
    places = spread_join(pieces.select("key", "content", "_d", "_t", "start"), runs, ["key", "content"], "_d")
    found = places.select("_d", "_t", F.explode("runs").alias("r"), "start").select("_d", "_t", F.struct((F.col("start") + F.col("r.lo")).alias("lo"), (F.col("start") + F.col("r.hi")).alias("hi")).alias("r"))
    out = store.put("found", found.groupBy("_d", "_t").agg(F.collect_set("r").alias("runs")))
    store.drop("segments")
    store.drop("runs")
    store.settle()
    return out


def remove(text: str | None, runs: list[tuple[int, int]], window: int = WINDOW) -> tuple[int, list[bytes]]:
    """Number of words, and the words left without those of the given runs of windows."""
    words = (text or "").encode().split()
    if not runs:
        return len(words), words
    keep = np.ones(len(words), bool)
    for lo, hi in runs:
        keep[lo : hi + window] = False
    return len(words), [words[i] for i in np.flatnonzero(keep).tolist()]


def deduplicate(docs: DataFrame, window: int = WINDOW, hot: int = HOT) -> DataFrame:
    """doc_id, words, words removed, digest of the words kept, and how many spans went, for every document."""
    store = Stored(docs.sparkSession, "substrings")
    found = repeats(docs, store, window, hot)
    joined = _keyed(docs).join(found, ["_d", "_t"], "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                rows = []
                for d, text, runs in zip(*(part.column(c).to_pylist() for c in ("_d", "text", "runs"))):
                    n, kept = remove(text, [(r["lo"], r["hi"]) for r in runs or ()], window)
                    rows.append((None if d == -(1 << 63) else d, n, n - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()))
                a, b, c, d = zip(*rows)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(c, pa.int64()), pa.array(d, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return joined.select("_d", "text", "runs").mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string")
