"""Benchmark decontamination with one Aho-Corasick automaton over normalised items.

Words are runs of ASCII digits, lower-cased ASCII letters and characters beyond ASCII.
Every window of ten consecutive words of an item (the whole item, where it has fewer)
is one pattern, bounded by blanks on both sides. A document is normalised to words
parted by single blanks and scanned once; hits are mapped back to word numbers and from
there to character offsets of the text as it was.

A null or empty text has no words and is never hit; an item without words has no window.
Repeated documents and items are scanned and reported as often as they come.
Empty tables give no hits, or no rows. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dualmix.llm.common import hold, text_slices

WINDOW = 10
#: Pattern bytes in one automaton; more items than that take further passes, a block of items each.
BLOCK_BYTES = 64 << 20
_TABLE = bytes(b if b >= 0x80 or 0x30 <= b < 0x3A or 0x61 <= b < 0x7B else b + 0x20 if 0x41 <= b < 0x5B else 0x20 for b in range(256))
_BLANK = 0x20


def words(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(_TABLE).split()


def windows(text: str | None, size: int = WINDOW) -> list[bytes]:
    w = words(text)
    return [b" ".join(w[i : i + size]) for i in range(max(1, len(w) - size + 1))] if w else []


def item_blocks(items: DataFrame, size: int = WINDOW, limit: int = BLOCK_BYTES) -> Iterator[dict[bytes, tuple[tuple[object, ...], int]]]:
    """Patterns with the items they come from and their number of words, in blocks of bounded size.

    The items are streamed to the driver a partition at a time, never all at once.
    """
    block: dict[bytes, tuple[tuple[object, ...], int]] = {}
    held = 0
    for row in items.select("item_id", "text").toLocalIterator():
        for w in dict.fromkeys(windows(row.text, size)):
            ids, n = block.get(w, ((), w.count(b" ") + 1))
            held += 0 if ids else len(w) + 200
            if row.item_id not in ids:
                block[w] = ((*ids, row.item_id), n)
        if held > limit:
            yield block
            block, held = {}, 0
    yield block


class Scanner:
    def __init__(self, patterns: dict[bytes, tuple[tuple[object, ...], int]]):
        import ahocorasick

        self.machine = ahocorasick.Automaton()
        for w, found in patterns.items():
            self.machine.add_word(f" {w.decode()} ", found)
        if patterns:
            self.machine.make_automaton()
        self.empty = not patterns

    def scan(self, text: str | None) -> tuple[int, list[tuple[int, int]], list[object]]:
        """Words of the text; merged runs (first word, past the last) that items cover; the items."""
        w = words(text)
        if self.empty or not w:
            return len(w), [], []
        line = b" %b " % b" ".join(w)
        plain = line.decode()
        hits = list(self.machine.iter(plain))
        if not hits:
            return len(w), [], []
        chars = np.frombuffer(plain.encode("utf-32-le"), np.uint32)
        number = np.cumsum(chars == _BLANK)
        runs: list[tuple[int, int]] = []
        for last, first in sorted((int(number[at]) - 1, int(number[at]) - 1 - n) for at, (_, n) in hits):
            while runs and first <= runs[-1][1]:
                first = min(first, runs.pop()[0])
            runs.append((first, last))
        return len(w), runs, list(dict.fromkeys(i for _, (ids, _) in hits for i in ids))


def word_spans(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Code-point offsets at which the words of ``text`` begin and end."""
    data = np.frombuffer(text.encode(), np.uint8)
    keep = np.zeros(len(data) + 2, bool)
    keep[1:-1] = np.frombuffer(bytes(data).translate(_TABLE), np.uint8) != _BLANK
    char = np.append(0, np.cumsum((data & 0xC0) != 0x80))  # characters that begin before each byte
    return char[np.flatnonzero(keep[1:-1] & ~keep[:-2])], char[np.flatnonzero(keep[1:-1] & ~keep[2:]) + 1]


_OUT = "doc_id long, n_words long, runs array<struct<first:long,last:long>>, items array<string>"


def joined(runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """``runs`` in order, those that meet made one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(runs):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def hits(docs: DataFrame, patterns: dict[bytes, tuple[tuple[object, ...], int]], more: bool = False) -> DataFrame:
    """Words, covered word runs and items of each document, for one block of patterns.

    Runs and items that ``docs`` has from an earlier block are kept with this one's; ``text`` stays if there are ``more`` blocks.
    """
    earlier = "runs" in docs.columns
    given = docs.sparkSession.sparkContext.broadcast(patterns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("decontaminate")
        scanner = Scanner(given.value)
        kind = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))
        for batch in batches:
            for part in text_slices(batch):
                n, runs, items = zip(*map(scanner.scan, part.column("text").to_pylist()))
                items = [sorted(map(str, i)) for i in items]
                if earlier:
                    runs = [joined([*((x["first"], x["last"]) for x in a), *b]) for a, b in zip(part.column("runs").to_pylist(), runs)]
                    items = [sorted({*a, *b}) for a, b in zip(part.column("items").to_pylist(), items)]
                text = [part.column("text")] if more else []
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), pa.array(n, pa.int64()), pa.array([[{"first": a, "last": b} for a, b in r] for r in runs], kind), pa.array(items, pa.list_(pa.string())), *text],
                    names=["doc_id", "n_words", "runs", "items", *(["text"] if more else [])],
                )

    given_columns = ["doc_id", "text", "runs", "items"] if earlier else ["doc_id", "text"]
    return docs.select(*given_columns).mapInArrow(run, _OUT + (", text string" if more else ""))


def scan(docs: DataFrame, items: DataFrame, window: int = WINDOW, limit: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, n_words, merged word ``runs`` covered by items, sorted ``items`` of every document.

    One pass where the patterns fit a block, as a benchmark's do; else a pass a block, one after another, each row
    with what earlier passes found.
    """
    blocks = item_blocks(items, window, limit)
    found, block = docs.select("doc_id", "text"), next(blocks)
    while block is not None:
        following = next(blocks, None)
        found = hits(found, block, following is not None)
        block = following
    return found


def digest(found: DataFrame) -> DataFrame:
    """Per document: words, words hit, items, their digest, and whether any word is hit."""
    n_hit = F.aggregate("runs", F.lit(0).cast("long"), lambda acc, r: acc + r["last"] - r["first"])
    return found.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated")
    )


def keep_clean(docs: DataFrame, items: DataFrame, window: int = WINDOW, limit: int = BLOCK_BYTES) -> DataFrame:
    """``docs`` without the documents in which any window of ``items`` occurs; a pass over them for each block of items."""
    names, schema = docs.columns, docs.schema
    for block in item_blocks(items, window, limit):
        given = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], given=given) -> Iterator[pa.RecordBatch]:
            hold("decontaminate")
            scanner = Scanner(given.value)
            for batch in batches:
                for part in text_slices(batch):
                    clean = [not scanner.scan(x)[1] for x in part.column("text").to_pylist()]
                    yield part.filter(pa.array(clean)).select(names)

        docs = docs.mapInArrow(run, schema)
    return docs
