"""Edit-aware token counts.

A document is a sequence of pre-token pieces, each with its characters and tokens, under a segment tree
of their sums. An edit replaces a range of characters. It finds the pieces that it touches by
descending the tree, encodes their new text with one more piece on each side, where the edit can change how
the text is cut (more where an added token of the tokenizer stands near it), puts the new pieces in their place, and updates the sums above them.
Nothing else is encoded again, and pieces stay as small as the tokenizer cuts them, however many edits come.

A null text is an empty one; a null list of edits is an empty one. Edits apply in order, each to the text that the
one before it left; ranges beyond the text's end are cut to it. Repeated rows each get a row. An empty
table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dualmix.llm.common import BATCH_BYTES, text_bytes, text_slices
from dualmix.llm.tokens import Encoder, encoder

OUT = "doc_id long, n_tokens long, n_edits int, n_tokens_edited long, n_chars_edited long, n_chars_encoded long"


#: The share of a subtree's leaves that may be filled once pieces are dealt anew among them.
FILL = 0.8
#: Bytes of a text that is cut piece by piece rather than through arrays.
FEW = 2048
CHARS, TOKENS, FILLED = range(3)


class PieceTree:
    """Sums of characters, tokens and pieces over a document's pieces, each of which is a leaf of its own.

    Some leaves are empty. Where an edit brings more pieces than it takes away, the pieces of the smallest subtree with
    leaves to spare are spread over it; a full tree doubles. Texts lie in a buffer that only grows.
    """

    def __init__(self, data: bytes, bounds: np.ndarray, chars: np.ndarray, tokens: np.ndarray, enc: Encoder):
        self.enc, self.buffer, self.encoded = enc, bytearray(data), 0
        n, room = len(chars), 2
        while n > FILL * room:
            room *= 2
        self._make(room)
        at = np.arange(n) * room // max(n, 1)  # leaves to spare lie everywhere
        leaves, text_at = self.sums[room:], self.text_at
        leaves[at, CHARS], leaves[at, TOKENS], leaves[at, FILLED] = chars, tokens, 1
        text_at[at, 0], text_at[at, 1] = bounds[:n], bounds[1 : n + 1]
        self._sum_up(0, room)

    def _make(self, room: int) -> None:
        self.room = room
        self.sums = np.zeros((2 * room, 3), np.int64)
        self.text_at = np.zeros((room, 2), np.int64)
        #: The sums one after another, from which single numbers are read and written faster.
        self.flat = memoryview(self.sums.reshape(-1))

    def _sum_up(self, first: int, end: int) -> None:
        """Sums above the leaves [first, end)."""
        low, high, flat = self.room + first, self.room + end - 1, self.flat
        while low > 1:
            low, high = low // 2, high // 2
            if high - low > 8:
                np.add(self.sums[2 * low : 2 * high + 2 : 2], self.sums[2 * low + 1 : 2 * high + 2 : 2], out=self.sums[low : high + 1])
                continue
            for k in range(3 * low, 3 * high + 3, 3):
                flat[k] = flat[2 * k] + flat[2 * k + 3]
                flat[k + 1] = flat[2 * k + 1] + flat[2 * k + 4]
                flat[k + 2] = flat[2 * k + 2] + flat[2 * k + 5]

    @property
    def chars(self) -> int:
        return self.flat[3 + CHARS]

    @property
    def tokens(self) -> int:
        return int(self.sums[1, TOKENS])

    @property
    def pieces(self) -> int:
        return int(self.sums[1, FILLED])

    def find(self, place: int) -> tuple[int, int]:
        """The leaf that holds the character at ``place``, and the characters before the leaf."""
        k, before, room, flat = 1, 0, self.room, self.flat
        while k < room:
            k *= 2
            left = flat[3 * k + CHARS]
            if place >= before + left:
                before += left
                k += 1
        return k - room, before

    def end_of(self, leaf: int, before: int) -> int:
        return before + self.flat[3 * (self.room + leaf) + CHARS]

    def text(self, first: int, last: int) -> str:
        """What the leaves [first, last] say."""
        return b"".join(self.buffer[a:b] for a, b in self.text_at[first : last + 1].tolist() if b > a).decode()

    def between(self, start: int, stop: int) -> str:
        """The characters [start, stop)."""
        if stop <= start:
            return ""
        (first, before), (last, _) = self.find(start), self.find(stop - 1)
        return self.text(first, last)[start - before : stop - before]

    def _put(self, low: int, high: int, leaves: np.ndarray, text_at: np.ndarray) -> None:
        """Put pieces in the place of those of the leaves [low, high]."""
        first, end, width, flat = low, high + 1, 1, self.flat
        gone = int(self.sums[self.room + low : self.room + high + 1, FILLED].sum())
        while True:
            nodes = range((self.room + first) // width, (self.room + end) // width)
            kept = sum([flat[3 * k + FILLED] for k in nodes]) - gone
            if len(leaves) + kept <= (FILL * (end - first) if kept else end - first) or end - first == self.room:
                break
            width *= 2
            first, end = first // width * width, -(-end // width) * width
        old = self.room + np.flatnonzero(self.sums[self.room + first : self.room + end, FILLED]) + first
        before, after = old[old < self.room + low], old[old > self.room + high]
        leaves = np.concatenate([self.sums[before], leaves, self.sums[after]])
        text_at = np.concatenate([self.text_at[before - self.room], text_at, self.text_at[after - self.room]])
        if len(leaves) > end - first:  # the whole tree is too small
            room = self.room
            while len(leaves) > FILL * room:
                room *= 2
            self._make(room)
            first, end = 0, room
        self.sums[self.room + first : self.room + end] = 0
        self.text_at[first:end] = 0
        at = first + np.arange(len(leaves)) * (end - first) // max(len(leaves), 1)
        self.sums[self.room + at], self.text_at[at] = leaves, text_at
        self._sum_up(first, end)

    def replace(self, start: int, stop: int, new: str) -> None:
        """Put ``new`` in the place of the characters [start, stop)."""
        start = min(max(start, 0), self.chars)
        stop = min(max(stop, start), self.chars)
        low = high = before = after = 0
        left = right = ""
        if self.chars:
            # the pieces touched, and a filled piece on either side
            low, before = self.find(max(self.find(max(start - 1, 0))[1] - 1, 0))
            high, at = self.find(min(stop, self.chars - 1))
            after = self.end_of(high, at)
            if after < self.chars:
                high, at = self.find(after)
                after = self.end_of(high, at)
            if self.enc.added:  # an edit may begin or end an added token further away
                first, ahead = low, before
                while ahead and (start - ahead < self.enc.reach or first == low):
                    first, ahead = self.find(ahead - 1)
                if ahead:  # blanks before a token end a text
                    first, ahead = self.find(ahead - 1)
                last, behind = high, after
                while behind < self.chars and (behind - stop < self.enc.reach or last == high):
                    last, at = self.find(behind)
                    behind = self.end_of(last, at)
                left, right = self.between(ahead, start), self.between(stop, behind)
                if self.enc.added.search((left + new + right).encode()):
                    low, before, high, after = first, ahead, last, behind
                left, right = left[before - ahead :], right[: after - stop]
            else:
                left, right = self.between(before, start), self.between(stop, after)
        text = left + new + right
        self.encoded += len(text)
        raw = text.encode()
        chars, tokens, bounds = self.enc.few(raw) if len(raw) <= FEW else self._many(raw)
        n = len(tokens)
        leaves, text_at = np.empty((n, 3), np.int64), np.empty((n, 2), np.int64)
        bounds = np.array(bounds, np.int64) + len(self.buffer)
        leaves[:, CHARS], leaves[:, TOKENS], leaves[:, FILLED] = chars, tokens, 1
        text_at[:, 0], text_at[:, 1] = bounds[:-1], bounds[1:]
        self.buffer += raw
        self._put(low, high, leaves, text_at)

    def _many(self, raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Characters and tokens of each piece of a text, and where the pieces begin and the last one ends."""
        data = np.frombuffer(raw, np.uint8)
        starts, begin, end = self.enc.chunks(data, np.array([0, len(raw)]))
        char = np.append(0, np.cumsum((data & 0xC0) != 0x80))
        bounds = np.append(starts, len(data)).astype(np.int64)
        return np.diff(char[bounds]), end - begin, bounds


def recount(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Token counts of ``docs`` (doc_id, text, edits array<struct<start, stop, text>>) before and after their edits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer)
        for batch in batches:
            for part in text_slices(batch, limit=BATCH_BYTES):
                data, off = text_bytes(part.column("text"))
                starts, begin, stop = enc.chunks(data, off)
                size = stop - begin
                first = np.searchsorted(starts, off)
                char = np.append(0, np.cumsum((data & 0xC0) != 0x80))
                ends = np.append(starts[1:], len(data)) if len(starts) else starts
                chars = char[ends] - char[starts]
                rows = []
                for i, (doc, edits) in enumerate(zip(part.column("doc_id").to_pylist(), part.column("edits").to_pylist())):
                    a, b = first[i], first[i + 1]
                    bounds = np.append(starts[a:b], off[i + 1]) - off[i]
                    tree = PieceTree(data[off[i] : off[i + 1]].tobytes(), bounds, chars[a:b], size[a:b], enc)
                    was = tree.tokens
                    for e in edits or ():
                        tree.replace(e["start"], e["stop"], e["text"] or "")
                    rows.append((doc, was, len(edits or ()), tree.tokens, tree.chars, tree.encoded))
                cols = list(zip(*rows))
                kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=[x.split()[0] for x in OUT.split(", ")])

    return docs.select("doc_id", "text", "edits").mapInArrow(run, OUT)


def sample_edits(text: Column) -> Column:
    """Four edits for a text: a note put in the middle, a cut, a rewritten opening, and a new end."""
    n = F.length(F.coalesce(text, F.lit(""))).cast("long")
    third = F.floor(n / 3)

    def edit(start: Column, stop: Column, new: str) -> Column:
        return F.struct(start.cast("long").alias("start"), stop.cast("long").alias("stop"), F.lit(new).alias("text"))

    return F.array(
        edit(F.floor(n / 2), F.floor(n / 2), " (see note 7)"),
        edit(third, third + 25, ""),
        edit(F.lit(0), F.lit(3), "Re-edited:\n\n  it's"),
        edit(n - 2, n + 1000, "… the end."),
    )
