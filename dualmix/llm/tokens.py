"""Token ids of whole texts through a public tokenizer, each distinct chunk encoded once.

A text is cut where one blank or line feed stands before a character that is surely
no white space, and between a letter, ASCII or from U+00C0 to U+00FF, and an ASCII punctuation mark. Pre-tokenizers that end a piece at each such place give the same ids for the pieces as for the whole text, so a cache of chunks can serve.
An added token that stands in a text (such as a literal end-of-text mark) is a chunk of its own, and what is between two of them is cut like a text.
"""

from __future__ import annotations

import os
import re
from itertools import accumulate, chain, repeat

import numpy as np
import pyarrow as pa

from dualmix.llm.common import hold, text_bytes

#: The id that ends a document.
END_ID = 2

_AFTER = np.ones(256, bool)
_AFTER[:0x21] = False
_AFTER[[0xC2, 0xE1, 0xE2, 0xE3]] = False  # first bytes of white space beyond ASCII
_LETTER = np.zeros(256, bool)
_LETTER[[*range(0x41, 0x5B), *range(0x61, 0x7B)]] = True
_MARK = np.zeros(256, bool)
_MARK[[*range(0x21, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x7F)]] = True
_BEFORE = np.zeros(256, bool)
_BEFORE[[0x20, 0x0A]] = True
#: The two bytes of the letters from U+00C0 to U+00FF; two of these code points are signs.
_FIRST = np.zeros(256, bool)
_FIRST[0xC3] = True
_SECOND = np.zeros(256, bool)
_SECOND[[*range(0x80, 0x97), *range(0x98, 0xB7), *range(0xB8, 0xC0)]] = True
#: What a byte may be, as a bit of each kind.
_KINDS = sum(x.astype(np.uint8) << i for i, x in enumerate((_BEFORE, _AFTER, _LETTER, _MARK, _FIRST, _SECOND))).tobytes()
#: The same places in one text.
_CUT = re.compile(rb"(?=[ \n][^\x00-\x20\xC2\xE1-\xE3])|(?:(?<=[A-Za-z])|(?<=\xC3[\x80-\x96\x98-\xB6\xB8-\xBF]))(?=[!-/:-@\[-`{-~])")
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 0x20
_LOWER = _LOWER.tobytes()


def encoder(path: str) -> "Encoder":
    """This process's encoder for the tokenizer at ``path``; workers keep it from task to task."""
    held = hold("tokens")
    if path not in held:
        held[path] = Encoder(path)
    return held[path]


def tokenizer_path(name: str) -> str:
    from dualmix import _tokenizer_assets

    return _tokenizer_assets.path(name)


def chunk_starts(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """First bytes of the chunks; every text that isn't empty begins one."""
    cut = np.zeros(len(data) + 1, bool)
    filled = off[1:] > off[:-1]
    if len(data):
        kinds = np.frombuffer(data.tobytes().translate(_KINDS), np.uint8)
        kind = lambda i, x: x >> i & 1
        cut[:-2] = kind(0, kinds[:-1]) & kind(1, kinds[1:])
        cut[off[1:][filled] - 1] = False
        letter = kind(2, kinds[:-1])
        letter[1:] |= kind(4, kinds[:-2]) & kind(5, kinds[1:-1])
        cut[1:-1] |= (letter & kind(3, kinds[1:])).astype(bool)
    cut[off[:-1][filled]] = True
    cut[len(data)] = False
    return np.flatnonzero(cut)


def _values(arr: pa.Array) -> list[bytes]:
    """The values of a binary column of 64-bit offsets without nulls."""
    raw, ends = arr.buffers()[2].to_pybytes(), np.frombuffer(arr.buffers()[1], np.int64)[arr.offset : arr.offset + len(arr) + 1].tolist()
    return [raw[a:b] for a, b in zip(ends[:-1], ends[1:])]


def _byte_letters() -> dict[int, int]:
    """The printable letter that byte-level vocabularies write for each byte."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {**{b: b for b in plain}, **{b: 0x100 + i for i, b in enumerate(rest)}}


class Numbered:
    """Numbers of short chunks, found for arrays of chunks at once.

    A chunk's bytes and its size are three words, which are compared whole; their hash only says where to look.
    """

    LONGEST = 23
    _KEEP = np.array([[(1 << 8 * min(max(n - 8 * i, 0), 8)) - 1 for i in range(3)] for n in range(LONGEST + 1)], np.uint64)
    #: The words of a number that is never found.
    _NO_CHUNK = np.uint64((1 << 64) - 1)

    def __init__(self, room: int = 1 << 18):
        self.words = np.empty((room // 2, 3), np.uint64)
        self.n = 0
        self._clear(room)

    def _clear(self, room: int) -> None:
        self.at = np.full(room, -1, np.int32)
        self.shift = np.uint64(65 - room.bit_length())

    def _packed(self, raw: bytes, starts: np.ndarray, size: np.ndarray) -> np.ndarray:
        """The words of chunks of up to 23 bytes; behind the last chunk ``raw`` has room for them."""
        words = np.ndarray(len(raw) - 23, "V24", raw, 0, (1,))[starts].view("<u8").reshape(-1, 3)  # the bytes from each place on
        words &= self._KEEP.take(size, axis=0)
        words[:, 2] |= size.astype(np.uint64) << np.uint64(56)
        return words

    def _slots(self, words: np.ndarray) -> np.ndarray:
        h = words[:, 0] * np.uint64(0x9E3779B97F4A7C15)
        for i in (1, 2):
            h ^= h >> np.uint64(29)
            h += words[:, i]
            h *= np.uint64(0xBF58476D1CE4E5B9)
        return (h >> self.shift).astype(np.intp)

    def add(self, keys: list[bytes]) -> None:
        """The next numbers for these chunks, which have none; a longer one is never found."""
        size = np.fromiter(map(len, keys), np.int64, len(keys))
        short = np.flatnonzero(size <= self.LONGEST)
        n = self.n + len(keys)
        if n > len(self.words):
            self.words = np.append(self.words[: self.n], np.empty((max(n, 2 * len(self.words)) - self.n, 3), np.uint64), axis=0)
        self.words[self.n : n] = self._NO_CHUNK
        self.words[self.n + short] = self._packed(b"".join([*keys, bytes(24)]), (np.cumsum(size) - size)[short], size[short])
        new, self.n = self.n + short, n
        if 2 * n > len(self.at):
            self._clear(1 << (2 * n).bit_length())
            new = np.flatnonzero(self.words[:n, 2] != self._NO_CHUNK)
        slot = self._slots(self.words[new])
        while len(new):
            free = self.at[slot] < 0
            self.at[slot[free]] = new[free]
            left = self.at[slot] != new
            new, slot = new[left], slot[left] + 1 & len(self.at) - 1

    def find(self, raw: bytes, starts: np.ndarray, size: np.ndarray) -> np.ndarray:
        """The chunks' numbers, -1 for one that has none or is long; ``raw`` ends with 24 bytes more."""
        out = np.full(len(starts), -1, np.intp)
        todo = np.flatnonzero(size <= self.LONGEST)
        words = self._packed(raw, starts.take(todo), size.take(todo))
        slot = self._slots(words)
        while len(todo):
            at = self.at.take(slot).astype(np.intp)
            some = at >= 0
            own = self.words.take(at, axis=0, mode="clip")
            same = some.copy()
            for i in range(3):
                same &= own[:, i] == words[:, i]
            out[todo.compress(same)] = at.compress(same)
            some &= ~same  # another chunk stands there
            todo, words, slot = todo.compress(some), words.compress(some, axis=0), slot.compress(some) + 1 & len(self.at) - 1
        return out


class Encoder:
    """Encodes batches of texts; ``limit`` bounds the chunks whose ids it keeps in memory, of which the often met stay.

    A new chunk that is one blank and letters is a single piece, so it goes straight to the
    merges of the tokenizer's model, the whole tokenizer takes any other.
    """

    def __init__(self, path: str, limit: int = 450_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        added = list(self.tok.get_added_tokens_decoder().values())
        if any(t.lstrip or t.rstrip or t.single_word or t.normalized for t in added):
            raise ValueError(f"{path}: only added tokens that match literally can be told from text")
        names = sorted((t.content for t in added if t.content), key=len, reverse=True)
        #: The added tokens, the longest first; how many characters before an edit may begin one with it.
        self.added = re.compile(b"|".join(re.escape(x.encode()) for x in names)) if names else None
        self.reach = max(map(len, names), default=1) - 1
        self.merges = self.tok.model.tokenize
        #: Ids are below this.
        self.vocabulary = 1 + max(self.tok.get_vocab(with_added_tokens=True).values(), default=-1)
        #: Whether the tokenizer lowers letters and drops white space, so that chunks may be told apart without either.
        self.bare = self.tok.normalizer is not None
        self.table = _byte_letters()
        self.limit = limit
        #: How many ids the pieces of short texts have, some of them.
        self.counts: dict[bytes, int] = {}
        self._empty()

    def _empty(self) -> None:
        self.kept: dict[bytes, int] = {}
        self.numbered = Numbered()
        #: Kept chunks that are not numbered there yet.
        self.late: list[bytes] = []
        self.ids = np.zeros(1 << 16, np.uint32)
        self.ends = np.zeros(1 << 15, np.int64)
        self.hits = np.zeros(1 << 15, np.uint16)
        self.used = 0

    def _prune(self) -> None:
        """Forget the chunks met in the fewest slices, half of the limit at least."""
        n = len(self.kept)
        keep = np.zeros(n, bool)
        keep[np.argsort(self.hits[:n], kind="stable")[max(n - self.limit // 2, int((self.hits[:n] < 2).sum())) :]] = True
        pieces = [(k, i) for k, i in self.kept.items() if keep[i]]
        at = np.array([i for _, i in pieces], np.int64)
        size, hits = self.ends[at + 1] - self.ends[at], self.hits[at] // 2
        where = np.arange(size.sum()) + np.repeat(self.ends[at] - (np.cumsum(size) - size), size)
        ids = self.ids[where]
        self._empty()
        self.ids = np.append(ids, np.zeros(1 << 16, np.uint32))
        self.ends = np.concatenate([[0], np.cumsum(size), np.zeros(1 << 15, np.int64)])
        self.hits = np.append(hits, np.zeros(1 << 15, np.uint16))
        self.used = len(ids)
        self.kept = {k: i for i, (k, _) in enumerate(pieces)}
        self.late = list(self.kept)

    def _lowered(self, words: list[str]) -> list[str]:
        """Words without white space as the tokenizer's normalizer leaves them."""
        out = self.tok.normalizer.normalize_str(" ".join(words)).split(" ") if words else []
        return out if len(out) == len(words) else [self.tok.normalizer.normalize_str(w) for w in words]

    def _add(self, keys: list[bytes]) -> None:
        rows: list[list[int] | None] = [None] * len(keys)
        words = [k.decode() for k in keys]
        if self.bare:
            words = [w[1:] if w[:1] == " " else w for w in words]
            wide = [i for i, w in enumerate(words) if not w.isascii() and w.split() == [w]]
            for i, w in zip(wide, self._lowered([words[i] for i in wide])):
                words[i] = w
            fit = [i for i, w in enumerate(words) if w.isalpha()]
        else:
            fit = [i for i, w in enumerate(words) if w.isalpha() or w[:1] == " " and w[1:].isalpha()]
        merges, table, blank = self.merges, self.table, self.table[0x20]
        for i in fit:
            w = words[i]
            if w.isascii():  # of these, byte-level letters change the blank only
                w = chr(blank) + w[1:] if w[0] == " " else w
            else:
                w = w.encode().decode("latin-1").translate(table)
            rows[i] = [t.id for t in merges(w)]
        rest = [i for i, r in enumerate(rows) if r is None]
        if rest:
            for i, e in zip(rest, self.tok.encode_batch_fast([keys[i].decode() for i in rest], add_special_tokens=False)):
                rows[i] = e.ids
        n = len(self.kept)
        ends = self.used + np.cumsum(np.fromiter(map(len, rows), np.int64, len(rows)))
        while ends[-1] > len(self.ids):
            self.ids = np.append(self.ids, np.zeros_like(self.ids))
        while n + len(keys) + 1 > len(self.ends):
            self.ends = np.append(self.ends, np.zeros_like(self.ends))
        while n + len(keys) > len(self.hits):
            self.hits = np.append(self.hits, np.zeros_like(self.hits))
        self.ids[self.used : ends[-1]] = np.fromiter(chain.from_iterable(rows), np.uint32, ends[-1] - self.used)
        self.ends[n + 1 : n + 1 + len(keys)] = ends
        self.used = int(ends[-1])
        self.kept.update(zip(keys, range(n, n + len(keys))))
        self.late += keys

    def _count(self, key: bytes) -> int:
        """How many ids a chunk has."""
        at = self.kept.get(key)
        if at is not None:
            return int(self.ends[at + 1] - self.ends[at])
        w = key.decode()
        if not self.bare and (w.isalpha() or w[:1] == " " and w[1:].isalpha()):
            return len(self.merges(key.decode("latin-1").translate(self.table)))
        return len(self.tok.encode(w, add_special_tokens=False).ids)

    def few(self, raw: bytes) -> tuple[list[int], list[int], list[int]]:
        """Characters and ids of each chunk of a short text, and where the chunks begin and the last one ends. What it meets isn't kept as the chunks of whole texts are."""
        keys, at = [], 0
        for m in self.added.finditer(raw) if self.added else ():
            keys += [k for k in _CUT.split(raw[at : m.start()]) if k]
            keys.append(m.group())
            at = m.end()
        keys += [k for k in _CUT.split(raw[at:]) if k]
        counts = self.counts
        if len(counts) > 1 << 16:
            counts.clear()
        for k in keys:
            if k not in counts:
                counts[k] = self._count(k)
        sizes = [len(k) for k in keys]
        return sizes if raw.isascii() else [len(k.decode()) for k in keys], [counts[k] for k in keys], [0, *accumulate(sizes)]

    def added_spans(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Starts and ends (n, 2) of the added tokens in the texts."""
        found: list[tuple[int, int]] = []
        raw, at = memoryview(np.ascontiguousarray(data)), 0
        while self.added and (m := self.added.search(raw, at)):
            end = int(off[np.searchsorted(off, m.start(), "right")])
            if m.end() > end:  # across two texts
                m = self.added.search(raw, m.start(), end)
            if m:
                found.append(m.span())
            at = m.end() if m else end
        return np.array(found, np.int64).reshape(-1, 2)

    def chunks(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Chunk starts; where each chunk's ids begin and end in ``self.ids``."""
        spans = self.added_spans(data, off)
        starts = chunk_starts(data, np.union1d(off, spans) if len(spans) else off)
        if len(spans):
            of = np.searchsorted(spans[:, 0], starts, "left") - 1  # the last that begins before
            starts = starts[(of < 0) | (starts >= spans[of, 1])]
        if not len(starts):
            return starts, starts, starts
        bounds = np.append(starts, len(data)).astype(np.int64)
        if self.bare:
            given, data = data, np.frombuffer(bytearray(data.tobytes().translate(_LOWER)), np.uint8)
            for a, b in spans.tolist():
                data[a:b] = given[a:b]
            lead = _BEFORE[data[starts]] & (np.diff(bounds) > 1)
            data[starts[lead]] = 0x20  # one blank is as good as another
        if len(self.kept) > self.limit:
            self._prune()
        if len(starts) <= 64:  # a few chunks, as an edit brings: no dictionary
            raw, ends = data.tobytes(), bounds.tolist()
            keys = [raw[a:b] for a, b in zip(ends[:-1], ends[1:])]
            fresh = list(dict.fromkeys(k for k in keys if k not in self.kept))
            if fresh:
                self._add(fresh)
            at = np.fromiter(map(self.kept.__getitem__, keys), np.int64, len(keys))
        else:
            if self.late:
                self.numbered.add(self.late)
                self.late = []
            at = self.numbered.find(data.tobytes() + bytes(24), bounds[:-1], np.diff(bounds))
            lacking = np.flatnonzero(at < 0)
            if len(lacking):
                arr = pa.Array.from_buffers(pa.large_binary(), len(starts), [None, pa.py_buffer(bounds), pa.py_buffer(data)]).take(pa.array(lacking)).dictionary_encode()
                keys = _values(arr.dictionary)
                found = np.fromiter(map(self.kept.get, keys, repeat(-1)), np.int64, len(keys))
                fresh = np.flatnonzero(found < 0)
                if len(fresh):
                    found[fresh] = np.arange(len(self.kept), len(self.kept) + len(fresh))
                    self._add([keys[i] for i in fresh.tolist()])
                at[lacking] = found[arr.indices.to_numpy()]
        self.hits[at] += 1
        return starts, self.ends.take(at), self.ends.take(at + 1)

    def encode(self, texts: pa.Array, end: int | None = END_ID) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after another (each followed by ``end``), and offsets by text."""
        data, off = text_bytes(texts)
        starts, begin, stop = self.chunks(data, off)
        size = stop - begin
        first = np.searchsorted(starts, off)
        before = np.zeros(len(size) + 1, np.int64)
        np.cumsum(size, out=before[1:])
        extra = 0 if end is None else 1
        bounds = before[first] + extra * np.arange(len(off))
        kind = np.int32 if max(self.used, before[-1]) < 1 << 31 else np.int64
        where = np.repeat((begin - before[:-1]).astype(kind), size)
        where += np.arange(before[-1], dtype=kind)
        found = self.ids.take(where)
        if not extra:
            return found, bounds
        out = np.empty(bounds[-1], np.uint32)
        inner = np.ones(len(out), bool)
        inner[bounds[1:] - 1] = False
        out[inner] = found
        out[bounds[1:] - 1] = end
        return out, bounds
