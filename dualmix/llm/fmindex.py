"""A compressed FM-index over sequences of symbols, searched for many streams at a time.

The index of a shard is a suffix array's Burrows-Wheeler transform in a wavelet matrix of
packed bits with block counts. Matching statistics go backwards through the streams, all in
step: an interval is narrowed by the symbol before it, and widened to its parent in the tree of common prefixes
when it would hold too few suffixes.
"""

from __future__ import annotations

import numpy as np


class Bits:
    """A bit vector with constant-time rank."""

    def __init__(self, bits: np.ndarray):
        n = len(bits) // 64 + 1
        room = np.zeros(n * 64, np.uint8)
        room[: len(bits)] = bits
        self.words = np.packbits(room, bitorder="little").view("<u8")
        self.before = np.zeros(n, np.int64)
        np.cumsum(np.bitwise_count(self.words[:-1]), out=self.before[1:])

    def rank(self, i: np.ndarray) -> np.ndarray:
        """Ones before each position."""
        w = i >> 6
        return self.before[w] + np.bitwise_count(self.words[w] & ((np.uint64(1) << (i & 63).astype(np.uint64)) - np.uint64(1)))


class WaveletMatrix:
    def __init__(self, values: np.ndarray, size: int):
        self.levels = max(1, int(size - 1).bit_length())
        self.bits: list[Bits] = []
        self.zeros: list[int] = []
        for level in range(self.levels - 1, -1, -1):
            bit = (values >> level & 1).astype(bool)
            self.bits.append(Bits(bit))
            self.zeros.append(int(len(bit) - bit.sum()))
            values = np.concatenate([values[~bit], values[bit]])
        symbols = np.arange(size)
        self.first = self._down(symbols, np.zeros(size, np.int64))

    def _down(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        for k, (bits, zeros) in enumerate(zip(self.bits, self.zeros)):
            one = bits.rank(i)
            i = np.where(symbol >> (self.levels - 1 - k) & 1, zeros + one, i - one)
        return i

    def rank(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        """How often each symbol occurs before its position."""
        return self._down(symbol, i) - self.first[symbol]


class FMIndex:
    """Index of sequences given as one array of symbols from 1 on, each followed by a 0.

    ``weight`` says how many equal sequences each one stands for. Once built, the index keeps no text and no suffix array: the
    transform's bits, the common prefixes with their parents, and the running weight of the suffixes.
    """

    def __init__(self, text: np.ndarray, weight: np.ndarray | None = None):
        n = self.n = len(text)
        ends = text == 0
        # sequences' ends differ, the earlier the smaller, so suffixes are told apart within their sequence
        rank = np.where(ends, np.cumsum(ends) - 1, text + int(ends.sum()))
        rank = np.unique(rank, return_inverse=True)[1].astype(np.int64)
        ranks, step = [rank], 1
        while True:
            ahead = np.zeros(n, np.int64)
            ahead[: n - step] = rank[step:] + 1
            order = np.argsort(rank * (n + 2) + ahead, kind="stable")
            key = (rank * (n + 2) + ahead)[order]
            rank = np.empty(n, np.int64)
            rank[order] = np.append(0, np.cumsum(key[1:] != key[:-1]))
            step *= 2
            if rank[order[-1]] == n - 1:
                break
            ranks.append(rank)
        self._common(ranks, order)
        size = int(text.max()) + 1 if n else 1
        self.matrix = WaveletMatrix(text[order - 1], size)
        self.smaller = np.append(0, np.cumsum(np.bincount(text, minlength=size))).astype(np.int64)
        heavy = np.ones(n, np.int64) if weight is None else weight[np.cumsum(ends) - ends]
        self.mass = np.append(0, np.cumsum(heavy[order]))

    def _common(self, ranks: list[np.ndarray], order: np.ndarray) -> None:
        """Common prefix of each suffix with the one before it in order; the nearest shorter ones on both sides."""
        n = self.n
        a, b, common = order[:-1].copy(), order[1:].copy(), np.zeros(max(n - 1, 0), np.int64)
        for k in range(len(ranks) - 1, -1, -1):
            inside = (a < n) & (b < n)
            same = inside & (ranks[k][np.minimum(a, n - 1)] == ranks[k][np.minimum(b, n - 1)])
            jump = same * (1 << k)
            a, b, common = a + jump, b + jump, common + jump
        self.common = np.concatenate([[-1], common, [-1]]).astype(np.int32)
        self.left, self.right = np.zeros(n + 1, np.int32), np.full(n + 1, n, np.int32)
        for v in np.unique(self.common[self.common > 0]):
            here = np.flatnonzero(self.common == v)
            short = np.flatnonzero(self.common < v)
            k = np.searchsorted(short, here)
            self.left[here], self.right[here] = short[k - 1], short[k]

    def matching_statistics(self, streams: np.ndarray, begin: np.ndarray, end: np.ndarray, least: int = 2) -> np.ndarray:
        """For each position of the streams [begin, end): the longest match from there of a weight of ``least`` or more.

        Symbols beyond those of the index, and 0, match nothing.
        """
        n, size = self.n, len(self.smaller) - 1
        out = np.zeros(len(streams), np.int32)
        at = end - 1
        live = np.flatnonzero(at >= begin)
        low, high, length = np.zeros(len(at), np.int64), np.full(len(at), n, np.int64), np.zeros(len(at), np.int64)
        while len(live):
            p, lo, hi = at[live], low[live], high[live]
            c = streams[p]
            known = (c > 0) & (c < size)
            c = np.where(known, c, 0)
            both = self.matrix.rank(np.concatenate([c, c]), np.concatenate([lo, hi])) + np.tile(self.smaller[c], 2)
            lo2, hi2 = both[: len(c)], both[len(c) :]
            good = known & (self.mass[hi2] - self.mass[lo2] >= least)
            took = live[good]
            low[took], high[took] = lo2[good], hi2[good]
            length[took] += 1
            out[p[good]] = length[took]
            at[took] -= 1
            fail = ~good
            top = fail & (length[live] == 0)
            at[live[top]] -= 1
            wide = fail & ~top
            lost = live[wide]
            lo, hi = lo[wide], hi[wide]
            a, b = self.common[lo], self.common[hi]
            q, v = np.where(a >= b, lo, hi), np.maximum(a, b)
            some = v > 0
            low[lost], high[lost], length[lost] = np.where(some, self.left[q], 0), np.where(some, self.right[q], n), np.maximum(v, 0)
            live = live[at[live] >= begin[live]]
        return out
