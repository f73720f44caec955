"""Which items can be among the k best of any query: those that fewer than k others beat in every entry.

A score is a sum of products without negative terms. An item that k others beat in every entry where it has any weight scores less than
those k for every query that gives it a score, so it is never among the k best; what is left is small for vectors of few entries. The
band may hold more items than it must, never fewer.
"""

from __future__ import annotations

import numpy as np

#: How much an entry must be larger to beat another, so that rounding can't turn the order of scores.
MARGIN = 1e-9
#: Entries below this may be rounded away in a product: none beats another there.
LEAST = 1e-290
#: A k-th score above this proves that the band was enough.
SURE = 1e-280


def _bar(x: np.ndarray) -> np.ndarray:
    """What an entry must reach to beat each of ``x``."""
    return np.where(x > 0, np.maximum(x * (1 + MARGIN), LEAST), 0.0)


def _beaten(strong: np.ndarray, bars: np.ndarray, k: int) -> np.ndarray:
    """For each column of ``bars`` (width, n), whether ``k`` of ``strong`` (m, width) reach it in every entry."""
    n = bars.shape[1]
    left = np.arange(n)
    count = np.zeros(n, np.int32)
    for a in range(0, len(strong), 16):
        part = bars[:, left] if len(left) < n else bars
        for s in strong[a : a + 16]:
            ok = part[0] <= s[0]
            for z in range(1, len(s)):
                ok &= part[z] <= s[z]
            count[left] += ok
        left = left[count[left] < k]
    return count >= k


def band(x: np.ndarray, k: int) -> np.ndarray:
    """Positions, in ascending order, of the rows of ``x`` that may be among the ``k`` best of a query without negative weights."""
    n, width = x.shape
    if n <= 4 * k or not width or (x < 0).any():
        return np.arange(n)
    top = x.max(0)
    strength = (x[:, top > 0] / top[top > 0]).sum(1)
    left = np.flatnonzero(strength > 0)
    left = left[np.argsort(-strength[left], kind="stable")]
    # few of the strongest beat most items; the more items are gone, the more of the rest are tried on them
    for tries in (4 * k, 16 * k, 64 * k, 256 * k):
        if len(left) <= tries:
            break
        by_entry = [left[np.argpartition(-x[left, z], 2 * k)[: 2 * k]] for z in range(width)] if width <= 8 else []
        strong = x[np.unique(np.concatenate([left[:tries], *by_entry]))]
        before = len(left)
        if before > 20_000:  # a look at some of the items tells whether trying all is worth it
            some = left[:: before // 2_000]
            if _beaten(strong, np.ascontiguousarray(_bar(x[some]).T), k).mean() < 0.2:
                break
        left = left[~_beaten(strong, np.ascontiguousarray(_bar(x[left]).T), k)]
        if len(left) > 0.95 * before:
            break
    return np.sort(left)
