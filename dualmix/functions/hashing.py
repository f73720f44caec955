"""Spark's hashes outside Spark: keys that its partitioning deals one to each partition, and its 64-bit hash of numbers."""

from __future__ import annotations

import numpy as np

# The 32-bit Murmur3 hash's multipliers and Spark's seed.
_C1, _C2, _ADD, _F1, _F2, _SEED = 0xCC9E2D51, 0x1B873593, 0xE6546B64, 0x85EBCA6B, 0xC2B2AE35, 42


def _turn(x: np.ndarray, n: int) -> np.ndarray:
    return x << np.uint32(n) | x >> np.uint32(32 - n)


def spark_hash(ids: np.ndarray) -> np.ndarray:
    """What Spark's ``hash`` gives for 32-bit integers."""
    k = _turn(ids.astype(np.int32).view(np.uint32) * np.uint32(_C1), 15) * np.uint32(_C2)
    h = _turn(np.uint32(_SEED) ^ k, 13) * np.uint32(5) + np.uint32(_ADD)
    h ^= np.uint32(4)
    for shift, by in ((16, _F1), (13, _F2)):
        h ^= h >> np.uint32(shift)
        h *= np.uint32(by)
    return (h ^ h >> np.uint32(16)).view(np.int32)


def even_keys(n: int) -> list[int]:
    """Integers of which hash partitioning by an int column puts one into each of ``n`` partitions."""
    room = 16 * n + 64
    while True:
        ids = np.arange(room, dtype=np.int32)
        at, first = np.unique(spark_hash(ids).astype(np.int64) % n, return_index=True)
        if len(at) == n:
            return ids[first].tolist()
        room *= 2


# The 64-bit xxHash's primes.
_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turn64(x: np.ndarray, n: int) -> np.ndarray:
    return x << np.uint64(n) | x >> np.uint64(64 - n)


def spark_xxhash64(*columns: np.ndarray | int) -> np.ndarray:
    """What Spark's ``xxhash64`` gives for columns of 64-bit integers and, as plain numbers, integer literals."""
    h = np.full(1, _SEED, np.uint64)
    for x in columns:
        if isinstance(x, int) and -(1 << 31) <= x < 1 << 31:  # a literal of 32 bits
            h = h + _P5 + np.uint64(4) ^ np.full(1, x & 0xFFFFFFFF, np.uint64) * _P1
            h = _turn64(h, 23) * _P2 + _P3
        else:
            k = np.asarray(x, np.int64).view(np.uint64)
            h = h + _P5 + np.uint64(8) ^ _turn64(k * _P2, 31) * _P1
            h = _turn64(h, 27) * _P1 + _P4
        for shift, by in ((33, _P2), (29, _P3)):
            h = (h ^ h >> np.uint64(shift)) * by
        h = h ^ h >> np.uint64(32)
    return h.view(np.int64)
