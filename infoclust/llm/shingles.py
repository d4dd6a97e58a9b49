"""Words and word shingles of whole texts as 64-bit hashes, a batch of Arrow text at a time."""

from __future__ import annotations

import numpy as np

from .common import mixed, utf8

_RNG = np.random.default_rng(20240607)
BYTE = _RNG.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
BLANK = np.zeros(256, bool)
BLANK[[32, 9, 10, 11, 12, 13]] = True
STEP = np.uint64(0x9E3779B97F4A7C15)
FOLD = np.uint64(0xD6E8FEB86659FD93)


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word of the batch (A-Z as a-z; words are runs without space, tab to carriage return), and the n + 1
    offsets of the texts in words."""
    if not len(data):
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    solid = ~BLANK[data]
    before, after = np.concatenate([[False], solid[:-1]]), np.concatenate([solid[1:], [False]])
    edges = offsets[1:-1]
    before[edges[edges < len(data)]] = False
    after[edges[edges > 0] - 1] = False
    starts, ends = np.flatnonzero(solid & ~before), np.flatnonzero(solid & ~after) + 1
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    lengths = ends - starts
    powers = np.cumprod(np.full(int(lengths.max()), STEP))
    sums = np.concatenate([[0], np.cumsum(lengths)])
    inside = np.arange(sums[-1]) - np.repeat(sums[:-1], lengths)
    terms = BYTE[LOWER[data[solid]]] * powers[inside]
    return mixed(np.add.reduceat(terms, sums[:-1]) + lengths.astype(np.uint64)), np.searchsorted(starts, offsets)


def sets(column, k: int) -> list[np.ndarray]:
    """The sorted distinct k-word shingles of each text; with fewer words the whole sequence; none without words."""
    hashed, bounds = words(*utf8(column))
    n = len(hashed)
    rolled = hashed.copy()
    for i in range(1, k):
        rolled = mixed(rolled[: max(n - i, 0)] * FOLD + hashed[i:])
    found = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist()):
        if b - a >= k:
            found.append(np.unique(rolled[a : b - k + 1]))
        elif b > a:
            own = hashed[a : a + 1]
            for i in range(a + 1, b):
                own = mixed(own * FOLD + hashed[i : i + 1])
            found.append(own + np.uint64(b - a))
        else:
            found.append(hashed[:0])
    return found
