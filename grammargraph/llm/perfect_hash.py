"""Minimal perfect hash over distinct 64-bit keys: a cascade of bit vectors with ranks, built and probed by numpy."""

from __future__ import annotations

import numpy as np

_MIX = np.uint64(0x9E3779B97F4A7C15)


def _place(keys: np.ndarray, level: int, size: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (keys + np.uint64(level + 1) * _MIX) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return (x ^ (x >> np.uint64(32))) % np.uint64(size)


class PerfectHash:
    """Maps n distinct uint64 keys onto 0..n-1. A key outside the set gets some slot or -1; compare fingerprints."""

    def __init__(self, sizes: list[int], words: np.ndarray) -> None:
        self.sizes, self.words = sizes, words
        self.first = np.cumsum([0, *[-(-s // 64) for s in sizes]])
        self.before = np.concatenate(([0], np.cumsum(np.bitwise_count(words), dtype=np.int64)))

    @classmethod
    def build(cls, keys: np.ndarray, room: float = 2.0) -> PerfectHash:
        """keys must be distinct. Keys that collide on a level go on to the next, smaller one."""
        sizes, parts, left = [], [], keys.astype(np.uint64)
        while len(left):
            size = max(64, int(room * len(left)) // 64 * 64)
            at = _place(left, len(sizes), size)
            count = np.bincount(at.astype(np.int64), minlength=size)
            parts.append(np.packbits(count == 1, bitorder="little").view("<u8"))
            sizes.append(size)
            left = left[count[at.astype(np.int64)] > 1]
        return cls(sizes, np.concatenate(parts) if parts else np.empty(0, np.uint64))

    def slots(self, keys: np.ndarray) -> np.ndarray:
        out = np.full(len(keys), -1, np.int64)
        open_ = np.arange(len(keys))
        for level, size in enumerate(self.sizes):
            at = _place(keys[open_], level, size)
            word = (at >> np.uint64(6)).astype(np.int64) + self.first[level]
            bit = at & np.uint64(63)
            hit = (self.words[word] >> bit) & np.uint64(1) == 1
            below = self.words[word[hit]] & ((np.uint64(1) << bit[hit]) - np.uint64(1))
            out[open_[hit]] = self.before[word[hit]] + np.bitwise_count(below)
            open_ = open_[~hit]
            if not len(open_):
                break
        return out
