"""Wavelet tree over a sequence, its bit vectors cut into blocks that are coded by class and offset.

Every level stores the blocks' classes in four bits each, their offsets in as many bits as the class needs, and at
every sample-th block how many ones and how many offset bits come before it. A place is read from the sample before
it, so rarer samples take less room and more time; without samples a read counts from the level's start.
"""

from __future__ import annotations

from functools import cache
from math import comb

import numpy as np

from grammargraph.functions import bits as bt

BLOCK = 15
#: Places that are read together, so that what is counted up from their samples stays small.
_CHUNK = 1 << 14


@cache
def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Offset of each block value inside its class, offset widths by class, all values by class, and where classes begin in them."""
    values = np.arange(1 << BLOCK)
    ones = np.bitwise_count(values)
    order = np.argsort(ones, kind="stable")
    begin = np.concatenate(([0], np.cumsum([comb(BLOCK, c) for c in range(BLOCK + 1)])))[:-1]
    offset = np.empty(1 << BLOCK, np.int64)
    offset[order] = np.arange(1 << BLOCK) - begin[ones[order]]
    return offset, np.array([bt.log2_up(comb(BLOCK, c)) for c in range(BLOCK + 1)]), values[order], begin


class _Level:
    """One level's blocks, opened for reading."""

    def __init__(self, arrays: dict[str, np.ndarray], level: int, n: int, sample: int | None) -> None:
        self.nibbles, self.stream = arrays[f"wt_class{level}"], arrays[f"wt_offset{level}"]
        self.n, self.blocks, self.sample = n, -(-n // BLOCK), sample
        if sample:
            k = np.arange(-(-self.blocks // sample))
            self.ones = bt.unpack(arrays[f"wt_ones{level}"], bt.width_of(n), k)
            self.place = bt.unpack(arrays[f"wt_place{level}"], bt.width_of(8 * len(self.stream)), k)

    def classes(self, block: np.ndarray) -> np.ndarray:
        return (self.nibbles[block >> 1] >> ((block & 1) << 2).astype(np.uint8)) & 15

    def _before(self, block: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ones and offset bits before each block."""
        widths = _tables()[1]
        if not self.sample or len(block) > self.blocks:  # all blocks are asked for, so all are counted once
            kinds = self.classes(np.arange(self.blocks)).astype(np.int64)
            return np.concatenate(([0], np.cumsum(kinds)))[block], np.concatenate(([0], np.cumsum(widths[kinds])))[block]
        first = block // self.sample
        back = first[:, None] * self.sample + np.arange(self.sample)
        kinds = np.where(back < block[:, None], self.classes(np.minimum(back, self.blocks - 1)), 0).astype(np.int64)
        return self.ones[first] + kinds.sum(axis=1), self.place[first] + widths[kinds].sum(axis=1)

    def _values(self, block: np.ndarray, at: np.ndarray) -> np.ndarray:
        _, widths, values, begin = _tables()
        kind = self.classes(block).astype(np.int64)
        byte, spare = at >> 3, len(self.stream) - 1
        seen = sum(self.stream[np.minimum(byte + i, spare)].astype(np.int64) << (8 * i) for i in range(3))
        return values[begin[kind] + ((seen >> (at & 7)) & ((np.int64(1) << widths[kind]) - 1))]

    def look(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(the bit, the ones before it) at each place; the length itself is a place without a bit."""
        block = np.minimum(at // BLOCK, self.blocks - 1)
        ones, place = self._before(block)
        value, low = self._values(block, place), at - block * BLOCK
        return ((value >> low) & 1).astype(bool), ones + np.bitwise_count(value & ((np.int64(1) << low) - 1))


class Wavelet:
    """Balanced over the ranks of the symbols present: one bit vector a level, its parts in the order of the level above."""

    def __init__(self, meta: dict, arrays: dict[str, np.ndarray]) -> None:
        self.meta, self.arrays = meta, arrays

    def bits(self) -> int:
        return self.meta["bits"]

    def _level(self, level: int) -> _Level:
        name = f"_wt{level}"
        if name not in self.arrays:
            self.arrays[name] = _Level(self.arrays, level, self.meta["n"], self.meta["sample"])
        return self.arrays[name]

    def _symbols(self, rank: np.ndarray) -> np.ndarray:
        if "wt_present" in self.arrays:
            if "_wt_present" not in self.arrays:
                self.arrays["_wt_present"] = bt.BitVector.stored(self.arrays, "wt_present", self.meta["largest"] + 1)
            return self.arrays["_wt_present"].select(rank)
        return bt.unpack(self.arrays["wt_symbols"], bt.width_of(self.meta["largest"]), rank)

    def access(self, at: np.ndarray) -> np.ndarray:
        """The symbols at the places; the places go down the tree together."""
        step = len(at) if len(at) > self.meta["n"] // BLOCK else _CHUNK  # a scan of everything takes the levels whole
        parts = [self._access(at[i : i + step]) for i in range(0, len(at), step)] if len(at) else []
        return np.concatenate(parts) if parts else np.empty(0, np.int64)

    def _access(self, at: np.ndarray) -> np.ndarray:
        n, sigma = self.meta["n"], self.meta["sigma"]
        low, high = np.zeros(len(at), np.int64), np.full(len(at), sigma, np.int64)
        first, count, here = np.zeros(len(at), np.int64), np.full(len(at), n, np.int64), at.astype(np.int64).copy()
        for depth in range(self.meta["levels"]):
            going = np.flatnonzero(high - low > 1)
            if not len(going):
                break
            level, begin, size, place = self._level(depth), first[going], count[going], here[going]
            bit, upto = level.look(begin + place)
            before = level.look(begin)[1]
            inside, ones = level.look(begin + size)[1] - before, upto - before
            mid, zeros = (low[going] + high[going] + 1) // 2, size - inside
            here[going] = np.where(bit, ones, place - ones)
            first[going] = np.where(bit, begin + zeros, begin)
            count[going] = np.where(bit, inside, zeros)
            low[going], high[going] = np.where(bit, mid, low[going]), np.where(bit, high[going], mid)
        return self._symbols(low)

    def extract_list(self, first: int, count: int) -> np.ndarray:
        """The multiset of a list's symbols: each tree node is visited once for the whole range, order is lost."""
        if not count:
            return np.empty(0, np.int64)
        # columns: low, high, node's first place and size on its level, the list's first place and number in the node
        open_nodes = np.array([[0, self.meta["sigma"], 0, self.meta["n"], first, count]], np.int64)
        symbols, numbers = [], []
        for depth in range(self.meta["levels"] + 1):
            leaf = open_nodes[:, 1] - open_nodes[:, 0] == 1
            symbols.append(open_nodes[leaf, 0])
            numbers.append(open_nodes[leaf, 5])
            low, high, node, size, at, k = open_nodes[~leaf].T
            if not len(low):
                break
            level = self._level(depth)
            start = level.look(node)[1]
            before, upto, inside = (level.look(node + x)[1] - start for x in (at, at + k, size))
            mid, zeros = (low + high + 1) // 2, size - inside
            left = np.stack([low, mid, node, zeros, at - before, k - (upto - before)], axis=1)
            right = np.stack([mid, high, node + zeros, inside, before, upto - before], axis=1)
            both = np.concatenate([left, right])
            open_nodes = both[both[:, 5] > 0]
        rank, number = np.concatenate(symbols), np.concatenate(numbers)
        order = np.argsort(rank)
        return self._symbols(np.repeat(rank[order], number[order]))


def build(sequence: np.ndarray, sample: int | None = 32) -> Wavelet:
    """sample: blocks between two samples; None stores none."""
    symbols, rank = np.unique(sequence, return_inverse=True)
    n, sigma, largest = len(sequence), len(symbols), int(symbols.max(initial=0)) if len(sequence) else 0
    offset_of, widths, _, _ = _tables()
    arrays: dict[str, np.ndarray] = {}
    total, levels = 0, 0
    listed, vector = sigma * bt.width_of(largest), None
    if largest < listed:  # else a bit for each possible symbol is more than the list of those present
        present = np.zeros(largest + 1, bool)
        present[symbols.astype(np.int64)] = True
        vector = bt.BitVector.of(present)
    if vector is not None and vector.bits() < listed:
        arrays |= vector.store("wt_present")
        total += vector.bits()
    else:
        arrays["wt_symbols"] = bt.pack(symbols, bt.width_of(largest))
        total += listed
    low, high = np.zeros(n, np.int64), np.full(n, max(sigma, 1), np.int64)
    order, rank = np.arange(n), rank.astype(np.int64)
    while n and (high - low > 1).any():
        mid = (low + high + 1) // 2
        bit = (rank[order] >= mid) & (high - low > 1)
        padded = np.zeros(-(-n // BLOCK) * BLOCK, np.int64)
        padded[:n] = bit
        blocks = (padded.reshape(-1, BLOCK) << np.arange(BLOCK)).sum(axis=1)
        kinds = np.bitwise_count(blocks).astype(np.uint8)
        width = widths[kinds]
        stream = np.zeros(int(width.sum()), np.uint8)
        start = np.concatenate(([0], np.cumsum(width)))
        for b in range(int(width.max(initial=0))):
            on = width > b
            stream[start[:-1][on] + b] = (offset_of[blocks[on]] >> b) & 1
        even = np.append(kinds, np.uint8(0))[: len(kinds) + len(kinds) % 2].astype(np.uint8).reshape(-1, 2)
        arrays[f"wt_class{levels}"] = even[:, 0] | even[:, 1] << 4
        packed = np.packbits(stream, bitorder="little")
        arrays[f"wt_offset{levels}"] = packed if len(packed) else np.zeros(1, np.uint8)
        total += 4 * len(blocks) + len(stream)
        if sample:
            ones = np.concatenate(([0], np.cumsum(kinds, dtype=np.int64)))[:-1][::sample]
            arrays[f"wt_ones{levels}"] = bt.pack(ones, bt.width_of(n))
            arrays[f"wt_place{levels}"] = bt.pack(start[:-1][::sample], bt.width_of(8 * len(arrays[f"wt_offset{levels}"])))
            total += len(ones) * (bt.width_of(n) + bt.width_of(8 * len(arrays[f"wt_offset{levels}"])))
        low, high = np.where(bit, mid, low), np.where(~bit & (high - low > 1), mid, high)
        # a node's zeros go before its ones, nodes stay in the order of their symbols
        sort = np.lexsort((np.arange(n), low))
        order, low, high = order[sort], low[sort], high[sort]
        levels += 1
    return Wavelet({"n": n, "sigma": sigma, "levels": levels, "largest": largest, "sample": sample, "bits": total}, arrays)
