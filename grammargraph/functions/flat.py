"""Lists as two arrays - values and offsets - and the vector steps that grammar passes are made of."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa


@dataclass
class Flat:
    """List i is values[offsets[i]:offsets[i + 1]]."""

    values: np.ndarray
    offsets: np.ndarray

    @classmethod
    def of(cls, lists: list) -> Flat:
        sizes = np.array([len(x) for x in lists], np.int64)
        values = np.concatenate([np.asarray(x, np.int64) for x in lists]) if sizes.sum() else np.empty(0, np.int64)
        return cls(values.astype(np.int64), np.concatenate(([0], np.cumsum(sizes))))

    @classmethod
    def from_arrow(cls, column: pa.Array) -> Flat:
        offsets = column.offsets.to_numpy()
        values = column.values.to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]]
        return cls(values.astype(np.int64), (offsets - offsets[0]).astype(np.int64))

    def to_arrow(self) -> pa.Array:
        return pa.ListArray.from_arrays(pa.array(self.offsets, pa.int32()), pa.array(self.values, pa.int64()))

    def lists(self) -> list[list[int]]:
        return [x.tolist() for x in np.split(self.values, self.offsets[1:-1])] if len(self.offsets) > 1 else []

    @property
    def sizes(self) -> np.ndarray:
        return np.diff(self.offsets)


def inside(flat: Flat) -> np.ndarray:
    """Positions i whose right neighbour i + 1 is in the same list."""
    ok = np.ones(len(flat.values), bool)
    ends = flat.offsets[1:][flat.sizes > 0] - 1
    ok[ends] = False
    return np.flatnonzero(ok)


def every_second(hits: np.ndarray) -> np.ndarray:
    """Of each run of consecutive positions the 1st, 3rd, 5th...: what a left-to-right scan that jumps two takes."""
    if not len(hits):
        return hits
    first = np.concatenate(([True], np.diff(hits) > 1))
    run = np.maximum.accumulate(np.where(first, np.arange(len(hits)), 0))
    return hits[(np.arange(len(hits)) - run) % 2 == 0]


def pair_counts(flat: Flat, raw: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(left, right, count) of the adjacent pairs. Pairs of equal symbols count without overlap unless raw."""
    at = inside(flat)
    if not len(at):
        none = np.empty(0, np.int64)
        return none, none, none
    a, b = flat.values[at], flat.values[at + 1]
    if not raw:
        same = a == b
        kept = np.ones(len(at), bool)
        equal = at[same]
        kept[same] = np.isin(equal, _every_second_equal(flat, equal))
        at, a, b = at[kept], a[kept], b[kept]
    if a.min() >= 0 and max(a.max(), b.max()) < 1 << 32:
        keys, count = np.unique((a.astype(np.uint64) << np.uint64(32)) | b.astype(np.uint64), return_counts=True)
        return (keys >> np.uint64(32)).astype(np.int64), (keys & np.uint64(0xFFFFFFFF)).astype(np.int64), count
    symbols, codes = np.unique(np.concatenate((a, b)), return_inverse=True)
    keys, count = np.unique(codes[: len(a)] * len(symbols) + codes[len(a) :], return_counts=True)
    return symbols[keys // len(symbols)], symbols[keys % len(symbols)], count


def _every_second_equal(flat: Flat, at: np.ndarray) -> np.ndarray:
    """every_second, where a run of positions also has to stay on one symbol."""
    if not len(at):
        return at
    first = np.concatenate(([True], (np.diff(at) > 1) | (np.diff(flat.values[at]) != 0)))
    run = np.maximum.accumulate(np.where(first, np.arange(len(at)), 0))
    return at[(np.arange(len(at)) - run) % 2 == 0]


def best(left: np.ndarray, right: np.ndarray, count: np.ndarray, k: int, min_uses: int) -> np.ndarray:
    """Indices of the k most frequent pairs; ties by smaller left, then smaller right."""
    enough = np.flatnonzero(count >= min_uses)
    order = np.lexsort((right[enough], left[enough], -count[enough]))
    return enough[order[:k]]


def pair_index(left: np.ndarray, right: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Which of the distinct pairs (left, right) each pair (a, b) is, -1 for none of them."""
    if not len(left) or not len(a):
        return np.full(len(a), -1, np.int64)
    symbols = np.unique(np.concatenate((left, right)))
    code = [np.minimum(np.searchsorted(symbols, x), len(symbols) - 1) for x in (a, b)]
    known = (symbols[code[0]] == a) & (symbols[code[1]] == b)
    keys = np.searchsorted(symbols, left) * len(symbols) + np.searchsorted(symbols, right)
    order = np.argsort(keys)
    mine = code[0] * len(symbols) + code[1]
    place = np.minimum(np.searchsorted(keys[order], mine), len(keys) - 1)
    return np.where(known & (keys[order][place] == mine), order[place], -1)


def takes(flat: Flat, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions that a simultaneous left-to-right replacement of the pairs takes, and the pair of each."""
    at = inside(flat)
    if not len(at) or not len(left):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    index = pair_index(left, right, flat.values[at], flat.values[at + 1])
    hit = index >= 0
    pair = np.full(len(flat.values), -1, np.int64)
    pair[at[hit]] = index[hit]
    taken = every_second(at[hit])
    return taken, pair[taken]


def replaced(flat: Flat, at: np.ndarray, symbols: np.ndarray) -> Flat:
    """The pair at each position becomes one symbol."""
    values, keep = flat.values.copy(), np.ones(len(flat.values), bool)
    values[at] = symbols
    keep[at + 1] = False
    return Flat(values[keep], np.concatenate(([0], np.cumsum(keep)))[flat.offsets])


def sorted_lists(flat: Flat) -> Flat:
    """Each list in rising order."""
    owner = np.repeat(np.arange(len(flat.offsets) - 1), flat.sizes)
    return Flat(flat.values[np.lexsort((flat.values, owner))], flat.offsets)


def gaps(flat: Flat) -> Flat:
    """First value, then differences."""
    values = flat.values.copy()
    values[1:] -= flat.values[:-1]
    starts = flat.offsets[:-1][flat.sizes > 0]
    values[starts] = flat.values[starts]
    return Flat(values, flat.offsets)


def ungaps(flat: Flat) -> Flat:
    total = np.concatenate(([0], np.cumsum(flat.values)))
    return Flat(total[1:] - np.repeat(total[flat.offsets[:-1]], flat.sizes), flat.offsets)


def expand(flat: Flat, first: int, left: np.ndarray, right: np.ndarray) -> Flat:
    """Replace nonterminals first + i by left[i] right[i] until none is left. All positions advance together."""
    while True:
        rule = flat.values >= first
        if not rule.any():
            return flat
        at = flat.values[rule] - first
        grown = np.where(rule, 2, 1)
        start = np.concatenate(([0], np.cumsum(grown)))
        values = np.empty(start[-1], np.int64)
        values[start[:-1]] = flat.values
        values[start[:-1][rule]], values[start[:-1][rule] + 1] = left[at], right[at]
        flat = Flat(values, start[flat.offsets])
