"""Every packed form gives back every list, all at once and one by one; bits add up and bounds hold."""

from __future__ import annotations

import time
from itertools import product

import numpy as np
import pytest

from grammargraph.functions import bits as bt
from grammargraph.functions import flat as fl
from grammargraph.functions.flat import Flat
from grammargraph.operators import codecs, measure, wavelet
from grammargraph.operators.codecs import CopyListCodec, GrammarCodec, LzCodec, PlainCodec, VirtualNodeCodec
from grammargraph.plans import variants

ALL = [GrammarCodec(gaps=o == "g", reorder=o == "r", cdict=c, noptrs=p, dictionary=d, coding=w, every=e, k=30) for o, c, p, d, w, e in product(" gr", (False, True), (False, True), ("forest", "pairs"), ("fixed", "wavelet"), (1, 4))]
ALL += [GrammarCodec(kernel="exact"), GrammarCodec(kernel="serial", gaps=True), *(LzCodec(g, p, m) for g, p, m in product((False, True), (False, True), (None, 5)))]
ALL += [PlainCodec(), PlainCodec(True, 60), CopyListCodec(), CopyListCodec(window=3, max_chain=None), VirtualNodeCodec(), VirtualNodeCodec(zeta=3), VirtualNodeCodec(coding="wavelet", noptrs=True), GrammarCodec(gaps=True, cache=3), CopyListCodec(cache=4), CopyListCodec(max_chain=None, cache=1)]


def similar_lists(seed: int) -> list[list[int]]:
    rng = np.random.default_rng(seed)
    base = sorted(set(rng.integers(0, 60, 15).tolist()))
    rows = [sorted({x for x in base if rng.random() < 0.8} | set(rng.integers(0, 60, rng.integers(0, 4)).tolist())) for _ in range(rng.integers(1, 25))]
    return [r if rng.random() > 0.15 else [] for r in rows]


@pytest.mark.parametrize("seed", range(6))
def test_round_trips(seed):
    lists = similar_lists(seed)
    pick = np.random.default_rng(seed).integers(0, len(lists), 5)
    for codec in ALL:
        blob, size, _ = codecs.to_blob(codec, Flat.of(lists))
        meta, arrays = bt.load(blob)
        assert fl.sorted_lists(codec.read(meta, arrays, np.arange(len(lists)))).lists() == lists, codec
        assert fl.sorted_lists(codec.read(meta, arrays, pick)).lists() == [lists[i] for i in pick], codec
        assert all(v >= 0 for v in size.values())


@pytest.mark.parametrize("lists", [[[]], [[], []], [[0]], [[5]], [[1, 2], [1, 2], [1, 2]], [[2**40, 2**41], [2**40, 2**41]]])
def test_edge_cases(lists):
    for codec in ALL:
        if getattr(codec, "coding", "") == "wavelet" and not any(lists):
            continue
        meta, arrays = bt.load(codecs.to_blob(codec, Flat.of(lists))[0])
        assert fl.sorted_lists(codec.read(meta, arrays, np.arange(len(lists)))).lists() == lists, codec


@pytest.mark.parametrize("dense", [True, False])
def test_counted_bits_are_stored_bits(dense):
    """What a codec counts is what its blob holds, but for word ends and the head."""
    rng = np.random.default_rng(11)
    common = [np.unique(rng.integers(0, 3000, 40)) for _ in range(20)]
    lists = [np.unique(np.concatenate((common[rng.integers(20)], rng.integers(0, 3000, 5)))).tolist() for _ in range(1500)]
    nodes = np.arange(1500) if dense else np.cumsum(rng.integers(1, 9, 1500))
    some = [GrammarCodec(gaps=True, noptrs=n, cdict=True, dictionary=d, coding=c, sample=s, every=e) for n, d, c, s, e in ((True, "forest", "fixed", 32, 1), (False, "pairs", "fixed", 32, 1), (False, "forest", "fixed", 32, 4), (True, "forest", "wavelet", 8, 1), (True, "forest", "wavelet", None, 1))]
    some += [LzCodec(True, True), PlainCodec(True, 3000), CopyListCodec(), VirtualNodeCodec(rounds=1), VirtualNodeCodec(rounds=1, zeta=3), VirtualNodeCodec(rounds=1, coding="wavelet", noptrs=True)]
    for codec in some:
        blob, size, meta = codecs.to_blob(codec, Flat.of(lists), nodes)
        held = 8 * sum(a.nbytes for a in bt.load(blob)[1].values())
        assert abs(held - sum(size.values())) <= 0.01 * held + 64 * 3 * len(bt.load(blob)[1]), (codec, held, size)
        assert (codecs.nodes_of(*bt.load(blob)) == nodes).all() and ("ids" in size) != dense


def test_copies_without_limit_and_caches():
    same = Flat.of([[3, 9, 20, 21, 22, 23, 40]] * 3000)
    codec = CopyListCodec(window=1, max_chain=None)
    meta, arrays = bt.load(codecs.to_blob(codec, same)[0])
    assert codec.read(meta, arrays, np.array([2999, 0, 1500])).lists() == same.lists()[:3]
    shifted = Flat.of([[v + 5000, v + 5001, v + 5007] for v in range(200)])
    near, far = (sum(codecs.to_blob(CopyListCodec(), shifted, n)[1].values()) for n in (np.arange(5000, 5200), np.arange(200)))
    assert near < far  # targets are coded relative to the node
    cached = CopyListCodec(max_chain=None, cache=10)
    meta, arrays = bt.load(codecs.to_blob(cached, same)[0])
    assert cached.read(meta, arrays, np.arange(2999, -1, -97)).lists() == same.lists()[:31] and len(arrays["_decoded"]) <= 10
    grammar = GrammarCodec(cache=5, k=1)
    lists = Flat.of(similar_lists(3))
    meta, arrays = bt.load(codecs.to_blob(grammar, lists)[0])
    assert grammar.read(meta, arrays, np.arange(len(lists.sizes))).lists() == lists.lists() and 0 < len(arrays["_kept"][0]) <= 5


def test_rarer_samples_take_less_room_and_more_steps():
    rng = np.random.default_rng(12)
    s = np.minimum(rng.zipf(1.3, 60_000), 5000)
    trees = {x: wavelet.build(s, x) for x in (8, 32, 128, None)}
    stored = {x: sum(a.nbytes for a in w.arrays.values()) for x, w in trees.items()}
    assert sorted(stored.values(), reverse=True) == list(stored.values())
    at, took = rng.integers(0, len(s), 16), {}
    for x, w in trees.items():
        assert (w.access(at) == s[at]).all()
        began = time.perf_counter()
        for _ in range(30):
            w.access(at)
        took[x] = time.perf_counter() - began
    assert took[8] < took[None]


def test_gaps_and_reordering_exclude_each_other():
    with pytest.raises(ValueError):
        GrammarCodec(gaps=True, reorder=True)
    assert len(variants.grid()) == 12 and len(variants.lz_grid()) == 8 and len(variants.evaluated()) == 8


def test_rank_and_select_are_inverse():
    rng = np.random.default_rng(3)
    for n in (1, 63, 64, 511, 512, 513, 4000):
        bits = rng.random(n) < rng.random()
        v = bt.BitVector.of(bits)
        assert (v.rank(np.arange(n)) == np.concatenate(([0], np.cumsum(bits)))[:-1]).all()
        ones = np.flatnonzero(bits)
        assert (v.select(np.arange(len(ones))) == ones).all() and (v.rank(ones) == np.arange(len(ones))).all()


def test_starts_by_bitmaps_of_the_worked_lists():
    sizes = np.array([1, 1, 1, 0, 2, 2])
    arrays, _ = codecs.Starts.encode(sizes, "bitmaps")
    assert bt.BitVector.stored(arrays, "b1", 6).get(np.arange(6)).tolist() == [True, True, True, False, True, True]
    assert bt.BitVector.stored(arrays, "b2", 7).get(np.arange(7)).tolist() == [True, True, True, True, False, True, False]
    meta = {"n": 6, "c": 7}
    first, count = codecs.Starts.ranges(meta, arrays, np.arange(6))
    assert count.tolist() == sizes.tolist() and first[4] == 3
    pointers, _ = codecs.Starts.encode(sizes, "pointers")
    other, same = codecs.Starts.ranges(meta, pointers, np.arange(6))
    assert same.tolist() == sizes.tolist() and (other[sizes > 0] == first[sizes > 0]).all()


def test_wavelet_access_and_lists():
    rng = np.random.default_rng(4)
    for n in (1, 14, 15, 16, 500):
        s = rng.integers(0, rng.integers(1, 200), n)
        w = wavelet.build(s, 8)
        assert (w.access(np.arange(n)) == s).all()
        assert (w.extract_list(n // 3, n // 2) == np.sort(s[n // 3 : n // 3 + n // 2])).all()
        sizes = [wavelet.build(s, x).bits() for x in (8, 32, 128, None)]
        assert sizes == sorted(sizes, reverse=True)


def test_zeta_lengths_match_written_codes():
    for k in (1, 2, 3, 5):
        for x in range(300):
            out = codecs._Writer()
            out.zeta(x, k)
            assert out.length == bt.zeta_length(np.array([x + 1]), k)[0]
            assert codecs._Reader(out.array(), 0).zeta(k) == x
            assert (bt.zeta_pack(np.array([x]), k)[0] == out.array()).all()
        values = np.concatenate((np.arange(500), 2 ** np.arange(40) - 1))
        code, start = bt.zeta_pack(values, k)
        back, after = bt.zeta_unpack(np.append(code, np.zeros(9, np.uint8)), start[:-1], k)
        assert (back[back < 2**30] == values[back < 2**30]).all() and (after[:500] == start[1:501]).all()


def test_entropy_bounds_hold_for_real_codes():
    rng = np.random.default_rng(6)
    for n in (2, 5, 20, 60):
        counts = rng.integers(1, 200, n)
        bound = codecs.bounds(counts)
        assert bound["entropy"] <= measure.huffman_bits(counts.tolist()) <= bound["entropy"] + counts.sum()
        code = int((np.array(measure.hutucker_lengths(counts.tolist())) * counts).sum())
        assert bound["entropy"] <= code <= bound["hutucker_upper"]
        assert measure.huffman_bits(counts.tolist()) <= code


def test_hutucker_is_the_best_ordered_code():
    from functools import cache

    rng = np.random.default_rng(7)
    for n in (2, 3, 5, 8):
        w = rng.integers(1, 30, n).tolist()

        @cache
        def least(i, j, w=tuple(w)):
            return 0 if j - i == 1 else sum(w[i:j]) + min(least(i, m) + least(m, j) for m in range(i + 1, j))

        depth = measure.hutucker_lengths(w)
        assert sum(d * x for d, x in zip(depth, w)) == least(0, n)
        assert abs(sum(2.0**-d for d in depth) - 1) < 1e-12


def test_forest_halves_rules_that_are_used_once():
    lists = [list(range(20, 36))] * 2
    packed = codecs.to_blob(GrammarCodec(kernel="exact"), Flat.of(lists))[2]
    assert packed["c"] == 2 and codecs.integers_kept(packed)["packed"] == 2 + 16 and codecs.integers_kept(packed)["plain"] == 2 + 2 * 15
