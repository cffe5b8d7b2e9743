"""What the findings of round 3 asked for: whole jobs, also where a table takes several pieces."""

from __future__ import annotations

import numpy as np
import pytest

from grammargraph.functions import flat as fl
from grammargraph.functions.flat import Flat
from grammargraph.operators import kernels, pieces
from grammargraph.operators.codecs import GrammarCodec, PlainCodec
from grammargraph.plans import catalog, measures

from .conftest import SF


def test_the_total_counts_all_pieces(spark, monkeypatch):
    """lists that take several pieces are all counted, and the dictionary stays that of the one grammar over all rows."""
    whole = {r["graph"]: r for r in measures.hutucker_total(spark, SF).collect()}
    monkeypatch.setattr(pieces, "TASK_BYTES", 60 * pieces.KERNEL_BYTES)
    for r in measures.hutucker_total(spark, SF).collect():
        blobs = pieces.pack(catalog.adjacency(spark, SF, r["graph"]), GrammarCodec(gaps=True, cdict=True, noptrs=True, k=1000)).blobs.collect()
        assert len(blobs) > 1
        assert r["original_bpe"] == sum(sum(b["bits"].values()) for b in blobs) / sum(b["edges"] for b in blobs)
        names = ("huffman_lower", "hutucker_lower", "hutucker_upper", "bitmaps_bpe", "pointers_bpe")
        assert [r[n] for n in names] == pytest.approx([whole[r["graph"]][n] for n in names])


def test_the_sweep_of_k_takes_all_lists_as_one_grammar(spark, monkeypatch):
    """figures do not depend on where side_by_side would cut, and the lists are read as well as built."""
    asked = ("variant", "bpe", "passes", "rules", "lossless")
    whole = sorted(map(tuple, measures.sweep_k(spark, SF).select(*asked).collect()))
    monkeypatch.setattr(measures, "SIDE_EDGES", 40)
    got = measures.sweep_k(spark, SF)
    assert sorted(map(tuple, got.select(*asked).collect())) == whole
    assert all(r["read_seconds"] > 0 and r["lossless"] for r in got.collect())
    cut = measures.side_by_side(catalog.adjacency(spark, SF, "g5"), measures._swept((10,), False), False).where("variant = 'k=10'").first()
    assert cut["bpe"] != next(x[1] for x in whole if x[0] == "k=10") and cut["lossless"]


def test_lists_that_are_not_read_back_are_noticed(spark):
    """the comparison of arrays finds a wrong symbol and a wrong length, and takes reordered lists."""

    class Wrong(PlainCodec):
        def __init__(self, how):
            object.__setattr__(self, "compact", False)
            object.__setattr__(self, "ids", None)
            object.__setattr__(self, "how", how)

        def read(self, meta, arrays, at):
            out = super().read(meta, arrays, at)
            if self.how == "symbol":
                out.values[-1] += 1
            elif self.how == "length":
                out.offsets[1] -= 1
            elif self.how == "turned":
                out.values[:2] = out.values[1::-1].copy()
            return out

    frame = spark.createDataFrame([(1, [3, 7, 9]), (2, []), (5, [4])], "node long, syms array<long>")
    got = measures.side_by_side(frame, {h: Wrong(h) for h in ("", "symbol", "length", "turned")}, True, True)
    assert {r["variant"]: r["lossless"] for r in got.collect()} == {"": True, "symbol": False, "length": False, "turned": True}


def test_a_bounded_table_goes_on_past_pairs_that_do_not_repeat():
    """a table filled by pairs that never repeat, or a plan without a worthy pair, is no end; nothing that repeats is left."""
    unique, many = list(range(1000, 1400)), [[1, 2, 3, 4, 5]] * 30
    for lists, k in (([unique, *many], 10_000), ([unique + [1, 2, 3] * 20], 10_000), ([[5, 5, 5], [6, 6, 6], *many], 1)):
        made = kernels.serial_grammar(Flat.of(lists), k, 0.01)
        assert len(made.left) and made.expanded().lists() == lists
        assert fl.pair_counts(made.seqs)[2].max(initial=0) < 2
    rng = np.random.default_rng(2)
    for _ in range(60):
        lists = [rng.integers(0, rng.choice([2, 9, 40]), n).tolist() for n in rng.integers(0, 30, 20)]
        made = kernels.serial_grammar(Flat.of(lists), int(rng.choice([1, 5, 100])), 0.01)
        assert made.expanded().lists() == lists and fl.pair_counts(made.seqs)[2].max(initial=0) < 2


def test_the_sweep_of_memory_takes_all_lists_as_one_grammar(spark, monkeypatch):
    """figures do not depend on where side_by_side would cut, and the lists are read as well as built."""
    asked = ("graph", "variant", "bpe", "passes", "lossless")
    whole = sorted(map(tuple, measures.sweep_memory(spark, SF).select(*asked).collect()))
    monkeypatch.setattr(measures, "SIDE_EDGES", 40)
    rows = measures.sweep_memory(spark, SF).collect()
    assert sorted(tuple(r[c] for c in asked) for r in rows) == whole
    assert all(r["read_seconds"] > 0 and r["lossless"] for r in rows)
