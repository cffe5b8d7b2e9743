"""What the findings of round 2 asked for: the same results by ways that larger tables can take."""

from __future__ import annotations

import threading
import time

import numpy as np

from grammargraph.functions import bits
from grammargraph.functions.flat import Flat
from grammargraph.operators import codecs, compress, kernels, measure, pieces, traverse
from grammargraph.plans import catalog, measures  # noqa: F401

from .conftest import SF


def plan_of(frame):
    return frame._jdf.queryExecution().executedPlan().toString()


def test_symbol_lengths_are_summed_where_the_lists_lie(spark):
    """no symbol becomes a row, none is shuffled."""
    plan = plan_of(catalog.QUERIES["symbols_expand_g2"](spark, SF))
    assert not any(word in plan for word in ("Exchange", "Generate", "Join"))


def test_an_ordered_code_takes_a_step_a_symbol():
    """ten times the symbols take about ten times as long, not a hundred."""
    weights, took = [(i * 7919) % 61 + 1 for i in range(200_000)], []
    for n in (20_000, 200_000):
        began = time.perf_counter()
        depths = measure.hutucker_lengths(weights[:n])
        took.append(time.perf_counter() - began)
        assert len(depths) == n and sum(2.0**-x for x in depths) == 1
    assert took[1] < 30 * took[0]


def test_the_two_runs_of_the_pass_log_go_side_by_side(spark, monkeypatch):
    """each run waits for the other one to begin; the rows are those of one run after the other."""
    alone = [compress.compress(catalog.adjacency(spark, SF, "g2"), k=k, gaps=True).log for k in (1000, 10_000)]
    both, run = threading.Barrier(2, timeout=60), compress.compress

    def met(*a, **how):
        both.wait()
        return run(*a, **how)

    monkeypatch.setattr(compress, "compress", met)
    got = sorted((r["k"], r["pass"], r["planned"], r["done"], r["after"]) for r in measures.pass_log_g2(spark, SF).collect())
    assert got == [(k, x["pass"], x["planned"], x["done"], x["after"]) for k, log in zip((1000, 10_000), alone) for x in log]


def test_searches_walk_numbered_nodes_in_the_same_order(spark, monkeypatch):
    """orders and parents are those of the walk by name, hubs in several rows and rising ids included; nothing is decoded twice."""
    reads = []

    class Counted(codecs.PlainCodec):
        def read(self, head, arrays, want):
            reads.append(len(want))
            return super().read(head, arrays, want)

    made = [codecs.to_blob(codecs.PlainCodec(), Flat.of(x), np.array(v)) for v, x in (([1, 4], [[4, 9], [9]]), ([9, 9], [[1, 2], [8]]))]
    opened = [(v, codecs.nodes_of(*bits.load(blob)), *bits.load(blob)) for v, (blob, _, _) in zip((1, 9), made)]
    for breadth, want in ((False, [1, 4, 9, 2, 8]), (True, [1, 4, 9, 2, 8])):
        order, _, names = traverse._ordered(Counted(), opened, breadth)
        assert names[order].tolist() == want
    assert reads == [2, 2, 2, 2]
    rng = np.random.default_rng(3)
    edges = [(int(a) * 10**10, int(b) * 10**10) for a, b in rng.integers(0, 60, (150, 2))] + [(7, 10**10), (7, 3), (5, 5)]
    built = [(v, sorted({b for a, b in edges if a == v})) for v in sorted({a for a, _ in edges})]
    rows = [(v, part) for v, x in built for part in (x[:2], x[2:]) if part]  # every longer list has two rows
    frame = spark.createDataFrame(rows, "node long, syms array<long>")
    for codec in (codecs.PlainCodec(), codecs.GrammarCodec(reorder=True)):
        packed = pieces.pack(frame, codec, pieces.cut(spark.createDataFrame(built, "node long, syms array<long>"), 20))
        for breadth in (False, True):
            ways = []
            for most in (400_000_000, 0):
                monkeypatch.setattr(traverse, "DECODED", most)
                ways.append(sorted(map(tuple, traverse.search(packed, breadth).select("number", "node", "parent").collect())))
            assert ways[0] == ways[1] and len(ways[0]) == len({v for e in edges for v in e})


def _walked_table(lists, slots, start):
    """Counters as they fill up, pair by pair: (counts, list that found no place)."""
    counts, full_at = {}, None
    for n in [*range(start, len(lists)), *range(start)]:
        for pair in zip(lists[n], lists[n][1:]):
            if pair in counts or len(counts) < slots:
                counts[pair] = counts.get(pair, 0) + 1
            elif full_at is None:
                full_at = n
    return counts, full_at


def test_a_bounded_table_is_counted_by_sorting():
    """the same counters and the same restart as pair by pair, at any start; passes read back."""
    rng = np.random.default_rng(1)
    lists = [rng.integers(0, 9, n).tolist() for n in rng.integers(0, 30, 40)]
    for start in (0, 17):
        for slots in (0, 5, 40, 1000):
            text = kernels._turned(Flat.of(lists), start)
            pairs, count, _, full_at = kernels._table_counts(text, slots)
            want, full = _walked_table(lists, slots, start)
            assert {(p >> 32, p & 0xFFFFFFFF): c for p, c in zip(pairs.tolist(), count.tolist())} == want
            assert (None if full_at is None else (full_at + start) % len(lists)) == full
    made = kernels.serial_grammar(Flat.of(lists), 5, 0.1)
    assert made.expanded().lists() == lists and len(made.log) > 1


def test_the_graphs_of_both_sweeps_go_at_once(spark, monkeypatch):
    """each graph waits for the other two to begin."""
    run = measures.side_by_side
    for sweep, rows in ((measures.sweep_memory, 15), (measures.sweep_k_g2, 13)):
        all_three = threading.Barrier(3, timeout=60)

        def met(*a, all_three=all_three):
            all_three.wait()
            return run(*a)

        monkeypatch.setattr(measures, "side_by_side", met)
        got = sweep(spark, SF).collect()
        assert len(got) == rows and all(r["lossless"] for r in got)


def test_graphs_and_runs_of_the_total_go_at_once(spark, monkeypatch):
    """the two runs of both graphs wait for each other to begin."""
    all_four = threading.Barrier(4, timeout=60)

    def meeting(run):
        def met(*a, **how):
            all_four.wait()
            return run(*a, **how)

        return met

    monkeypatch.setattr(compress, "compress", meeting(compress.compress))
    monkeypatch.setattr(pieces, "pack", meeting(pieces.pack))
    assert [r["graph"] for r in measures.hutucker_total(spark, SF).collect()] == ["g2", "g5"]
