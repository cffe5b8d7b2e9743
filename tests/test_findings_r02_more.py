"""The findings of round 2 that were left open then."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from grammargraph.operators import compress, kernels
from grammargraph.operators.scratch import Passes
from grammargraph.plans import catalog
from grammargraph.sources import graphs

from .conftest import SF


@pytest.mark.parametrize("sent", [4_000_000, 3])
def test_token_lists_are_one_a_text_and_rules_come_as_columns(spark, monkeypatch, tmp_path, sent):
    """rows that share an id, or have none, keep their own positions; no rule is a row on the driver."""
    given = spark.read.parquet(f"{SF}/documents.parquet")
    odd = [(7, " A b\tß a "), (7, "b b b"), (None, "b a b"), (None, "b a c"), (9, " "), (10, None)]
    more = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in odd], given.schema)
    given.limit(30).unionByName(more).write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(graphs, "SENT_NAMES", sent)
    key = lambda r: tuple((x is None, x or 0) for x in r)
    with duckdb.connect() as duck:
        duck.sql(f"create view documents as from '{tmp_path}/documents.parquet/*.parquet'")
        for name in ("tokens_q1", "roundtrip_tokens_q1"):
            frame = catalog.QUERIES[name](spark, str(tmp_path))
            assert sorted(map(tuple, frame.collect()), key=key) == sorted(duck.sql(catalog.ORACLE_SQL[name]).fetchall(), key=key)
    made = compress.compress(graphs.q1(spark, str(tmp_path)), k=50)
    with monkeypatch.context() as m:
        m.setattr(type(made.rules), "collect", None)
        read = compress.expand(made)
    assert read.count() == graphs.q1(spark, str(tmp_path)).count()


def test_pairs_are_ordered_by_sorting_packed_values():
    """the order of a stable argsort, for narrow and for wide codes."""
    rng = np.random.default_rng(5)
    for most in (3, 1000, (1 << 31) - 1):
        a, b = rng.integers(0, most, (2, 5000)).astype(np.int32)
        order, key = kernels._pair_order(a, b)
        want = (a.astype(np.int64) << 32) | b
        assert (order == np.argsort(want, kind="stable")).all() and (key == np.sort(want)).all()
    for values in ([], [5], [-3, 7, 7], [0, 9, 4, 9], [10**12, 1, 1]):
        got, want = kernels._coded(np.array(values, np.int64)), np.unique(np.array(values, np.int64), return_inverse=True)
        assert got[0].tolist() == want[0].tolist() and got[1].tolist() == want[1].tolist()


@pytest.mark.parametrize("k,most", [(1000, 50_000_000), (30, 50_000_000), (30, 40_000), (1, 50_000)])
def test_tables_of_passes_are_written_without_a_job_a_pass(spark, monkeypatch, k, most):
    """the same passes, and in one job for many passes the same lists and counts that their own jobs would write."""
    frame = catalog.adjacency(spark, SF, "g5")
    how = {"k": k, "gaps": True, "max_passes": 40 if k == 1 else None}
    apart = compress.compress(frame, task_symbols=0, **how)
    monkeypatch.setattr(compress, "_counts", None)  # what a pass of its own would call
    monkeypatch.setattr(compress, "WRITTEN_SYMBOLS", most)
    keep, seen = Passes.keep_each, {}

    def watched(self, turns, df):
        out = keep(self, turns, df)
        for t in turns:
            rows = spark.read.schema(df.drop("pass").schema).parquet(f"{self._together(turns)}/pass={t}")
            lists = rows.where("a is null").agg(F.count("*"), F.sum(F.size("syms")))
            seen[t] = tuple(lists.first()), sorted(map(tuple, rows.where("a is null").select("node", "syms").collect())), rows.where("a is not null").count()
        return out

    monkeypatch.setattr(Passes, "keep_each", watched)
    made = compress.compress(frame, measured=True, **how)
    columns = ("pass", "planned", "done", "before", "after")
    assert [[x[c] for c in columns] for x in made.log] == [[x[c] for c in columns] for x in apart.log] and len(made.log) > 1
    assert sorted(map(tuple, made.rules.collect())) == sorted(map(tuple, apart.rules.collect()))
    assert [seen[x["pass"]][0][1] for x in made.log] == [x["after"] for x in made.log]
    assert seen[len(made.log)][1] == sorted(map(tuple, apart.cseq.collect()))
    assert all(n[2] >= 1 for n in seen.values()) and all(x["bytes"] > 0 for x in made.log)
