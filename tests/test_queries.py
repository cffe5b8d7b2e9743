"""Registered queries against their SQL on the smallest tables, plans, and behaviour of sweeps."""

from __future__ import annotations

import math

import pytest
from pyspark.sql import functions as F

from grammargraph.operators import compress, ids, lists, pieces, traverse
from grammargraph.plans import catalog, measures, relational  # noqa: F401
from grammargraph.sources import graphs, store

from .conftest import SF


def same(x, y):
    return x == y or isinstance(x, float) and isinstance(y, float) and math.isclose(x, y, rel_tol=1e-9)


@pytest.mark.parametrize("name", sorted(catalog.ORACLE_SQL))
def test_query_matches_its_sql(spark, duck, name):
    made = catalog.QUERIES[name](spark, SF)
    columns = sorted(made.columns)
    rel = duck.sql(catalog.ORACLE_SQL[name])
    assert sorted(rel.columns) == columns
    key = lambda r: tuple((x is None, str(x)) for x in r)
    got = sorted((tuple(r[c] for c in columns) for r in made.collect()), key=key)
    want = sorted((tuple(r[rel.columns.index(c)] for c in columns) for r in rel.fetchall()), key=key)
    assert len(got) == len(want) and all(same(x, y) for a, b in zip(got, want) for x, y in zip(a, b))


def edge_set(df):
    return sorted(map(tuple, df.select("src", "dst").collect()))


def test_entry_and_catalogue(spark):
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() > 0


def test_pass_counts_fall_and_text_shrinks(spark):
    made = compress.compress(catalog.adjacency(spark, SF, "g2"), k=50, gaps=True, max_passes=5)
    assert all(x["done"] <= x["planned"] and x["after"] < x["before"] for x in made.log)
    assert made.rules.count() == sum(x["done"] for x in made.log)
    assert made.rules.where("uses < 2").isEmpty()


def test_small_k_takes_more_passes_and_packs_no_worse(spark):
    rows = {r["variant"]: r for r in measures.sweep_k(spark, SF).collect()}
    assert all(r["lossless"] for r in rows.values())
    assert rows["exact"]["passes"] >= rows["k=10"]["passes"] >= rows["k=100"]["passes"] >= rows["k=10000"]["passes"]
    assert rows["exact"]["bpe"] <= rows["k=10000"]["bpe"] * 1.02


def test_variant_orderings(spark):
    rows = {(r["graph"], r["variant"]): r for r in measures.variants_space(spark, SF).collect()}
    for g in ("g2", "g5"):
        assert rows[g, "gaps_cdict"]["bits"] <= rows[g, "gaps"]["bits"]
        assert rows[g, "gaps"]["packed_integers"] <= rows[g, "gaps"]["plain_integers"]
        assert all(r["lossless"] for r in rows.values())
        assert rows[g, "gaps"]["sequence_bits"] + rows[g, "gaps"]["dictionary_bits"] + rows[g, "gaps"]["starts_bits"] == rows[g, "gaps"]["bits"]


def test_dictionary_cap_moves_bits_from_memory_to_disk(spark):
    every = sorted(measures.tradeoff_dictionary(spark, SF).collect(), key=lambda r: r["rules"])
    for g in ("g2", "g6"):
        rows = [r for r in every if r["graph"] == g]
        assert len(rows) == 5 and [r["disk_bpe"] for r in rows] == sorted((r["disk_bpe"] for r in rows), reverse=True)


def test_wavelet_space_falls_with_sampling(spark):
    rows = {r["variant"]: r["bpe"] for r in measures.wavelet_space(spark, SF).collect()}
    assert rows["sample=8"] >= rows["sample=32"] >= rows["sample=128"] >= rows["sample=none"]


def test_dfs_is_a_preorder(spark):
    edges = set(edge_set(graphs.g5(spark, SF)))
    order = sorted(catalog.dfs_g5(spark, SF).collect(), key=lambda r: r["number"])
    assert [r["number"] for r in order] == list(range(len(order))) and len({r["node"] for r in order}) == len(order)
    assert all(r["parent"] is None or (r["parent"], r["node"]) in edges for r in order)


def test_pieces_of_the_worked_lists(spark):
    f4 = [[2, 4, 5], [2, 4, 5], [3], [], [2, 4, 5, 6], [4, 5, 6]]
    frame = spark.createDataFrame([(i + 1, r) for i, r in enumerate(f4)], "node long, syms array<long>")
    cut = sorted(map(tuple, pieces.cut(frame, 6, "greedy").collect()))
    assert [c[1] for c in cut] == [1, 3, 6] and [c[3] for c in cut] == [6, 5, 3]
    assert {r["node"]: r["piece"] for r in pieces.locate(frame.select("node"), pieces.cut(frame, 6)).collect()} == {1: 0, 2: 0, 3: 1, 4: 1, 5: 1, 6: 2}


def test_saved_graph_is_read_back_by_loader_and_source(spark, tmp_path):
    packed = catalog._pack(spark, SF, "g1", catalog.CODECS["gaps_cdict_noptrs"], 2000)
    store.save(packed, str(tmp_path))
    want = edge_set(graphs.g1(spark, SF))
    assert edge_set(store.edges_of(spark, str(tmp_path))) == want
    store.register(spark)
    some = spark.read.format("grammargraph").option("nodes", "1,2,3").load(str(tmp_path))
    assert edge_set(some) == [e for e in want if e[0] in (1, 2, 3)]


def test_sql_surface(spark):
    from grammargraph.functions import sql

    packed = catalog._pack(spark, SF, "g5", catalog.CODECS["gaps"])
    sql.register(spark, packed)
    node = spark.sql("select min(src) as n from gg_edges").first()["n"]
    want = sorted(r[0] for r in spark.sql(f"select dst from gg_edges where src = {node}").collect())
    assert sorted(r[0] for r in spark.sql(f"select * from gg_neighbors({node})").collect()) == want
    assert spark.sql("select gg_unpack_bits(gg_pack_bits(array(4L, 5L, 8L), 4), 4, 3) as x").first()["x"] == [4, 5, 8]
    assert [r[0] for r in spark.sql(f"select gg_has_edge(src, dst) from values ({node}L, {want[0]}L), ({node}L, 999999L), (-5L, 1L) t(src, dst)").collect()] == [True, False, False]
    assert spark.sql("select gg_ungap(gg_gap(array(4L, 5L, 8L))) as x").first()["x"] == [4, 5, 8]


def test_pair_counting_plan_sums_before_its_only_exchange(spark):
    plan = compress.count_pairs(catalog.adjacency(spark, SF, "g2"))._jdf.queryExecution().executedPlan().toString()
    assert "partial_sum" in plan and "SinglePartition" not in plan
    scan = graphs.g2(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_partkey:bigint,l_suppkey:bigint>" in scan


def test_nulls_empty_and_repeated_edges(spark):
    frame = spark.createDataFrame([(1, 2), (1, 2), (None, 3), (4, None)], "src long, dst long")
    assert [tuple(r) for r in lists.build(frame).collect()] == [(1, [2])]
    none = spark.createDataFrame([], "src long, dst long")
    assert lists.build(none).count() == 0
    assert compress.expand(compress.compress(lists.build(none))).count() == 0
    assert traverse.wcc(none).count() == 0 and traverse.scc(none).count() == 0


def test_components_and_ids(spark):
    frame = spark.createDataFrame([(5, 4), (4, 3), (3, 9), (20, 21), (7, 7)], "src long, dst long")
    assert {tuple(r) for r in traverse.wcc(frame).collect()} == {(5, 3), (4, 3), (3, 3), (9, 3), (20, 20), (21, 20), (7, 7)}
    keys = spark.createDataFrame([("b",), ("a",), (None,), ("a",), ("c",)], "key string")
    assert {tuple(r) for r in ids.lexicographic(keys, base=1).collect()} == {("a", 1), ("b", 2), ("c", 3)}
    chain = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(3, 1)], "src long, dst long")
    assert {tuple(r) for r in traverse.scc(chain).where("node between 1 and 4").collect()} == {(1, 1), (2, 1), (3, 1), (4, 4)}
    assert traverse.wcc(chain).where(F.col("component") != 0).isEmpty()


def test_streamed_batches_append_and_compact(spark, tmp_path):
    from grammargraph.streaming import edges as streams

    codec = catalog.CODECS["gaps_cdict_noptrs"]
    write = streams.append_pieces(codec, str(tmp_path))
    write(spark.createDataFrame([(1, 2), (1, 3), (2, 3)], "src long, dst long"), 0)
    write(spark.createDataFrame([(1, 3), (1, 4), (5, 1)], "src long, dst long"), 1)
    write(spark.createDataFrame([(1, 3), (1, 4), (5, 1)], "src long, dst long"), 1)
    want = [(1, 2), (1, 3), (1, 4), (2, 3), (5, 1)]
    assert edge_set(streams.read_appended(spark, str(tmp_path), codec)) == want
    assert edge_set(pieces.edges(streams.compact(spark, str(tmp_path), codec, 3))) == want


def test_shared_rules_and_communities(spark):
    from grammargraph.operators import communities

    two = [(a, b) for a in range(10) for b in range(10) if a != b] + [(a, b) for a in range(10, 20) for b in range(10, 20) if a != b] + [(0, 10)]
    frame = spark.createDataFrame([(2 * a % 19, 2 * b % 19) for a, b in two], "src long, dst long").distinct()
    groups = {r["node"]: r["label"] for r in communities.labels(frame).collect()}
    assert len(set(groups.values())) <= 3
    order = {r["node"]: r["id"] for r in communities.order(frame).collect()}
    assert sorted(order.values()) == list(range(len(order)))


def test_budget_stays_within_broadcasts():
    from grammargraph.plans import budget

    for m in (10**6, 10**9, 6_250_000_000_000):
        plan = budget.plan(m)
        assert plan.pieces * plan.piece_edges >= m and plan.max_rules * budget.RULE_BYTES <= 256 << 20 and plan.offsets_bytes < 64 << 20
    assert compress.rules_within(1000, 255) == 62


def test_the_largest_symbol_may_be_zero(spark):
    frame = spark.createDataFrame([(1, [0, 0, 0, 0]), (2, [0, 0]), (3, [])], "node long, syms array<long>")
    for k in (1, 10):
        made = compress.compress(frame, k=k)
        assert made.first == 1 and sorted(map(tuple, compress.expand(made).collect())) == [(1, [0, 0, 0, 0]), (2, [0, 0]), (3, [])]


def test_passes_resume_stop_at_memory_and_leave_one_table(spark, tmp_path):
    rows = [(i, sorted({(i % 7) + j * (1 + i % 3) for j in range(12)})) for i in range(40)]
    frame = spark.createDataFrame(rows, "node long, syms array<long>")
    whole = compress.compress(frame, k=30)
    compress.compress(frame, k=30, max_passes=2, store=str(tmp_path))
    assert sorted(p.name for p in tmp_path.iterdir() if p.name.startswith("pass-")) == ["pass-00002"]
    again = compress.compress(frame, k=30, store=str(tmp_path))
    assert sorted(map(tuple, again.rules.collect())) == sorted(map(tuple, whole.rules.collect())) and len(again.log) == len(whole.log) > 2
    assert sorted(map(tuple, compress.expand(again).collect())) == rows
    assert all(x["bytes"] > 0 for x in again.log)
    small = compress.compress(frame, k=30, ram_bits=200)
    n = small.rules.count()
    assert 0 < n < whole.rules.count() and 2 * n * (small.first + n).bit_length() <= 200


def test_rules_beyond_a_broadcast_are_joined(spark, monkeypatch):
    rows = [(1, [1, 2, 3, 4, 5]), (2, [1, 2, 4, 5]), (3, [])]
    frame = spark.createDataFrame(rows, "node long, syms array<long>")
    for gaps in (False, True):
        made = compress.compress(frame, k=1, gaps=gaps)
        monkeypatch.setattr(compress, "SENT_RULES", 0)
        joined = sorted(map(tuple, compress.expand(made).collect()))
        monkeypatch.undo()
        assert joined == sorted(map(tuple, compress.expand(made).collect())) == rows


def test_lookups_move_no_pieces(spark, monkeypatch):
    packed = catalog._pack(spark, SF, "g1", catalog.CODECS["gaps_cdict_noptrs"], 300)
    asked = spark.range(40).selectExpr("id * 3 as node")
    few = pieces.neighbors(packed, asked)
    plan = few._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "MapInArrow" in plan
    want = sorted(map(tuple, few.collect()))
    assert want == [(a, b) for a, b in edge_set(graphs.g1(spark, SF)) if a % 3 == 0 and a < 120]
    monkeypatch.setattr(pieces, "ASKED", 5)
    assert sorted(map(tuple, pieces.neighbors(packed, asked).collect())) == want
    assert pieces.neighbors(packed, asked.where("node < 0")).count() == 0


def test_cuts_do_not_change_silently(spark, monkeypatch):
    built = catalog.adjacency(spark, SF, "g5")
    monkeypatch.setattr(pieces, "GREEDY_NODES", 3)
    with pytest.raises(ValueError):
        pieces.cut(built, 100)
    monkeypatch.setattr(pieces, "TASK_BYTES", 80 * 60)
    packed = pieces.pack(built, catalog.CODECS["gaps"])
    assert packed.blobs.count() > 1 and edge_set(pieces.edges(packed)) == edge_set(graphs.g5(spark, SF))


def test_breadth_first_search_of_the_whole_graph(spark):
    packed = catalog._pack(spark, SF, "g5", catalog.CODECS["gaps"], 200)
    edges = set(edge_set(graphs.g5(spark, SF)))
    order = sorted(traverse.search(packed, breadth=True).collect(), key=lambda r: r["number"])
    place = {r["node"]: r["number"] for r in order}
    assert len(place) == len(order) and {x for e in edges for x in e} == set(place)
    assert all(r["parent"] is None or (r["parent"], r["node"]) in edges and place[r["parent"]] < r["number"] for r in order)
    parents = [place[r["parent"]] if r["parent"] is not None else r["number"] for r in order]
    assert all(a <= b for a, b in zip(parents, parents[1:]))


def test_rules_are_expanded_in_sql(spark):
    from grammargraph.functions import sql

    frame = spark.createDataFrame([(1, [1, 2, 3, 4, 5]), (2, [1, 2, 4, 5])], "node long, syms array<long>")
    made = compress.compress(frame, k=1)
    sql.register_rules(spark, made)
    assert [r[0] for r in spark.sql("select * from gg_expand(7)").collect()] == [4, 5]
    assert sorted(map(tuple, compress.expand(made).collect())) == [(1, [1, 2, 3, 4, 5]), (2, [1, 2, 4, 5])]
    with pytest.raises(ValueError):
        compress.compress(frame, gaps=True, reorder=True)


@pytest.mark.parametrize("how", [{"k": 1}, {"k": 10}, {"k": 10, "reorder": True}, {"k": "auto"}, {"k": 5, "counter": "sketch"}, {"k": 10, "max_rules": 1}])
def test_global_engine_equals_the_kernel_on_worked_lists(spark, how):
    from grammargraph.functions.flat import Flat
    from grammargraph.operators import kernels

    f4 = [[2, 4, 5], [2, 4, 5], [3], [], [2, 4, 5, 6], [4, 5, 6]]
    frame = spark.createDataFrame(list(enumerate(f4)), "node long, syms array<long>")
    made = compress.compress(frame, **how)
    assert [sorted(r["syms"]) for r in compress.expand(made).orderBy("node").collect()] == f4
    if isinstance(how["k"], int) and "counter" not in how:
        same = kernels.vector_grammar(Flat.of(f4), how["k"], max_rules=how.get("max_rules"), reorder=how.get("reorder", False))
        assert [r["syms"] for r in made.cseq.orderBy("node").collect()] == same.seqs.lists()
        assert [(r["left"], r["right"]) for r in made.rules.orderBy("sym").collect()] == list(zip(same.left.tolist(), same.right.tolist()))


def test_edge_files(spark, tmp_path):
    from grammargraph.sources.tables import read_edges

    (tmp_path / "a.tsv").write_text("1\t2\n3\t4\n")
    (tmp_path / "a.json").write_text('{"node": 1, "neighbors": [2, 5]}\n{"node": 3, "neighbors": []}\n')
    assert edge_set(read_edges(spark, str(tmp_path / "a.tsv"))) == [(1, 2), (3, 4)]
    assert edge_set(read_edges(spark, str(tmp_path / "a.json"), "json")) == [(1, 2), (1, 5)]
    with pytest.raises(ValueError):
        read_edges(spark, "x", "xml")


def test_links_are_resolved(spark):
    from grammargraph.sources.tables import links

    html = '<a href="/x#f"><a href="y?q=1"><a href="//CDN.org/z"><a href="HTTP://no"><a href="https://Other.COM/P"><a href="mailto:a@b"><a href="#top">'
    frame = spark.createDataFrame([("http://Site.com/d/p.html", html), ("http://site.com", '<a href="k">'), (None, html), ("u", None)], "url string, html string")
    got = sorted(r["target"] for r in links(frame).collect())
    assert got == ["http://cdn.org/z", "http://site.com/d/y?q=1", "http://site.com/k", "http://site.com/x", "https://other.com/P"]


def test_hutucker_code_lies_within_its_bounds(spark):
    r = measures.hutucker_code_g5(spark, SF).first()
    assert r["hutucker_lower"] <= r["hutucker_code"] <= r["hutucker_upper"] and r["entropy"] <= r["huffman_code"] <= r["hutucker_code"]


def test_hubs_are_never_collected_whole(spark):
    frame = spark.range(3000).selectExpr("if(id < 2500, 7, id % 50) as src", "id as dst")
    parts = lists.build_segments(frame, 100)
    rows = parts.collect()
    assert max(len(r["syms"]) for r in rows) <= 100 and all(r["syms"] == sorted(r["syms"]) for r in rows)
    hub = [x for r in sorted(rows, key=lambda r: r["seg"]) if r["node"] == 7 for x in r["syms"]]
    assert hub == sorted(hub) and len(hub) == 2500 + 10
    packed = pieces.pack(parts.select("node", "syms"), catalog.CODECS["gaps_cdict_noptrs"])
    want = sorted(map(tuple, frame.where("src in (7, 9, 1000)").collect()))
    asked = spark.createDataFrame([(7,), (9,), (1000,)], "node long")
    assert sorted((r["node"], r["nbr"]) for r in pieces.neighbors(packed, asked).collect()) == want


def test_passes_in_one_task_take_no_job_each(spark, monkeypatch):
    frame = catalog.adjacency(spark, SF, "g2")
    apart = compress.compress(frame, k=200, gaps=True, task_symbols=0)
    monkeypatch.setattr(compress, "_counts", None)  # what a pass of its own would call
    made = compress.compress(frame, k=200, gaps=True)
    columns = ("pass", "planned", "done", "before", "after")
    assert made.first == apart.first and [[x[c] for c in columns] for x in made.log] == [[x[c] for c in columns] for x in apart.log] and len(made.log) > 1
    assert sorted(map(tuple, made.rules.collect())) == sorted(map(tuple, apart.rules.collect()))
    assert sorted(map(tuple, made.cseq.collect())) == sorted(map(tuple, apart.cseq.collect()))


@pytest.mark.parametrize("name", ["plain_bits_g1", "compact_bits_g1"])
def test_bits_do_not_hang_on_the_size_of_keys(spark, duck, tmp_path, name):
    far = {"lineitem": "l_partkey", "part": "p_partkey"}
    for table in ("orders", "lineitem", "part"):
        frame = spark.read.parquet(f"{SF}/{table}.parquet")
        frame.withColumns({c: F.col(c) + 10_000_000_000 for c in [far.get(table)] if c}).write.parquet(f"{tmp_path}/{table}.parquet")
    assert [tuple(r) for r in catalog.QUERIES[name](spark, str(tmp_path)).collect()] == duck.sql(catalog.ORACLE_SQL[name]).fetchall()


@pytest.mark.parametrize("name", ["budget_100tb", "extrapolate_memory"])
def test_projections_follow_the_tables(spark, name):
    small, large = (sorted(map(tuple, catalog.QUERIES[name](spark, f"/root/testdata/{d}").collect())) for d in ("sf0.001", "sf0.01"))
    assert small != large


def test_hub_segments_are_packed_side_by_side(spark, monkeypatch):
    seen = []
    pack = pieces.pack
    monkeypatch.setattr(catalog, "HUB_PIECE", 1000)
    monkeypatch.setattr(pieces, "pack", lambda *a: seen.append(pack(*a)) or seen[0])
    assert edge_set(catalog.QUERIES["roundtrip_hub_segments_g2"](spark, SF)) == edge_set(graphs.g2(spark, SF))
    assert seen[0].blobs.count() > 1
