"""Registered queries of the graph engine: functions of (spark, sf_dir), and DuckDB SQL where SQL has the same rows."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grammargraph.operators import compress as gc
from grammargraph.operators import communities, ids, lists, pieces, shared, traverse
from grammargraph.operators.codecs import Codec, GrammarCodec
from grammargraph.operators.components import materialise
from grammargraph.plans import variants
from grammargraph.sources import graphs
from grammargraph.sources.tables import links, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}

ROOM = graphs.ROOM
_G5 = "select distinct v as src, w as dst from (select user_id as v, lead(user_id) over (order by ts, event_id) as w from events) where w is not null"
_LINKS = r"""select url, lower(regexp_extract(t, '^([a-zA-Z]+://[^/?]*)', 1)) || regexp_replace(t, '^[a-zA-Z]+://[^/?]*', '') as target from (
 select url, case when h like 'http://%' or h like 'https://%' then h
 when h like '//%' then regexp_extract(url, '^([a-zA-Z]+:)', 1) || h when h like '/%' then host || h
 else coalesce(nullif(regexp_extract(url, '^([a-zA-Z]+://[^?#]*/)', 1), ''), host || '/') || h end as t
 from (select url, regexp_extract(url, '^([a-zA-Z]+://[^/?#]*)', 1) as host, regexp_replace(unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)), '#.*$', '') as h from pages where url is not null and html is not null)
 where h <> '' and not (regexp_matches(h, '^[a-zA-Z][a-zA-Z0-9+.-]*:') and not regexp_matches(h, '^https?:')))"""
_TOKENS = r"select doc_id, unnest(ws) as token, unnest(range(len(ws))) as pos from (select doc_id, regexp_extract_all(lower(text), '[^ \n\t\r]+') as ws from documents where text is not null)"
_NAMES7 = f"(select key, row_number() over (order by key) - 1 as id from (select url as key from ({_LINKS}) union select target from ({_LINKS})))"
#: SQL of each graph's edges.
EDGES: dict[str, str] = {
    "g1": "select distinct o_custkey as src, l_partkey as dst from orders join lineitem on o_orderkey = l_orderkey",
    "g2": "select distinct l_suppkey as src, l_partkey as dst from lineitem",
    "g3": "select distinct l_partkey as src, l_suppkey as dst from lineitem",
    "g4": "select distinct l_orderkey as src, l_partkey as dst from lineitem",
    "g5": _G5,
    "g6": f"select distinct doc_id as src, id as dst from ({_TOKENS}) join (select token, row_number() over (order by token) - 1 as id from (select distinct token from ({_TOKENS}))) using (token)",
    "g7": f"select distinct a.id as src, b.id as dst from ({_LINKS}) l join {_NAMES7} a on a.key = l.url join {_NAMES7} b on b.key = l.target",
    "g8": f"""select distinct cast(n_regionkey as bigint) as src, n_nationkey + {ROOM} as dst from nation
 union all select distinct c_nationkey + {ROOM}, c_custkey + {2 * ROOM} from customer
 union all select distinct s_nationkey + {ROOM}, s_suppkey + {3 * ROOM} from supplier
 union all select distinct o_custkey + {2 * ROOM}, o_orderkey + {4 * ROOM} from orders
 union all select distinct l_orderkey + {4 * ROOM}, l_partkey + {5 * ROOM} from lineitem""",
}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(function: Query) -> Query:
        QUERIES[name] = function
        if sql is not None:
            ORACLE_SQL[name] = re.sub(r"\{(g\d)\}", lambda m: f"({EDGES[m[1]]})", sql)
        return function

    return add


def graph(spark: SparkSession, d: str, name: str) -> DataFrame:
    return graphs.GRAPHS[name](spark, d)


def adjacency(spark: SparkSession, d: str, name: str) -> DataFrame:
    return lists.build(graph(spark, d, name))


# Building ---------------------------------------------------------------------------------------------------
for _name in graphs.GRAPHS:
    query(f"edges_{_name}", EDGES.get(_name))(lambda s, d, n=_name: graph(s, d, n))


@query("adjacency_g1", "select src as node, count(*) as deg, min(dst) as lo, max(dst) as hi, cast(sum(dst) as bigint) as total from {g1} group by src")
def adjacency_g1(s: SparkSession, d: str) -> DataFrame:
    built = adjacency(s, d, "g1")
    return built.select("node", F.size("syms").cast("long").alias("deg"), F.element_at("syms", 1).alias("lo"), F.element_at("syms", -1).alias("hi"), F.aggregate("syms", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


def _orders(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders", "o_orderkey").withColumnRenamed("o_orderkey", "node")


@query("adjacency_with_empty_g4", "select o_orderkey as node, count(dst) as deg from (select distinct o_orderkey from orders) left join {g4} on src = o_orderkey group by 1")
def adjacency_with_empty_g4(s: SparkSession, d: str) -> DataFrame:
    return lists.build(graph(s, d, "g4"), _orders(s, d)).select("node", F.size("syms").cast("long").alias("deg"))


@query("sequence_markers_g5", "select row_number() over (order by node, i) - 1 as pos, sym from (select src as node, -1 as i, -src - 1 as sym from (select distinct src from {g5}) union all select src, dst, dst from {g5})")
def sequence_markers_g5(s: SparkSession, d: str) -> DataFrame:
    return lists.materialize_sequence(adjacency(s, d, "g5")).selectExpr("cast(pos as long) as pos", "sym")


@query("sequence_plain_g5", "select row_number() over (order by src, dst) - 1 as pos, dst as sym from {g5}")
def sequence_plain_g5(s: SparkSession, d: str) -> DataFrame:
    return lists.materialize_sequence(adjacency(s, d, "g5"), markers=False).selectExpr("cast(pos as long) as pos", "sym")


@query("url_order_g7", f"select key, id from {_NAMES7}")
def url_order_g7(s: SparkSession, d: str) -> DataFrame:
    found = links(table(s, d, "pages", "url", "html"))
    return ids.lexicographic(found.select(F.col("url").alias("key")).union(found.select("target")))


@query("host_order_g7", f"select target as key, row_number() over (order by array_to_string(list_reverse(string_split(lower(regexp_extract(target, '^[a-zA-Z]+://([^/?#:]*)', 1)), '.')), '.') || regexp_replace(target, '^[a-zA-Z]+://[^/?#]*', ''), target) - 1 as id from (select distinct target from ({_LINKS}))")
def host_order_g7(s: SparkSession, d: str) -> DataFrame:
    """Link targets numbered so that a domain's addresses stand together."""
    keys = links(table(s, d, "pages", "url", "html")).select(F.col("target").alias("key")).distinct()
    return ids._dense(keys.withColumn("_o", ids.host_reversed(F.col("key"))), ["_o", "key"]).select("key", "id")


@query("links_g7", _LINKS)
def links_g7(s: SparkSession, d: str) -> DataFrame:
    return links(table(s, d, "pages", "url", "html"))


@query("transpose_g2", "select dst as src, src as dst from {g2}")
def transpose_g2(s: SparkSession, d: str) -> DataFrame:
    return graphs.transpose(graph(s, d, "g2"))


@query("segments_g2", "select src as node, cast(floor((r - 1) / 100) as int) as seg, count(*) as len from (select *, row_number() over (partition by src order by dst) as r from {g2}) group by 1, 2")
def segments_g2(s: SparkSession, d: str) -> DataFrame:
    return lists.segment(adjacency(s, d, "g2"), 100).select("node", "seg", F.size("syms").cast("long").alias("len"))


@query("hub_segments_g2", "select src as node, count(*) as targets, min(dst) as lo, max(dst) as hi from {g2} group by src")
def hub_segments_g2(s: SparkSession, d: str) -> DataFrame:
    parts = lists.build_segments(graph(s, d, "g2"), 64)
    ends = parts.select("node", F.size("syms").alias("n"), F.element_at("syms", 1).alias("a"), F.element_at("syms", -1).alias("b"))
    return ends.groupBy("node").agg(F.sum("n").alias("targets"), F.min("a").alias("lo"), F.max("b").alias("hi"))


#: Edges of a piece where lists of segments are packed side by side.
HUB_PIECE = 1_000_000


@query("roundtrip_hub_segments_g2", "select src, dst from {g2}")
def roundtrip_hub_segments_g2(s: SparkSession, d: str) -> DataFrame:
    parts = materialise(lists.build_segments(graph(s, d, "g2"), 64).select("node", "syms"))
    return pieces.edges(pieces.pack(parts, CODECS["gaps_cdict_noptrs"], pieces.cut(parts, HUB_PIECE, "stride")))


@query("segments_joined_g2", "select src, dst from {g2}")
def segments_joined_g2(s: SparkSession, d: str) -> DataFrame:
    return lists.edges_of(lists.join_segments(lists.segment(adjacency(s, d, "g2"), 100)))


# Sequences --------------------------------------------------------------------------------------------------
_GAPS = "(select src as node, row_number() over (partition by src order by dst) - 1 as pos, dst - coalesce(lag(dst) over (partition by src order by dst), 0) as gap from {%s})"
for _name in ("g1", "g2"):
    query(f"gap_{_name}", f"select node, cast(pos as int) as pos, gap from {_GAPS % _name}")(
        lambda s, d, n=_name: adjacency(s, d, n).select("node", F.posexplode(lists.gap(F.col("syms"))).alias("pos", "gap")))


@query("ungap_g1", "select src, dst from {g1}")
def ungap_g1(s: SparkSession, d: str) -> DataFrame:
    gapped = adjacency(s, d, "g1").select("node", lists.gap(F.col("syms")).alias("syms"))
    return lists.edges_of(lists.ungap(gapped))


@query("gap_histogram_g2", f"select gap, count(*) as cnt from {_GAPS % 'g2'} group by gap")
def gap_histogram_g2(s: SparkSession, d: str) -> DataFrame:
    gapped = adjacency(s, d, "g2").select("node", lists.gap(F.col("syms")).alias("syms"))
    return pieces.symbol_counts(gapped).withColumnRenamed("sym", "gap")


_CODES = "(select event_type, row_number() over (order by event_type) - 1 as code from (select distinct event_type from events))"


@query("ordered_trails_q2", f"select user_id as node, cast(row_number() over (partition by user_id order by ts, event_id) - 1 as int) as pos, code from events join {_CODES} using (event_type)")
def ordered_trails_q2(s: SparkSession, d: str) -> DataFrame:
    return graphs.q2(s, d).select("node", F.posexplode("syms").alias("pos", "code"))


@query("tokens_q1", f"select doc_id as node, count(*) as n from ({_TOKENS}) group by doc_id")
def tokens_q1(s: SparkSession, d: str) -> DataFrame:
    return graphs.q1(s, d).groupBy("node").agg(F.sum(F.size("syms")).alias("n"))


# The pair step ----------------------------------------------------------------------------------------------
_PAIRS_G2 = "(select src as node, r, dst as a, lead(dst) over (partition by src order by dst) as b from (select *, row_number() over (partition by src order by dst) as r from {g2}))"
_SYMS_G2_GAPS = _GAPS % "g2"
_PAIRS_G2_GAPS = f"(select node, pos as r, gap as a, lead(gap) over (partition by node order by pos) as b from {_SYMS_G2_GAPS})"
_EQUAL = "(select a, b, cast(sum((n + 1) // 2) as bigint) as cnt from (select node, a, b, r - rn as island, count(*) as n from (select *, row_number() over (partition by node, a order by r) as rn from P where a = b) group by all) group by a, b)"
_COUNTS = "(select a, b, count(*) as cnt from P where b is not null and a <> b group by a, b union all select * from " + _EQUAL + ")"
_COUNTS_G2_GAPS = _COUNTS.replace("P ", _PAIRS_G2_GAPS + " ")


@query("pair_counts_g2", f"select a, b, count(*) as cnt from {_PAIRS_G2} where b is not null group by a, b")
def pair_counts_g2(s: SparkSession, d: str) -> DataFrame:
    return gc.count_pairs(adjacency(s, d, "g2"))


@query("pair_rows_g5", "select src as node, cast(r - 1 as int) as pos, a, b from (select src, row_number() over (partition by src order by dst) as r, dst as a, lead(dst) over (partition by src order by dst) as b from {g5}) where b is not null")
def pair_rows_g5(s: SparkSession, d: str) -> DataFrame:
    return lists.adjacent_pairs(adjacency(s, d, "g5"))


def _gapped(s: SparkSession, d: str, name: str) -> DataFrame:
    return adjacency(s, d, name).select("node", lists.gap(F.col("syms")).alias("syms"))


@query("top_pairs_g2_gaps", f"select a, b, cnt from {_COUNTS_G2_GAPS} where cnt >= 2 order by cnt desc, a, b limit 20")
def top_pairs_g2_gaps(s: SparkSession, d: str) -> DataFrame:
    return gc.top_k(gc.count_pairs(_gapped(s, d, "g2")), 20)


@query("sketch_pairs_g2_gaps")
def sketch_pairs_g2_gaps(s: SparkSession, d: str) -> DataFrame:
    return gc.sketch_candidates(_gapped(s, d, "g2"), 100)


_BEST = f"(select a as x, b as y from {_COUNTS_G2_GAPS} where cnt >= 2 order by cnt desc, a, b limit 1)"
_HITS = f"(select p.*, row_number() over (partition by node order by r) as rn from {_PAIRS_G2_GAPS} p, {_BEST} where a = x and b = y)"


@query("first_rewrite_g2_gaps", f"select node, len - coalesce(t, 0) as len from (select node, count(*) as len from {_SYMS_G2_GAPS} group by node) left join (select node, cast(sum((n + 1) // 2) as bigint) as t from (select node, r - rn, count(*) as n from {_HITS} group by all) group by node) using (node)")
def first_rewrite_g2_gaps(s: SparkSession, d: str) -> DataFrame:
    made = gc.compress(adjacency(s, d, "g2"), k=1, gaps=True, max_passes=1)
    return made.cseq.select("node", F.size("syms").cast("long").alias("len"))


@query("pair_conflicts_g2", f"with t as (select a, b, cnt from {_COUNTS_G2_GAPS} where cnt >= 2 order by cnt desc, a, b limit 50) select p.a, p.b, q.b as c, least(p.cnt, q.cnt) as cnt from t p join t q on p.b = q.a where not (p.a = q.a and p.b = q.b)")
def pair_conflicts_g2(s: SparkSession, d: str) -> DataFrame:
    top = materialise(gc.top_k(gc.count_pairs(_gapped(s, d, "g2")), 50))
    right = top.selectExpr("a as qa", "b as c", "cnt as qcnt")
    return top.crossJoin(F.broadcast(right)).where("b = qa and not (a = qa and b = c)").select("a", "b", "c", F.least("cnt", "qcnt").alias("cnt"))


# Codecs: every one really packs and unpacks; the oracle is the graph's own SQL ----------------------------------
def _pack(s: SparkSession, d: str, name: str, codec: Codec, most: int = 20_000) -> pieces.Packed:
    built = materialise(adjacency(s, d, name))
    return pieces.pack(built, codec, pieces.cut(built, most))


CODECS: dict[str, Codec] = {
    **variants.grid(500), **variants.lz_grid(1000), **variants.baselines(),
    "exact": GrammarCodec(kernel="exact", gaps=True, cdict=True), "serial": GrammarCodec(kernel="serial", gaps=True, k=200), "serial_reorder": GrammarCodec(kernel="serial", reorder=True, k=200),
    "capped": GrammarCodec(gaps=True, max_rules=100), "plain_dictionary": GrammarCodec(gaps=True, dictionary="pairs"), "sampled_pointers": GrammarCodec(gaps=True, every=8),
    "wavelet": GrammarCodec(gaps=True, coding="wavelet"), "wavelet_reorder_noptrs": GrammarCodec(reorder=True, noptrs=True, coding="wavelet", sample=8),
}
#: Codecs whose kernels walk lists symbol by symbol in Python are tried on the small graph.
_SLOW = {"vnodes_wavelet", "copylist", "copylist_unlimited", "vnodes", "vnodes_zeta", "exact", "serial", "serial_reorder"}
for _name, _codec in CODECS.items():
    _on = "g5" if _name in _SLOW else "g2"
    query(f"roundtrip_{_name}_{_on}", f"select src, dst from {{{_on}}}")(lambda s, d, c=_codec, g=_on: pieces.edges(_pack(s, d, g, c)))
for _name in ("gaps_cdict_noptrs", "reorder_cdict", "lz_gaps", "compact"):
    query(f"roundtrip_pieces_{_name}_g1", "select src, dst from {g1}")(lambda s, d, c=CODECS[_name]: pieces.edges(_pack(s, d, "g1", c, 8000)))
for _name in ("g3", "g4", "g6", "g7", "g8"):
    query(f"roundtrip_gaps_{_name}", f"select src, dst from {{{_name}}}")(lambda s, d, g=_name: pieces.edges(_pack(s, d, g, CODECS["gaps_cdict_noptrs"], 60_000)))

_GLOBAL = {"global_gaps": {"k": 10_000, "gaps": True}, "global_reorder": {"k": 10_000, "reorder": True}, "global_raw": {"k": 10_000}, "global_capped": {"k": 200, "gaps": True, "max_rules": 300}, "global_ram": {"k": 1000, "gaps": True, "ram_bits": 40_000}, "global_auto": {"k": "auto", "gaps": True, "most_passes": 6}, "global_sketch": {"k": 5_000, "gaps": True, "counter": "sketch"}}
for _name, _how in _GLOBAL.items():
    query(f"roundtrip_{_name}_g1", "select src, dst from {g1}")(lambda s, d, h=_how: lists.edges_of(gc.expand(gc.compress(adjacency(s, d, "g1"), **h))))


@query("roundtrip_rule_joins_g5", "select src, dst from {g5}")
def roundtrip_rule_joins_g5(s: SparkSession, d: str) -> DataFrame:
    return gc.expand_by_joins(gc.compress(adjacency(s, d, "g5"), k=500)).select(F.col("node").alias("src"), F.col("sym").alias("dst"))


@query("roundtrip_trails_q2", f"select user_id as node, cast(row_number() over (partition by user_id order by ts, event_id) - 1 as int) as pos, code from events join {_CODES} using (event_type)")
def roundtrip_trails_q2(s: SparkSession, d: str) -> DataFrame:
    return gc.expand(gc.compress(graphs.q2(s, d), k=500)).select("node", F.posexplode("syms").alias("pos", "code"))


@query("roundtrip_tokens_q1", f"select doc_id as node, cast(pos as int) as pos, id as sym from ({_TOKENS}) join (select token, row_number() over (order by token) - 1 as id from (select distinct token from ({_TOKENS}))) using (token)")
def roundtrip_tokens_q1(s: SparkSession, d: str) -> DataFrame:
    return gc.expand(gc.compress(graphs.q1(s, d), k=20_000)).select("node", F.posexplode("syms").alias("pos", "sym"))


@query("roundtrip_wavelet_lists_g5", "select src, dst from {g5}")
def roundtrip_wavelet_lists_g5(s: SparkSession, d: str) -> DataFrame:
    return pieces.edges(_pack(s, d, "g5", CODECS["wavelet_reorder_noptrs"]), unordered=True)


@query("roundtrip_shared_rules_g1", "select src, dst from {g1}")
def roundtrip_shared_rules_g1(s: SparkSession, d: str) -> DataFrame:
    built = materialise(adjacency(s, d, "g1"))
    return shared.edges(shared.pack(built, GrammarCodec(cdict=True, noptrs=True), pieces.cut(built, 8000), most=500))


# Lookup -----------------------------------------------------------------------------------------------------
def _packed_g1(s: SparkSession, d: str) -> pieces.Packed:
    return _pack(s, d, "g1", CODECS["gaps_cdict_noptrs"], 8000)


@query("neighbors_g1", "select src as node, dst as nbr from {g1}")
def neighbors_g1(s: SparkSession, d: str) -> DataFrame:
    """The lists of all customers, read through the packed form."""
    return pieces.neighbors(_packed_g1(s, d), table(s, d, "customer", "c_custkey").withColumnRenamed("c_custkey", "node"))


@query("has_edge_g1", "select src, dst from {g1}")
def has_edge_g1(s: SparkSession, d: str) -> DataFrame:
    """Every edge, and every edge with its target shifted by one, tested through the packed form; the edges are found."""
    edges = graph(s, d, "g1").select("src", "dst")
    return pieces.has_edge(_packed_g1(s, d), edges.union(edges.selectExpr("src", "dst + 1 as dst")).distinct())


_SIZES = "(select src as node, count(*) as size from {g1} group by src)"
_GREEDY = f"""with recursive z as (select *, row_number() over (order by node) as i, cast(sum(size) over (order by node) as bigint) as upto from {_SIZES}),
 nxt as (select z.i, greatest(z.i, max(y.i)) as j from z join z y on y.upto <= z.upto - z.size + 8000 and y.i >= z.i group by z.i, z.size union all select i, i from z where size > 8000),
 cuts as (select 0 as piece, cast(1 as bigint) as i union all select piece + 1, j + 1 from cuts join nxt using (i) where j + 1 <= (select max(i) from z))"""
_CUT = _GREEDY + ", c as (select piece, a.node as first_node, b.node as last_node, b.upto - a.upto + a.size as edges from cuts join nxt using (i) join z a on a.i = cuts.i join z b on b.i = nxt.j)"


@query("piece_cut_g1", _CUT + " select piece, first_node, last_node, edges from c")
def piece_cut_g1(s: SparkSession, d: str) -> DataFrame:
    return pieces.cut(adjacency(s, d, "g1"), 8000, "greedy")


@query("piece_stride_g1", f"select cast(row_number() over (order by k) - 1 as int) as piece, min(node) as first_node, max(node) as last_node, cast(sum(size) as bigint) as edges from (select *, floor((sum(size) over (order by node) - size) / 8000) as k from {_SIZES}) group by k")
def piece_stride_g1(s: SparkSession, d: str) -> DataFrame:
    return pieces.cut(adjacency(s, d, "g1"), 8000, "stride")


@query("piece_lookup_g1", _CUT + " select c_custkey as node, piece, c_custkey - first_node as \"offset\" from customer asof join c on c_custkey >= first_node")
def piece_lookup_g1(s: SparkSession, d: str) -> DataFrame:
    cut = pieces.cut(adjacency(s, d, "g1"), 8000, "greedy")
    return pieces.locate(table(s, d, "customer", "c_custkey").withColumnRenamed("c_custkey", "node"), cut)


_STARTS = "(select node, size, cast(sum(size) over (order by node) as bigint) - size as start, row_number() over (order by node) - 1 as i from (select o_orderkey as node, count(dst) as size from (select distinct o_orderkey from orders) left join {g4} on src = o_orderkey group by 1))"


@query("starts_g4", f"select node, start from {_STARTS}")
def starts_g4(s: SparkSession, d: str) -> DataFrame:
    sized = lists.build(graph(s, d, "g4"), _orders(s, d)).select("node", F.size("syms").cast("long").alias("size"))
    return pieces.running(sized, "node", "size").select("node", F.col("before").cast("long").alias("start"))


@query("bitmap_words_g4", f"select which, block, cast(sum(ones) over (partition by which order by block) as bigint) - ones as ones_before, ones from (select which, bit // 64 as block, count(*) as ones from (select 'b1' as which, i as bit from {_STARTS} where size > 0 union all select 'b2', start from {_STARTS} where size > 0) group by 1, 2)")
def bitmap_words_g4(s: SparkSession, d: str) -> DataFrame:
    return pieces.bitmap_words(lists.build(graph(s, d, "g4"), _orders(s, d)))


@query("random_access_g1", "select count(*) as edges from {g1}")
def random_access_g1(s: SparkSession, d: str) -> DataFrame:
    return pieces.random_access(_packed_g1(s, d)).agg(F.sum("edges").alias("edges"))


# Traversal --------------------------------------------------------------------------------------------------
_BFS8 = f"with recursive e as ({EDGES['g8']}), b(node, depth) as (select cast(0 as bigint), 0 union select e.dst, depth + 1 from b join e on e.src = b.node where depth < 6)"


@query("bfs_g8", _BFS8 + " select node, min(depth) as depth from b group by node")
def bfs_g8(s: SparkSession, d: str) -> DataFrame:
    packed = _pack(s, d, "g8", CODECS["gaps_cdict_noptrs"], 20_000)
    return traverse.bfs(traverse.of_packed(packed), s.range(1).withColumnRenamed("id", "node"))


@query("reach_g8", _BFS8 + " select distinct node from b")
def reach_g8(s: SparkSession, d: str) -> DataFrame:
    return traverse.reach(traverse.of_edges(graph(s, d, "g8")), s.range(1).withColumnRenamed("id", "node"))


@query("bfs_g5", f"with recursive e as ({_G5}), b(node, depth) as (select min(src), 0 from e union select e.dst, depth + 1 from b join e on e.src = b.node where depth < 6) select node, min(depth) as depth from b group by node")
def bfs_g5(s: SparkSession, d: str) -> DataFrame:
    packed = _pack(s, d, "g5", CODECS["reorder_cdict"])
    return traverse.bfs(traverse.of_packed(packed), graph(s, d, "g5").agg(F.min("src").alias("node")))


_ROUND = "select node, min(label) as label from (select src as node, label from e join {p} on dst = {p}.node union all select dst, label from e join {p} on src = {p}.node union all select node, label from {p}) group by node"
_WCC = "with e as (select src, dst + 1000000000 as dst from {g1}), l0 as (select src as node, src as label from e union select dst, dst from e)" + "".join(f", l{i} as ({_ROUND.replace('{p}', f'l{i - 1}')})" for i in range(1, 9))


@query("wcc_g1", _WCC + " select node, label as component from l8")
def wcc_g1(s: SparkSession, d: str) -> DataFrame:
    return traverse.wcc(graph(s, d, "g1").selectExpr("src", "dst + 1000000000 as dst"))


@query("scc_g5", f"with recursive e as ({_G5}), r(a, b) as (select src, src from e union select dst, dst from e union select a, dst from r join e on src = b) select r.a as node, min(r.b) as component from r join r q on q.a = r.b and q.b = r.a group by r.a")
def scc_g5(s: SparkSession, d: str) -> DataFrame:
    return traverse.scc(graph(s, d, "g5"))


@query("communities_g5")
def communities_g5(s: SparkSession, d: str) -> DataFrame:
    return communities.labels(graph(s, d, "g5"))


_PART = "(select src, dst, cast(src // 20 as int) as p, cast(dst // 20 as int) as q from {g5})"


@query("external_share_g5", f"select count(*) as edges, cast(sum(cast(p <> q as int)) as bigint) as outside, round(avg(cast(p <> q as int)), 6) as share from {_PART}")
def external_share_g5(s: SparkSession, d: str) -> DataFrame:
    edges = materialise(graph(s, d, "g5"))
    cut = edges.select((F.col("src") - F.col("src") % 20).alias("first_node")).distinct().withColumn("piece", (F.col("first_node") / 20).cast("int"))
    return communities.external_share(edges, cut).select("edges", "outside", F.round("share", 6).alias("share"))


@query("dfs_g5")
def dfs_g5(s: SparkSession, d: str) -> DataFrame:
    return traverse.dfs(_pack(s, d, "g5", CODECS["gaps_cdict_noptrs"], 2000))


_ROOTS = "select c_custkey as node from customer where c_acctbal < 0"


@query("root_set_g1", f"with r as ({_ROOTS}) select src as node from {{g1}} where src in (select node from r) union select dst from {{g1}} where src in (select node from r) union select src from {{g1}} where dst in (select node from r) union select node from r")
def root_set_g1(s: SparkSession, d: str) -> DataFrame:
    """Customers in debt, their parts, and whoever is linked to them."""
    return traverse.root_set(graph(s, d, "g1"), table(s, d, "customer", "c_custkey", "c_acctbal").where("c_acctbal < 0").select(F.col("c_custkey").alias("node")))


@query("induced_g5", f"with e as ({_G5}), r as (select user_id as node from events group by user_id having sum(value) > (select sum(value) / count(distinct user_id) from events)), n as (select src as node from e where src in (select node from r) union select dst from e where src in (select node from r) union select src from e where dst in (select node from r) union select node from r) select src, dst from e where src in (select node from n) and dst in (select node from n)")
def induced_g5(s: SparkSession, d: str) -> DataFrame:
    """The graph between users of more than average value and their neighbours."""
    edges, events = materialise(graph(s, d, "g5")), table(s, d, "events", "user_id", "value")
    mean = events.agg((F.sum("value") / F.countDistinct("user_id")).alias("mean"))
    roots = events.groupBy("user_id").agg(F.sum("value").alias("total")).crossJoin(F.broadcast(mean)).where("total > mean").select(F.col("user_id").alias("node"))
    return traverse.induced(edges, traverse.root_set(edges, roots))


def _hits_sql() -> str:
    steps = ["with e as {g5}", "h0 as (select distinct src as node, cast(1 as double) as v from e)"]
    for i in range(1, 4):
        steps.append(f"x{i} as (select dst as node, sum(v) as v from e join h{i - 1} h on h.node = src group by dst)")
        steps.append(f"a{i} as (select node, v / sqrt(sum(v * v) over ()) as v from x{i})")
        steps.append(f"y{i} as (select src as node, sum(v) as v from e join a{i} a on a.node = dst group by src)")
        steps.append(f"h{i} as (select node, v / sqrt(sum(v * v) over ()) as v from y{i})")
    return ", ".join(steps) + " select node, round(coalesce(h.v, 0), 6) as hub, round(coalesce(a.v, 0), 6) as authority from h3 h full join a3 a using (node)"


@query("hits_g5", _hits_sql())
def hits_g5(s: SparkSession, d: str) -> DataFrame:
    return traverse.hits(graph(s, d, "g5")).select("node", F.round("hub", 6).alias("hub"), F.round("authority", 6).alias("authority"))


@query("mutual_links_g5", f"with e as ({_G5}) select src, dst from e intersect select dst, src from e")
def mutual_links_g5(s: SparkSession, d: str) -> DataFrame:
    return traverse.mutual(graph(s, d, "g5"))


@query("triangles_g5", f"with l as (select distinct least(src, dst) as a, greatest(src, dst) as b from ({_G5}) where src <> dst) select x.a, x.b, y.b as c from l x join l y on x.b = y.a join l z on z.a = x.a and z.b = y.b")
def triangles_g5(s: SparkSession, d: str) -> DataFrame:
    return traverse.triangles(graph(s, d, "g5"))
