"""Registered measures and experiment workloads. Sweeps run on the small graphs, so that each ends in seconds."""

from __future__ import annotations


from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import astuple

import numpy as np
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from grammargraph.functions import bits as bt
from grammargraph.operators import codecs, communities, ids, lists, measure, pieces, traverse
from grammargraph.operators import compress as gc
from grammargraph.operators.codecs import GrammarCodec
from grammargraph.operators.components import materialise
from grammargraph.plans import budget, variants
from grammargraph.sources import graphs
from grammargraph.plans.catalog import _GAPS, _LINKS, EDGES, adjacency, graph, query
from grammargraph.sources.tables import links, table



def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _at_once(s: SparkSession, runs: list[Callable[[], object]]) -> list:
    """Runs that take few tasks each, in jobs side by side."""
    with ThreadPoolExecutor(len(runs)) as pool:
        return [x.result() for x in [pool.submit(inheritable_thread_target(s)(run)) for run in runs]]


_PROFILE = " union all ".join(f"select '{g}' as graph, (select count(*) from (select src from ({e}) union select dst from ({e}))) as n, count(*) as m, 4 * ((select count(*) from (select src from ({e}) union select dst from ({e}))) + count(*)) as plain_bytes from ({e})" for g, e in EDGES.items())


@query("profile_all", _PROFILE)
def profile_all(s: SparkSession, d: str) -> DataFrame:
    return _union([measure.profile(graph(s, d, g)).select(F.lit(g).alias("graph"), "n", "m", "plain_bytes") for g in EDGES])


@query("profile_g9", "with v as (select count(*) as c from embeddings where vec_id is not null and embedding is not null) select 'g9' as graph, c as n, c * least(10, c - 1) as m from v")
def profile_g9(s: SparkSession, d: str) -> DataFrame:
    return measure.profile(graphs.g9(s, d)).select(F.lit("g9").alias("graph"), "n", "m")


def _numbered_g1(s: SparkSession, d: str) -> DataFrame:
    """The lists of g1 with parts numbered from 0, so that ids are as wide as their number asks, whatever the keys are."""
    edges = graph(s, d, "g1")
    names = ids.lexicographic(edges.select(F.col("dst").alias("key"))).withColumnRenamed("key", "dst")
    return lists.build(edges.join(names, "dst").select("src", F.col("id").alias("dst")))


def _all_bits(packed: pieces.Packed) -> DataFrame:
    return packed.blobs.agg(F.sum(F.aggregate(F.map_values("bits"), F.lit(0).cast("long"), lambda a, x: a + x)).alias("bits"))


@query("plain_bits_g1", "select cast(32 * (count(distinct src) + count(*)) as bigint) as bits from {g1}")
def plain_bits_g1(s: SparkSession, d: str) -> DataFrame:
    return _all_bits(pieces.pack(_numbered_g1(s, d), codecs.PlainCodec()))


def _compact_g1(s: SparkSession, d: str) -> pieces.Packed:
    return pieces.pack(_numbered_g1(s, d), codecs.PlainCodec(True, table(s, d, "part", "p_partkey").count()))


_IDS = "length(bin((select count(*) from part) - 1))"


@query("compact_bits_g1", "select cast(count(*) * length(bin((select count(*) from part) - 1)) + count(distinct src) * length(bin(count(*) - 1)) as bigint) as bits from {g1}")
def compact_bits_g1(s: SparkSession, d: str) -> DataFrame:
    return _all_bits(_compact_g1(s, d))


_ZETA = "(length(bin(gap + 1)) - 1)"


@query("zeta_bits_g2", f"select cast(sum(h + 1 + h * 3 + case when gap + 1 - (1 << (h * 3)) < (1 << (h * 3)) then 2 else 3 end) as bigint) as bits from (select gap, cast({_ZETA} // 3 as int) as h from {_GAPS % 'g2'})")
def zeta_bits_g2(s: SparkSession, d: str) -> DataFrame:
    gapped = adjacency(s, d, "g2").select(F.explode(lists.gap(F.col("syms"))).alias("gap"))
    coded = gapped.withColumn("x", F.col("gap") + 1).withColumn("h", F.floor((F.length(F.bin("x")) - 1) / 3).cast("int")).withColumn("low", F.expr("shiftleft(1L, h * 3)"))
    return coded.agg(F.sum(F.expr("h + 1 + h * 3 + if(x - low < low, 2, 3)")).cast("long").alias("bits"))


_ENTROPY = f"(select sum(cnt * log2(c / cnt)) as h, count(*) as sigma, max(c) as c from (select gap, count(*) as cnt, sum(count(*)) over () as c from {_GAPS % 'g2'} group by gap))"


@query("entropy_gaps_g2", f"select round(h, 3) as entropy from {_ENTROPY}")
def entropy_gaps_g2(s: SparkSession, d: str) -> DataFrame:
    return _bounds_g2(s, d).select(F.round("entropy", 3).alias("entropy"))


@query("huffman_bounds_gaps_g2", f"select sigma, cast(c as bigint) as c, round(sigma * log2(sigma) + h, 3) as huffman_lower, round(2 * sigma + h, 3) as hutucker_lower, round(2 * sigma + h + 2 * c, 3) as hutucker_upper from {_ENTROPY}")
def huffman_bounds_gaps_g2(s: SparkSession, d: str) -> DataFrame:
    return _bounds_g2(s, d).select("sigma", "c", *[F.round(x, 3).alias(x) for x in ("huffman_lower", "hutucker_lower", "hutucker_upper")])


def _bounds_g2(s: SparkSession, d: str) -> DataFrame:
    gapped = adjacency(s, d, "g2").select(lists.gap(F.col("syms")).alias("syms"))
    return measure.entropy_bounds(pieces.symbol_counts(gapped))


@query("extrapolate_memory", f"select name, edges, starts / m * edges / 8 as ram_bytes, ids / m * edges / 8 as disk_bytes, cast(4 as double) * edges as plain_bytes, 32 / (ids / m) as speedup from (select count(*) as m, count(distinct src) * length(bin(count(*) - 1)) as starts, count(*) * {_IDS} as ids from {{g1}}), (values ('web index', 1000000000000), ('100 TB of edges', 6250000000000)) t(name, edges)")
def extrapolate_memory(s: SparkSession, d: str) -> DataFrame:
    """The compact lists of g1 carried on to larger graphs: list starts in memory, ids on disk."""
    bits = _compact_g1(s, d).blobs.agg(*[F.sum(x).alias(n) for n, x in (("m", F.col("edges")), ("starts", F.col("bits")["starts"]), ("ids", F.col("bits")["sequence"]))]).first()
    return measure.extrapolate(s, [(n, e, bits["starts"] / bits["m"], bits["ids"] / bits["m"]) for n, e in (("web index", 10**12), ("100 TB of edges", 6_250_000_000_000))])


@query("locality_share", "select count(*) as links, cast(sum(cast(same as int)) as bigint) as inside, round(avg(cast(same as int)), 6) as share from (select lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]*)', 1)) = lower(regexp_extract(target, '^[a-zA-Z]+://([^/?#]*)', 1)) as same from (LINKS))".replace("LINKS", _LINKS))
def locality_share(s: SparkSession, d: str) -> DataFrame:
    return measure.locality(links(table(s, d, "pages", "url", "html"))).select("links", "inside", F.round("share", 6).alias("share"))


# Runs of kernels side by side: (graph, variant) -> figures, one task per variant ----------------------------------
_ROW = "variant string, edges long, bits long, bpe double, sequence_bits long, dictionary_bits long, starts_bits long, symbols long, rules long, plain_integers double, packed_integers double, passes long, build_seconds double, read_seconds double, lossless boolean"


#: Edges of a graph from which the kernels work on pieces of it, side by side, instead of on all lists in one task.
SIDE_EDGES = 4_000_000


def side_by_side(built: DataFrame, named: dict[str, codecs.Codec], read: bool = True, whole: bool = False) -> DataFrame:
    """Build, size and read the lists with every codec; each codec and piece is a task of its own. Lists are read in one random order of the piece.

    A whole run takes all lists as one piece, however many they are, so that its rules hold what repeats anywhere.
    """
    spark = built.sparkSession
    names = spark.createDataFrame([(n,) for n in named], "variant string")
    rows = materialise(built.select("node", F.col("syms").cast("array<bigint>").alias("syms")))
    cut = None if whole else materialise(pieces.cut(rows, SIDE_EDGES, "stride"))
    placed = rows.withColumn("piece", F.lit(0)) if whole else pieces.with_piece(rows, cut)
    dealt = placed.crossJoin(F.broadcast(names))  # a copy of the lists for each codec
    dealt = dealt.repartition(min(4096, 4 * (1 if whole else max(1, cut.count())) * len(named)), "variant", "piece")  # few runs share a task
    schema = to_arrow_schema(T._parse_datatype_string(_ROW))

    def run(tab):
        import time

        import pyarrow as pa

        from grammargraph.functions.flat import Flat, sorted_lists

        tab = tab.sort_by("node").combine_chunks()
        name, seqs, node = tab.column("variant")[0].as_py(), Flat.from_arrow(pa.concat_arrays(tab.column("syms").chunks)), tab.column("node").to_numpy()
        del tab
        codec, m, began = named[name], len(seqs.values), time.perf_counter()
        blob, size, meta = codecs.to_blob(codec, seqs, node)
        built_in, (head, arrays) = time.perf_counter() - began, bt.load(blob)
        order, began = np.random.default_rng(1).permutation(len(seqs.sizes)), time.perf_counter()
        if read:
            for i in range(0, len(order), 64):
                codec.read(head, arrays, order[i : i + 64])
        read_in = time.perf_counter() - began
        back = codec.read(head, arrays, np.arange(len(seqs.sizes)))
        same = np.array_equal(back.offsets, seqs.offsets) and (np.array_equal(back.values, seqs.values) or np.array_equal(sorted_lists(back).values, seqs.values))
        kept = codecs.integers_kept(meta) if "dictionary" in meta else {"plain": meta["c"], "packed": meta["c"]}
        total = sum(size.values())
        rest = total - size.get("dictionary", 0) - size.get("starts", 0)
        row = (name, m, total, total / max(1, m), rest, size.get("dictionary", 0), size.get("starts", 0), meta["c"], meta.get("dictionary", {}).get("rules", 0), float(kept["plain"]), float(kept["packed"]), meta.get("passes", 0), built_in, read_in if read else None, same)
        return pa.table({f.split()[0]: [v] for f, v in zip(_ROW.split(", "), row)}, schema=schema)

    parts = materialise(dealt.groupBy("variant", "piece").applyInArrow(run, _ROW))
    summed = parts.groupBy("variant").agg(
        *[F.sum(c).alias(c) for c in ("edges", "bits", "sequence_bits", "dictionary_bits", "starts_bits", "symbols", "rules", "plain_integers", "packed_integers", "build_seconds", "read_seconds")],
        F.max("passes").alias("passes"), F.min("lossless").alias("lossless"))
    per_edge = {"bpe": F.col("bits") / F.greatest("edges", F.lit(1)), "plain_integers": F.col("plain_integers") / F.greatest("edges", F.lit(1)), "packed_integers": F.col("packed_integers") / F.greatest("edges", F.lit(1))}
    return materialise(summed.withColumns(per_edge).select(*[f.split()[0] for f in _ROW.split(", ")]))


def _g5(s: SparkSession, d: str) -> DataFrame:
    return adjacency(s, d, "g5")


@query("variants_space")
def variants_space(s: SparkSession, d: str) -> DataFrame:
    return _union([side_by_side(adjacency(s, d, g), variants.grid() | variants.lz_grid() | {k: c for k, c in variants.baselines().items() if g == "g5" or not k.startswith(("copy", "vn"))}, False).withColumn("graph", F.lit(g)).drop("read_seconds", "build_seconds") for g in ("g2", "g5")])


@query("variants_access")
def variants_access(s: SparkSession, d: str) -> DataFrame:
    """Size against time to read all lists in random order, and both as multiples of plain lists; Python baselines on the small graph."""
    parts = []
    for g in ("g1", "g2", "g5", "g7"):
        named = variants.evaluated() | ({n: c for n, c in variants.baselines().items() if g == "g5" or n in ("plain", "compact")})
        frame = side_by_side(adjacency(s, d, g), named)
        plain = frame.where("variant = 'plain'").select(F.col("bits").alias("_bits"), F.col("read_seconds").alias("_seconds"))
        parts.append(frame.crossJoin(F.broadcast(plain)).select(F.lit(g).alias("graph"), "variant", "bpe", (F.col("read_seconds") / F.col("edges")).alias("seconds_per_edge"), (F.col("_bits") / F.col("bits")).alias("times_smaller"), (F.col("read_seconds") / F.col("_seconds")).alias("times_slower"), "lossless"))
    return _union(parts)


@query("integers_kept")
def integers_kept(s: SparkSession, d: str) -> DataFrame:
    g = variants.grid()
    named = {"gaps": g["gaps"], "reorder": g["reorder"], "vnodes": variants.baselines()["vnodes"]}
    return _union([side_by_side(adjacency(s, d, n), named if n != "g6" else {k: c for k, c in named.items() if k != "vnodes"}, False).select(F.lit(n).alias("graph"), "variant", "plain_integers", "packed_integers", ((F.col("sequence_bits") + F.col("dictionary_bits")) / (32 * F.col("edges"))).alias("width_aware")) for n in ("g1", "g2", "g3", "g5", "g6")])


def _swept(ks: tuple[int, ...], exact: bool) -> dict[str, codecs.Codec]:
    named: dict[str, codecs.Codec] = {f"k={k}": GrammarCodec(gaps=True, cdict=True, noptrs=True, k=k) for k in ks}
    if exact:
        named["exact"] = GrammarCodec(gaps=True, cdict=True, noptrs=True, kernel="exact")
    return named | {"lz_gaps": variants.lz_grid()["lz_gaps"]}


@query("sweep_k")
def sweep_k(s: SparkSession, d: str) -> DataFrame:
    """Size, passes, rules and seconds of one grammar over all lists for each k, beside the exact method and phrases."""
    return side_by_side(_g5(s, d), _swept((1, 10, 100, 1000, 10_000), True), True, True).select("variant", "bpe", "passes", "rules", "build_seconds", "read_seconds", "lossless")


@query("sweep_k_g2")
def sweep_k_g2(s: SparkSession, d: str) -> DataFrame:
    """The sweep on customers' lists, dense lists and documents; the exact run, a pass per rule, on the dense ones."""
    asked = {"g1": _swept((100, 1000, 10_000), False), "g2": _swept((10, 100, 1000, 10_000), True), "g6": _swept((1000, 10_000), False)}
    return _union(_at_once(s, [lambda g=g, named=named: side_by_side(adjacency(s, d, g), named, False).select(F.lit(g).alias("graph"), "variant", "bpe", "passes", "rules", "build_seconds", "lossless") for g, named in asked.items()]))


@query("memory_budget_g1", "select cast(count(*) as bigint) as text, cast(ceil(count(*) * 0.03) as bigint) as table_slots, cast(10000 as bigint) as heap from {g1}")
def memory_budget_g1(s: SparkSession, d: str) -> DataFrame:
    held = measure.memory_budget(graph(s, d, "g1").count(), 0.03, 10_000)
    return s.createDataFrame([(held["text"], held["table"], held["heap"])], "text long, table_slots long, heap long")


@query("exact_gap")
def exact_gap(s: SparkSession, d: str) -> DataFrame:
    frame = sweep_k(s, d)
    exact = frame.where("variant = 'exact'").select(F.col("bpe").alias("exact_bpe"))
    return frame.where("variant like 'k=%'").crossJoin(F.broadcast(exact)).select("variant", "bpe", (F.col("bpe") / F.col("exact_bpe")).alias("times_exact"))


@query("sweep_memory")
def sweep_memory(s: SparkSession, d: str) -> DataFrame:
    """Size, passes and seconds to read of one grammar over all lists of a graph for each share of memory beside them."""
    named = {f"{100 * r:g}%": GrammarCodec(gaps=True, cdict=True, noptrs=True, kernel="serial", k=10_000, mem_ratio=r) for r in (0.01, 0.03, 0.05, 0.1, 0.5)}
    return _union(_at_once(s, [lambda g=g: side_by_side(adjacency(s, d, g), named, True, True).select(F.lit(g).alias("graph"), "variant", "bpe", "passes", "read_seconds", "lossless") for g in ("g1", "g2", "g5")]))


@query("sweep_alpha")
def sweep_alpha(s: SparkSession, d: str) -> DataFrame:
    named = {f"alpha={a}": GrammarCodec(gaps=True, cdict=True, noptrs=True, kernel="serial", k=10_000, load=a) for a in (0.4, 0.6, 0.8)}
    return _union([side_by_side(adjacency(s, d, g), named, False).select(F.lit(g).alias("graph"), "variant", "bpe", "passes", "lossless") for g in ("g2", "g5")])


@query("pass_log_g2")
def pass_log_g2(s: SparkSession, d: str) -> DataFrame:
    """Planned and carried out replacements of every pass until no pair repeats, for two k."""
    built = materialise(adjacency(s, d, "g2"))
    return _union(_at_once(s, [lambda k=k: gc.compress(built, k=k, gaps=True).log_frame().drop("seconds").withColumn("k", F.lit(k)) for k in (1000, 10_000)]))


@query("tradeoff_dictionary")
def tradeoff_dictionary(s: SparkSession, d: str) -> DataFrame:
    """Disk (C) and memory (dictionary, starts) in bits per edge as the dictionary's cap rises."""
    caps = {f"cap={c}": GrammarCodec(gaps=True, cdict=True, noptrs=True, k=200, max_rules=c) for c in (0, 100, 300, 1000, 3000)}
    frame = _union([side_by_side(adjacency(s, d, g), caps, False).withColumn("graph", F.lit(g)) for g in ("g2", "g6")])
    return frame.select("graph", "variant", "rules", (F.col("sequence_bits") / F.col("edges")).alias("disk_bpe"), ((F.col("dictionary_bits") + F.col("starts_bits")) / F.col("edges")).alias("ram_bpe"))


@query("tradeoff_replay")
def tradeoff_replay(s: SparkSession, d: str) -> DataFrame:
    return gc.replay(gc.compress(adjacency(s, d, "g2"), k=1000, gaps=True))


@query("wavelet_space")
def wavelet_space(s: SparkSession, d: str) -> DataFrame:
    named = {f"sample={x}": GrammarCodec(gaps=True, cdict=True, coding="wavelet", sample=x) for x in (8, 32, 128)} | {"sample=none": GrammarCodec(gaps=True, cdict=True, coding="wavelet", sample=None), "fixed width": GrammarCodec(gaps=True, cdict=True), "vnodes": variants.baselines()["vnodes"]}
    return side_by_side(_g5(s, d), named).select("variant", "bpe", "read_seconds", "lossless")


@query("wavelet_access_g1")
def wavelet_access_g1(s: SparkSession, d: str) -> DataFrame:
    """Bits and seconds per symbol of direct access, eight random places at a time, to the gaps of each piece, per sampling."""
    gapped = materialise(adjacency(s, d, "g1").select("node", lists.gap(F.col("syms")).cast("array<bigint>").alias("syms")))
    samples = s.createDataFrame([(8,), (32,), (128,), (0,)], "sample int")  # 0: none
    dealt = pieces.with_piece(gapped, pieces.cut(gapped, SIDE_EDGES, "stride")).crossJoin(F.broadcast(samples))

    def run(tab):
        import time

        import pyarrow as pa

        from grammargraph.functions.flat import Flat
        from grammargraph.operators import wavelet

        tab = tab.sort_by("node").combine_chunks()
        sample, c = tab.column("sample")[0].as_py(), Flat.from_arrow(pa.concat_arrays(tab.column("syms").chunks)).values
        tree, places = wavelet.build(c, sample or None), np.random.default_rng(1).integers(0, len(c), (200, 8))
        same = all((tree.access(p) == c[p]).all() for p in places[:20])
        began = time.perf_counter()
        for p in places:
            tree.access(p)
        row = {"sample": pa.array([sample], pa.int32()), "symbols": [len(c)], "bits": [tree.bits()], "seconds": [(time.perf_counter() - began) / places.size], "lossless": [same]}
        return pa.table(row)

    parts = dealt.groupBy("sample", "piece").applyInArrow(run, "sample int, symbols long, bits long, seconds double, lossless boolean")
    return materialise(parts.groupBy("sample").agg((F.sum("bits") / F.sum("symbols")).alias("bits_per_symbol"), F.avg("seconds").alias("seconds_per_access"), F.min("lossless").alias("lossless")))


def _dictionary_bits(made: gc.Compressed) -> int:
    """Bits of the compact dictionary of one grammar over all rows, laid out in one task."""
    first = made.first

    def run(batches):
        import pyarrow as pa

        parts = [np.column_stack([batch.column(i).to_numpy() for i in range(3)]) for batch in batches]
        rules = np.concatenate([np.empty((0, 3), np.int64), *parts])
        _, left, right = rules[np.argsort(rules[:, 0])].T
        yield pa.RecordBatch.from_pydict({"bits": [codecs.Dictionary.encode(first, left, right, "forest", True)[2]["dictionary"]]})

    return made.rules.select("sym", "left", "right").coalesce(1).mapInArrow(run, "bits long").agg(F.sum("bits")).first()[0] or 0


@query("hutucker_total")
def hutucker_total(s: SparkSession, d: str) -> DataFrame:
    """C under zero-order codes as a share of its fixed width, and the whole structure's bits per edge with either list starts."""
    import math

    def packed_in_all(built: DataFrame):
        packed = pieces.pack(built, GrammarCodec(gaps=True, cdict=True, noptrs=True, k=1000))
        every = F.aggregate(F.map_values("bits"), F.lit(0).cast("long"), lambda a, x: a + x)
        return packed.blobs.agg(F.count("*").alias("pieces"), F.sum("lists").alias("lists"), F.sum("edges").alias("edges"), F.sum(F.col("bits")["dictionary"]).alias("dictionary"), F.sum(every).alias("bits")).first()

    def row(name: str) -> tuple:
        built = materialise(adjacency(s, d, name))
        made, packed = _at_once(s, [lambda: gc.compress(built, k=1000, gaps=True), lambda: packed_in_all(built)])
        bounds = measure.entropy_bounds(pieces.symbol_counts(made.cseq)).first()
        width = bt.width_of(int(made.cseq.select(F.max(F.array_max("syms"))).first()[0]))
        low = math.ceil(bounds["hutucker_lower"])
        dictionary = packed["dictionary"] if packed["pieces"] == 1 else _dictionary_bits(made)  # one piece has the same grammar
        n, m = packed["lists"], packed["edges"]
        fixed = bounds["c"] * width
        return (name, *[100.0 * bounds[b] / fixed for b in ("huffman_lower", "hutucker_lower", "hutucker_upper")], (low + dictionary + n + low) / m, (low + dictionary + n * bt.log2_up(low + 1)) / m, packed["bits"] / m)

    rows = _at_once(s, [lambda name=name: row(name) for name in ("g2", "g5")])
    return s.createDataFrame(rows, "graph string, huffman_lower double, hutucker_lower double, hutucker_upper double, bitmaps_bpe double, pointers_bpe double, original_bpe double")


@query("hutucker_code_g5")
def hutucker_code_g5(s: SparkSession, d: str) -> DataFrame:
    """The real size of a Hu-Tucker coded C, tree shape (two bits a symbol) included, beside its bounds, in bits."""
    made = gc.compress(adjacency(s, d, "g5"), k=1000, gaps=True)
    counts = pieces.symbol_counts(made.cseq).orderBy("sym").toArrow().column("cnt").to_pylist()  # the alphabet of one grammar
    b, code = codecs.bounds(np.array(counts)), sum(x * n for x, n in zip(measure.hutucker_lengths(counts), counts))
    return s.createDataFrame([(len(counts), b["hutucker_lower"], 2 * len(counts) + code, b["hutucker_upper"], measure.huffman_bits(counts), b["entropy"])], "sigma long, hutucker_lower double, hutucker_code long, hutucker_upper double, huffman_code long, entropy double")


@query("bpe_components_g1")
def bpe_components_g1(s: SparkSession, d: str) -> DataFrame:
    built = materialise(adjacency(s, d, "g1"))
    return pieces.bits_by_component(pieces.pack(built, GrammarCodec(gaps=True, cdict=True, noptrs=True), pieces.cut(built, 8000)))


@query("compare_plain_g1")
def compare_plain_g1(s: SparkSession, d: str) -> DataFrame:
    built = materialise(adjacency(s, d, "g1"))
    small, plain = (pieces.bits_by_component(pieces.pack(built, c)) for c in (GrammarCodec(gaps=True, cdict=True, noptrs=True), codecs.PlainCodec()))
    return measure.compare(small, plain)


@query("community_cut_g5")
def community_cut_g5(s: SparkSession, d: str) -> DataFrame:
    """Links that leave their piece when nine pieces are cut by id, and after ordering nodes by community."""
    edges = materialise(graph(s, d, "g5"))
    named = materialise(ids.relabel(edges, communities.order(edges)))
    most = max(1, edges.count() // 9)
    return _union([communities.external_share(e, pieces.cut(lists.build(e), most)).withColumn("order", F.lit(n)) for n, e in (("by id", edges), ("by community", named))])


_PIECES = pieces.TASK_BYTES // pieces.KERNEL_BYTES


@query("budget_100tb", f"select edges, case when edges <= {budget.GLOBAL_EDGES} then 'global' else 'pieces after shared rules' end as strategy, piece as piece_edges, (edges + piece - 1) // piece as pieces, cast(8388608 as bigint) as max_rules, 16 * ((edges + piece - 1) // piece) as offsets_bytes, 16 * edges as shuffle_bytes from (select edges, greatest(1, least(edges, {_PIECES})) as piece from (select count(*) * x as edges from {{g4}}, (values (1), (1000), (1000000)) v(x) group by x union all select 6250000000000))")
def budget_100tb(s: SparkSession, d: str) -> DataFrame:
    """The runs for the order-part graph, for a thousand and a million of it, and for 100 TB of edges."""
    m = graph(s, d, "g4").count()
    rows = [(e, *astuple(budget.plan(e))) for e in (m, 1000 * m, 1_000_000 * m, 6_250_000_000_000)]
    return s.createDataFrame(rows, "edges long, strategy string, piece_edges long, pieces long, max_rules long, offsets_bytes long, shuffle_bytes long")


@query("order_effect")
def order_effect(s: SparkSession, d: str) -> DataFrame:
    """Bits per edge under natural, hashed and similarity order of the nodes, with and without gaps; the natural order of pages is that of their addresses."""
    parts = []
    for g in ("g5", "g1", "g7"):
        edges = materialise(graph(s, d, g))
        every = edges.select(F.col("src").alias("key")).union(edges.select("dst")).distinct()
        names = {"lexicographic" if g == "g7" else "natural": ids.natural(every), "hashed": ids.hashed(every), "signature": ids.by_signature(lists.build(edges, every.withColumnRenamed("key", "node"))).withColumnRenamed("node", "key")}
        named = {n: variants.grid()[n] for n in ("raw", "gaps")} | ({"copylist": codecs.CopyListCodec()} if g == "g5" else {})
        parts += [side_by_side(lists.build(ids.relabel(edges, n, "key")), named, False).select(F.lit(g).alias("graph"), F.lit(o).alias("order"), "variant", "bpe", "lossless") for o, n in names.items()]
    return _union(parts)


@query("traversal_times_g5")
def traversal_times_g5(s: SparkSession, d: str) -> DataFrame:
    """Seconds of whole depth- and breadth-first searches with restarts over nine pieces, beside reading every edge once, per graph and codec."""
    rows = []
    g1 = graph(s, d, "g1").selectExpr("src", "dst + 1000000000 as dst")
    for name, edges in {"g5": graph(s, d, "g5"), "g8": graph(s, d, "g8"), "g1 + transpose": g1.union(g1.select(F.col("dst").alias("src"), F.col("src").alias("dst")))}.items():
        built = materialise(lists.build(edges))
        m = built.select(F.sum(F.size("syms"))).first()[0]
        cut = pieces.cut(built, max(1, m // 9))
        for kind, codec in {"plain": codecs.PlainCodec(), "gaps_cdict_noptrs": GrammarCodec(gaps=True, cdict=True, noptrs=True), **({"copylist": codecs.CopyListCodec()} if name == "g5" else {})}.items():
            packed = pieces.pack(built, codec, cut)
            bits = sum(sum(r["bits"].values()) for r in packed.blobs.select("bits").collect())
            _, scan = measure.timed(lambda p=packed: pieces.edges(p).count())
            n, dfs = measure.timed(lambda p=packed: traverse.dfs(p).count())
            k, bfs = measure.timed(lambda p=packed: traverse.search(p, breadth=True).count())
            rows.append((name, kind, m, bits / m, scan, n, dfs, k, bfs))
    return s.createDataFrame(rows, "graph string, codec string, edges long, bpe double, scan_seconds double, dfs_nodes long, dfs_seconds double, bfs_nodes long, bfs_seconds double")


@query("io_model")
def io_model(s: SparkSession, d: str) -> DataFrame:
    """Blocks that the disk version moves by the model, beside the blocks that the passes really wrote."""
    log = gc.compress(adjacency(s, d, "g5"), k=1000, gaps=True, measured=True).log  # the table of every pass is written
    rows = [(len(log), log[0]["before"], b, measure.io_blocks(len(log), log[0]["before"], b, 1000), sum(-(-x["bytes"] // b) for x in log)) for b in (512, 4096)]
    return s.createDataFrame(rows, "passes long, symbols long, block long, blocks long, written_blocks long")


@query("semi_external_g1", "with d as (select src, count(*) as size from {g1} group by src) select cast(sum(size) as bigint) as edges, cast(ceil(sum(size) * 4 / 4096) as bigint) as scan_blocks, cast(sum(ceil(size * 4 / 4096)) as bigint) as random_blocks from d")
def semi_external_g1(s: SparkSession, d: str) -> DataFrame:
    return measure.semi_external(adjacency(s, d, "g1").select("node", F.size("syms").cast("long").alias("size")), 4096)


_LENGTHS = "select src as node, count(*) as n from {%s} group by src"


@query("symbols_expand_g2", _LENGTHS % "g2")
def symbols_expand_g2(s: SparkSession, d: str) -> DataFrame:
    """Every list's length from C and the rules alone: a symbol counts as many ids as its rule stands for."""
    made = gc.compress(adjacency(s, d, "g2"), k=1000, gaps=True)
    rules = made.rules.orderBy("sym").toArrow()  # the rules of one grammar
    left, right, turn = (rules.column(c).to_numpy() for c in ("left", "right", "pass"))
    size, first = np.ones(len(left), np.int64), made.first
    stands = lambda x: np.where(x < first, 1, size[np.maximum(x - first, 0)]) if len(size) else np.ones(len(x), np.int64)
    ends = np.append(np.flatnonzero(np.diff(turn)) + 1, len(turn))
    for i, j in zip(np.append(0, ends), ends):  # a pass pairs what was there before it
        size[i:j] = stands(left[i:j]) + stands(right[i:j])
    sent = s.sparkContext.broadcast(size)

    def lengths(batches):
        import pyarrow as pa

        from grammargraph.functions.flat import Flat

        for batch in batches:
            seqs = Flat.from_arrow(batch.column(1))
            rule = seqs.values >= first
            ids = np.ones(len(rule), np.int64)
            ids[rule] = sent.value[seqs.values[rule] - first]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(np.append(0, np.cumsum(ids))[seqs.offsets]))], names=["node", "n"])

    return made.cseq.select("node", "syms").mapInArrow(lengths, "node long, n long")


@query("pass_totals_g2", "select count(*) as before, true as falling, true as done_within_planned, true as rules_add_up from {g2}")
def pass_totals_g2(s: SparkSession, d: str) -> DataFrame:
    """What must hold in every run: passes shorten the text, carry out no more than planned, and make the rules that there are."""
    made = gc.compress(adjacency(s, d, "g2"), k=1000, gaps=True)
    checks = made.log_frame().agg(F.max("before").alias("before"), F.min(F.col("after") < F.col("before")).alias("falling"), F.min(F.col("done") <= F.col("planned")).alias("done_within_planned"), (F.sum("done") == made.rules.count()).alias("rules_add_up"))
    return checks


_NAMES = ", ".join(f"('{n}')" for n in (variants.grid() | variants.lz_grid() | variants.baselines()))


@query("lossless_all", f"select variant, (select count(*) from {{g5}}) as edges, true as lossless from (values {_NAMES}) t(variant)")
def lossless_all(s: SparkSession, d: str) -> DataFrame:
    frame = side_by_side(_g5(s, d), variants.grid() | variants.lz_grid() | variants.baselines(), False)
    return frame.select("variant", "edges", "lossless")


@query("duplicate_lists_g6", "select node, docs from (select min(src) as node, count(*) as docs from (select src, string_agg(dst, ',' order by dst) as k from {g6} group by src) group by k) where docs > 1")
def duplicate_lists_g6(s: SparkSession, d: str) -> DataFrame:
    return adjacency(s, d, "g6").groupBy("syms").agg(F.min("node").alias("node"), F.count("*").alias("docs")).where("docs > 1").select("node", "docs")


__all__ = ["side_by_side"]
