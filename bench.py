"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Every query is run once to the end (a no-op sink) after one warm-up of the session. Beside seconds, the build
throughput of the pair grammar is given in plain bytes - 4 per node and edge - per second.
"""

from __future__ import annotations

import json
import os
import sys
import time

from grammargraph.operators import compress, lists, pieces
from grammargraph.operators.codecs import GrammarCodec, PlainCodec
from grammargraph.plans import catalog, measures, relational  # noqa: F401
from grammargraph.session import local

HEADLINE = [
    "edges_g1", "adjacency_g1", "pair_counts_g2", "top_pairs_g2_gaps", "roundtrip_gaps_cdict_noptrs_g2", "roundtrip_pieces_gaps_cdict_noptrs_g1",
    "roundtrip_lz_gaps_g2", "roundtrip_wavelet_g2", "roundtrip_global_gaps_g1", "neighbors_g1", "bfs_g5", "scc_g5", "wcc_g1", "dfs_g5", "hits_g5", "piece_cut_g1", "huffman_bounds_gaps_g2",
]


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = local()
    catalog.QUERIES["edges_g2"](spark, sf).write.format("noop").mode("overwrite").save()
    seconds: dict[str, float] = {}
    for name in sys.argv[1:] or HEADLINE:
        began = time.perf_counter()
        catalog.QUERIES[name](spark, sf).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    extra: dict[str, float] = {}
    built = lists.build(catalog.graph(spark, sf, "g1")).cache()
    n, m = built.count(), built.selectExpr("sum(size(syms))").first()[0]
    for name, cut in (("one piece", None), ("pieces", max(1, m // 8))):
        began = time.perf_counter()
        packed = pieces.pack(built, GrammarCodec(gaps=True, cdict=True, noptrs=True), pieces.cut(built, cut) if cut else None)
        took = time.perf_counter() - began
        bits = sum(sum(r["bits"].values()) for r in packed.blobs.select("bits").collect())
        access = pieces.random_access(packed).selectExpr("sum(seconds) / sum(edges)").first()[0]
        extra |= {f"g1 {name}: build MB/s": round(4e-6 * (n + m) / took, 2), f"g1 {name}: bits per edge": round(bits / m, 3), f"g1 {name}: microseconds per edge read": round(1e6 * access, 3)}
    plain = pieces.random_access(pieces.pack(built, PlainCodec())).selectExpr("sum(seconds) / sum(edges)").first()[0]
    extra["g1 plain lists: microseconds per edge read"] = round(1e6 * plain, 3)
    began = time.perf_counter()
    made = compress.compress(built, k=10_000, gaps=True)  # until no pair repeats
    extra |= {"g1 all rows: build MB/s": round(4e-6 * (n + m) / (time.perf_counter() - began), 2), "g1 all rows: passes": len(made.log)}
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf, "figures": extra}))


if __name__ == "__main__":
    main()
