"""Pieces: runs of consecutive nodes, cut by edges, packed apart, found again by a small table of first nodes."""

from __future__ import annotations

import json
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.functions import bits as bt
from grammargraph.functions.flat import Flat
from grammargraph.operators import codecs
from grammargraph.operators.components import materialise

#: Nodes whose degrees one task walks through for the exact greedy cut; for more of them it is refused.
GREEDY_NODES = 100_000_000
#: Bytes a vector kernel holds per edge of a piece - symbols, positions, both sides, pair keys and a sort buffer - and those of a task.
KERNEL_BYTES = 80
TASK_BYTES = 4 << 30
#: Asked nodes that are sent to all pieces, 8 bytes each; more of them travel to their pieces instead.
ASKED = 4_000_000
_PIECE = "piece int, first_node long, last_node long, edges long"


def _greedy(most: int):
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("node")
        node, size = table.column("node").to_numpy(), table.column("size").to_numpy()
        total = np.concatenate(([0], np.cumsum(size)))
        rows, i = [], 0
        while i < len(node):
            j = max(int(np.searchsorted(total, total[i] + most, "right")) - 1, i + 1)
            rows.append((len(rows), int(node[i]), int(node[j - 1]), int(total[j] - total[i])))
            i = j
        columns = list(zip(*rows)) if rows else [[]] * 4
        return pa.table({n: pa.array(c, t) for n, c, t in zip(("piece", "first_node", "last_node", "edges"), columns, (pa.int32(), pa.int64(), pa.int64(), pa.int64()))})

    return run


def cut(lists: DataFrame, most: int, method: str = "greedy") -> DataFrame:
    """(piece, first_node, last_node, edges): consecutive nodes, closed just before `most` edges would be passed.

    A list above the limit is a piece of its own. "greedy" is exact and walks the degrees (16 bytes a node)
    in one task, for GREEDY_NODES nodes at most; "stride" deals nodes by their cumulated edges at any size, so a
    piece may exceed the limit by one list.
    """
    sizes = lists.select("node", F.size("syms").cast("long").alias("size"))
    if method == "greedy":
        if (n := sizes.count()) > GREEDY_NODES:
            raise ValueError(f"{n} nodes are too many for one task; cut by stride")
        return sizes.withColumn("g", F.lit(0)).groupBy("g").applyInArrow(_greedy(most), _PIECE)
    summed = running(sizes, "node", "size")
    return summed.withColumn("s", F.floor(F.col("before") / F.lit(most))).groupBy("s").agg(F.min("node").alias("first_node"), F.max("node").alias("last_node"), F.sum("size").alias("edges")).selectExpr("cast(row_number() over (order by s) - 1 as int) as piece", "first_node", "last_node", "edges")


def running(rows: DataFrame, order: str, value: str) -> DataFrame:
    """rows with `before`, the sum of value over all smaller ones in order: sorted ranges, their totals, then shifts."""
    spread = rows.repartitionByRange(order).sortWithinPartitions(order)
    placed = materialise(spread.withColumn("_part", F.spark_partition_id()))
    inside = placed.selectExpr("*", f"sum({value}) over (partition by _part order by {order}) - {value} as _in")
    totals = placed.groupBy("_part").agg(F.sum(value).alias("_n")).selectExpr("_part", "sum(_n) over (order by _part) - _n as _shift")
    return inside.join(F.broadcast(totals), "_part").withColumn("before", F.col("_in") + F.col("_shift")).drop("_part", "_in", "_shift")


def locate(nodes: DataFrame, pieces: DataFrame) -> DataFrame:
    """nodes with `piece` and `offset`, the node's distance from the piece's first: the last piece that starts at or before it.

    The table of first nodes has a row a piece (about 100,000 of them at 10^12 edges) and is broadcast.
    """
    first = sorted((r["first_node"], r["piece"]) for r in pieces.select("first_node", "piece").collect())
    sent = nodes.sparkSession.sparkContext.broadcast((np.array([f for f, _ in first], np.int64), np.array([p for _, p in first], np.int32)))

    def run(batches):
        starts, names = sent.value
        for batch in batches:
            node = batch.column(0).to_numpy()
            at = np.searchsorted(starts, node, "right") - 1
            ok = at >= 0
            yield pa.RecordBatch.from_pydict({"node": node[ok], "piece": names[at[ok]], "offset": node[ok] - starts[at[ok]]})

    return nodes.select(F.col("node").cast("long")).where("node is not null").mapInArrow(run, "node long, piece int, offset long")


@dataclass
class Packed:
    """blobs(piece, first_node, last_node, lists, edges, blob, bits, meta) of one codec."""

    blobs: DataFrame
    codec: codecs.Codec

    def pieces(self) -> DataFrame:
        return self.blobs.select("piece", "first_node", "last_node", "edges")


_BLOB = "piece int, first_node long, last_node long, lists long, edges long, blob binary, bits map<string,long>, meta string"


def with_piece(rows: DataFrame, pieces: DataFrame) -> DataFrame:
    """rows(node, syms) with their piece, found in the broadcast table of first nodes; nothing is shuffled."""
    first = sorted((r["first_node"], r["piece"]) for r in pieces.select("first_node", "piece").collect())
    sent = rows.sparkSession.sparkContext.broadcast((np.array([f for f, _ in first], np.int64), np.array([p for _, p in first], np.int32)))

    def run(batches):
        starts, names = sent.value
        for batch in batches:
            at = np.searchsorted(starts, batch.column(0).to_numpy(), "right") - 1
            ok = at >= 0
            out = batch.filter(pa.array(ok))
            yield pa.RecordBatch.from_arrays([*out.columns, pa.array(names[at[ok]] if len(names) else np.empty(0, np.int32))], names=["node", "syms", "piece"])

    return rows.select("node", "syms").mapInArrow(run, "node long, syms array<bigint>, piece int")


def _encode(codec: codecs.Codec):
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("node").combine_chunks()
        node = table.column("node").to_numpy()
        lists = Flat.from_arrow(pa.concat_arrays(table.column("syms").chunks))
        blob, size, meta = codecs.to_blob(codec, lists, node)
        row = {"piece": [table.column("piece")[0].as_py()], "first_node": [int(node[0])], "last_node": [int(node[-1])], "lists": [len(node)], "edges": [len(lists.values)], "blob": [blob], "bits": [list(size.items())], "meta": [json.dumps(meta)]}
        kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.map_(pa.string(), pa.int64()), pa.string())
        return pa.table({n: pa.array(v, t) for (n, v), t in zip(row.items(), kinds)})

    return run


def pack(lists: DataFrame, codec: codecs.Codec, pieces: DataFrame | None = None) -> Packed:
    """Encode each piece's lists apart. One shuffle by piece, then no exchange.

    Without pieces, lists that one task can hold are one piece, and others are cut by stride to what it can hold.
    """
    rows = lists.select("node", F.col("syms").cast("array<bigint>").alias("syms"))
    if pieces is None and int(rows.select(F.sum(F.size("syms"))).first()[0] or 0) > TASK_BYTES // KERNEL_BYTES:
        rows = materialise(rows)
        pieces = cut(rows, TASK_BYTES // KERNEL_BYTES, "stride")
    if pieces is None:
        dealt = rows.withColumn("piece", F.lit(0))
    else:
        dealt = with_piece(rows, pieces)
    return Packed(materialise(dealt.groupBy("piece").applyInArrow(_encode(codec), _BLOB)), codec)


def edges(packed: Packed, unordered: bool = False) -> DataFrame:
    """(src, dst): all lists decoded, piece by piece; unordered takes a wavelet tree's lists as multisets."""
    codec = packed.codec
    read = (lambda *a: codecs.read_unordered(codec, *a)) if unordered else codec.read

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                meta, arrays = bt.load(row["blob"])
                nodes = codecs.nodes_of(meta, arrays)
                out = read(meta, arrays, np.arange(len(nodes)))
                yield pa.RecordBatch.from_pydict({"src": np.repeat(nodes, out.sizes), "dst": out.values})

    return packed.blobs.select("blob").mapInArrow(run, "src long, dst long")


def _lists_of(codec: codecs.Codec, blob: bytes, want: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, neighbour) pairs of those of the sorted wanted nodes that the piece has."""
    meta, arrays = bt.load(blob)
    have = codecs.nodes_of(meta, arrays)
    low, high = np.searchsorted(have, want), np.searchsorted(have, want, "right")  # a hub has several rows
    at = np.repeat(low - np.concatenate(([0], np.cumsum(high - low)[:-1])), high - low) + np.arange((high - low).sum())
    out = codec.read(meta, arrays, at)
    return np.repeat(have[at], out.sizes), out.values


def neighbors(packed: Packed, nodes: DataFrame) -> DataFrame:
    """(node, nbr) of the asked nodes. Pieces stay where they are: the asked nodes are sent to them, and only asked lists are expanded.

    More than ASKED nodes travel to their pieces by a shuffle, after pieces that nobody asks have been left out.
    """
    codec, asked = packed.codec, nodes.select(F.col("node").cast("long").alias("node")).where("node is not null").distinct()
    few = asked.limit(ASKED + 1).toArrow().column("node").to_numpy()
    if len(few) <= ASKED:
        bounds = packed.blobs.select("piece", "first_node", "last_node").toArrow().to_pydict()  # a row a piece
        want = np.sort(few)
        met = np.searchsorted(want, bounds["last_node"], "right") > np.searchsorted(want, bounds["first_node"])
        blobs = packed.blobs.select("piece", "first_node", "last_node", "blob")
        if met.sum() <= 1000:
            blobs = blobs.where(F.col("piece").isin([p for p, m in zip(bounds["piece"], met) if m]))
        sent = packed.blobs.sparkSession.sparkContext.broadcast(want)

        def look(batches):
            for batch in batches:
                for row in batch.to_pylist():
                    low, high = np.searchsorted(sent.value, [row["first_node"], row["last_node"] + 1])
                    if low < high:
                        node, nbr = _lists_of(codec, row["blob"], sent.value[low:high])
                        yield pa.RecordBatch.from_pydict({"node": node, "nbr": nbr})

        return blobs.drop("piece").mapInArrow(look, "node long, nbr long")
    placed = materialise(locate(asked, packed.pieces()).select("piece", "node"))
    held = packed.blobs.select("piece", "blob").join(F.broadcast(placed.select("piece").distinct()), "piece", "left_semi")  # a row a piece

    def run(key, left: pa.Table, right: pa.Table) -> pa.Table:
        node = nbr = np.empty(0, np.int64)
        if left.num_rows and right.num_rows:
            node, nbr = _lists_of(codec, left.column("blob")[0].as_py(), np.unique(right.column("node").to_numpy()))
        return pa.table({"node": node, "nbr": nbr})

    return held.groupBy("piece").cogroup(placed.groupBy("piece")).applyInArrow(run, "node long, nbr long")


def has_edge(packed: Packed, pairs: DataFrame) -> DataFrame:
    """pairs(src, dst) that are edges: their lists are read, the rest is a semi join."""
    found = neighbors(packed, pairs.select(F.col("src").alias("node")))
    return pairs.join(found.select(F.col("node").alias("src"), F.col("nbr").alias("dst")), ["src", "dst"], "left_semi")


def bits_by_component(packed: Packed) -> DataFrame:
    """(component, bits, edges, bpe) summed over the pieces, 64 bits a piece for the table of first nodes, with a total row."""
    parts = packed.blobs.select("edges", F.explode(F.map_concat("bits", F.create_map(F.lit("pieces"), F.lit(64).cast("long")))).alias("component", "bits"))
    m = packed.blobs.agg(F.sum("edges").alias("m"))
    summed = parts.rollup("component").agg(F.sum("bits").alias("bits")).withColumn("component", F.coalesce("component", F.lit("total")))
    return summed.crossJoin(F.broadcast(m)).select("component", "bits", F.col("m").alias("edges"), (F.col("bits") / F.col("m")).alias("bpe"))


def random_access(packed: Packed, seed: int = 1) -> DataFrame:
    """(piece, edges, seconds): every list read alone in a seeded random order inside its piece, timed in the kernel."""
    codec = packed.codec

    def run(batches):
        import time

        for batch in batches:
            for row in batch.to_pylist():
                meta, arrays = bt.load(row["blob"])
                order = np.random.default_rng(seed).permutation(row["lists"])
                began, edges = time.perf_counter(), 0
                for i in range(0, len(order), 256):
                    edges += len(codec.read(meta, arrays, order[i : i + 256]).values)
                yield pa.RecordBatch.from_pydict({"piece": pa.array([row["piece"]], pa.int32()), "edges": [edges], "seconds": [time.perf_counter() - began]})

    return packed.blobs.select("piece", "lists", "blob").mapInArrow(run, "piece int, edges long, seconds double")


def symbol_counts(lists: DataFrame, syms: str = "syms") -> DataFrame:
    """(sym, cnt) over all lists."""
    return lists.select(F.explode(syms).alias("sym")).groupBy("sym").agg(F.count("*").alias("cnt"))


def bitmap_words(lists: DataFrame) -> DataFrame:
    """(which, block, ones_before, word_bits): the two bit vectors of list starts as rows of 64 bits, without any kernel."""
    placed = running(lists.select("node", F.size("syms").cast("long").alias("size")), "node", "size")
    ordered = running(placed.withColumn("one", F.lit(1)).drop("before"), "node", "one").withColumnRenamed("before", "i")
    starts = ordered.join(placed.select("node", F.col("before").alias("start")), "node")
    b1 = starts.where("size > 0").selectExpr("'b1' as which", "i as bit")
    b2 = starts.where("size > 0").selectExpr("'b2' as which", "start as bit")
    words = b1.union(b2).withColumn("block", F.floor(F.col("bit") / 64)).groupBy("which", "block").agg(F.count("*").alias("ones"))
    return words.selectExpr("which", "block", "sum(ones) over (partition by which order by block) - ones as ones_before", "ones")



__all__ = ["Packed", "bitmap_words", "bits_by_component", "cut", "edges", "has_edge", "locate", "neighbors", "pack", "random_access", "running", "symbol_counts", "with_piece"]
