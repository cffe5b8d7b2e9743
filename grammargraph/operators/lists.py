"""Adjacency lists: one row per node, built once, and their transforms as column expressions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def build(edges: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """(node, syms): each source's targets, sorted, each once. nodes(node) adds empty lists for those without targets.

    A hub's list is one array; segment() cuts lists that a task should not hold whole.
    """
    lists = edges.where("src is not null and dst is not null").groupBy(F.col("src").alias("node")).agg(F.sort_array(F.collect_set("dst")).alias("syms"))
    if nodes is None:
        return lists
    empty = F.expr("cast(array() as array<bigint>)")
    return nodes.select(F.col("node").cast("long").alias("node")).distinct().join(lists, "node", "left").select("node", F.coalesce("syms", empty).alias("syms"))


def build_segments(edges: DataFrame, most: int = 1 << 20) -> DataFrame:
    """(node, seg, syms): lists in segments of at most `most` targets, never a whole hub in one task.

    Edges are dealt by ranges of (src, dst), so that a hub spreads over several tasks; each task cuts what it
    sees. seg rises with the targets. Rows with one node are parts of one list and can be packed as they are.
    """
    ranges = edges.select("src", "dst").where("src is not null and dst is not null").distinct().repartitionByRange("src", "dst").sortWithinPartitions("src", "dst")

    def run(batches):
        from pyspark import TaskContext

        base, rest, number = TaskContext.get().partitionId() << 32, pa.table({"src": pa.array([], pa.int64()), "dst": pa.array([], pa.int64())}), 0
        for batch in _with_end(batches):
            if batch is not None:
                rest = pa.concat_tables([rest, pa.table({"src": batch.column(0).cast("int64"), "dst": batch.column(1).cast("int64")})])
                if rest.num_rows < most:
                    continue
            src, dst = rest.column("src").to_numpy(), rest.column("dst").to_numpy()
            first = np.flatnonzero(np.concatenate(([True], src[1:] != src[:-1]))) if len(src) else np.empty(0, np.int64)
            place = np.arange(len(src)) - np.repeat(first, np.diff(np.append(first, len(src))))
            starts = np.flatnonzero(place % most == 0)
            ends = np.append(starts[1:], len(src))
            if batch is not None:  # the last segment may go on in the next batch
                starts, ends, rest = starts[:-1], ends[:-1], rest.slice(int(starts[-1]))
            if len(starts):
                offsets = np.append(starts, ends[-1])
                yield pa.RecordBatch.from_arrays([pa.array(src[starts]), pa.array(base + number + np.arange(len(starts))), pa.ListArray.from_arrays(pa.array(offsets - offsets[0], pa.int32()), pa.array(dst[offsets[0] : offsets[-1]]))], names=["node", "seg", "syms"])
                number += len(starts)

    return ranges.mapInArrow(run, "node long, seg long, syms array<bigint>")


def _with_end(batches):
    yield from batches
    yield None


def edges_of(lists: DataFrame) -> DataFrame:
    return lists.select(F.col("node").alias("src"), F.explode("syms").alias("dst"))


def gap(syms: Column) -> Column:
    """First value, then differences."""
    return F.transform(syms, lambda x, i: F.when(i == 0, x).otherwise(x - F.get(syms, i - 1)))


def ungap(lists: DataFrame, syms: str = "syms") -> DataFrame:
    """Undo gaps by a running sum inside each list."""
    flat = lists.select("node", F.posexplode(syms).alias("_p", "_g"))
    summed = flat.selectExpr("node", "_p", "sum(_g) over (partition by node order by _p) as _v")
    back = summed.groupBy("node").agg(F.transform(F.sort_array(F.collect_list(F.struct("_p", "_v"))), lambda s: s["_v"]).alias(syms))
    return lists.select("node").join(back, "node", "left").select("node", F.coalesce(syms, F.expr("cast(array() as array<bigint>)")).alias(syms))


def segment(lists: DataFrame, most: int) -> DataFrame:
    """(node, seg, syms) with at most `most` symbols a row; empty lists keep one empty row."""
    starts = F.sequence(F.lit(0), F.greatest(F.floor((F.size("syms") - 1) / F.lit(most)), F.lit(0)).cast("int"))
    cut = lists.select("node", "syms", F.explode(starts).alias("seg"))
    return cut.select("node", "seg", F.slice("syms", F.col("seg") * most + 1, most).alias("syms"))


def join_segments(segments: DataFrame) -> DataFrame:
    parts = segments.groupBy("node").agg(F.sort_array(F.collect_list(F.struct("seg", "syms"))).alias("x"))
    return parts.select("node", F.flatten(F.transform("x", lambda s: s["syms"])).alias("syms"))


def materialize_sequence(lists: DataFrame, markers: bool = True, piece: Column | None = None) -> DataFrame:
    """(piece, pos, sym): the lists one after another in node order, each led by -node if markers (+1 keeps node 0 apart).

    Positions count inside a piece, each numbered in one task; without pieces, the whole sequence is numbered by
    sorted ranges and their totals.
    """
    from grammargraph.operators.pieces import running

    lead = F.array(-F.col("node") - 1) if markers else F.expr("cast(array() as array<bigint>)")
    whole = F.concat(lead, "syms")
    if piece is None:
        placed = running(lists.select("node", whole.alias("syms"), F.size(whole).cast("long").alias("_n")), "node", "_n")
        return placed.select(F.lit(0).alias("piece"), "before", F.posexplode("syms").alias("i", "sym")).selectExpr("piece", "cast(before + i as long) as pos", "sym")
    rows = lists.select(piece.alias("piece"), "node", F.posexplode(whole).alias("i", "sym"))
    return rows.selectExpr("piece", "row_number() over (partition by piece order by node, i) - 1 as pos", "sym")


def adjacent_pairs(lists: DataFrame) -> DataFrame:
    """(node, pos, a, b) of all neighbouring symbols: the row form of pair counting, for checks and ad hoc queries."""
    several = lists.where(F.size("syms") >= 2)
    pairs = F.arrays_zip(F.slice("syms", F.lit(1), F.size("syms") - 1).alias("a"), F.slice("syms", F.lit(2), F.size("syms") - 1).alias("b"))
    return several.select("node", F.posexplode(pairs).alias("pos", "p")).select("node", "pos", "p.a", "p.b")
