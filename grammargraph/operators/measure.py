"""Measures: sizes, bounds, access and traversal times, profiles and extrapolations."""

from __future__ import annotations

import heapq
import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grammargraph.operators import pieces


def profile(edges: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """(n, m, mean_degree, plain_bytes, empty_lists): nodes are those given, or all ends of edges."""
    every = nodes.select("node") if nodes is not None else edges.select(F.col("src").alias("node")).union(edges.select("dst"))
    n = every.distinct().agg(F.count("*").alias("n"))
    m = edges.agg(F.count("*").alias("m"), F.countDistinct("src").alias("_s"))
    return n.crossJoin(m).selectExpr("n", "m", "m / n as mean_degree", "4 * (n + m) as plain_bytes", "n - _s as empty_lists")


def entropy_bounds(counts: DataFrame) -> DataFrame:
    """(sigma, c, entropy, huffman_lower, hutucker_lower, hutucker_upper) in bits from counts(sym, cnt)."""
    total = counts.agg(F.sum("cnt").alias("c"), F.count("*").alias("sigma"))
    h = counts.crossJoin(F.broadcast(total)).groupBy("c", "sigma").agg(F.sum(F.col("cnt") * F.log2(F.col("c") / F.col("cnt"))).alias("entropy"))
    return h.selectExpr("sigma", "c", "entropy", "sigma * log2(sigma) + entropy as huffman_lower", "2 * sigma + entropy as hutucker_lower", "2 * sigma + entropy + 2 * c as hutucker_upper")


def huffman_bits(counts: list[int]) -> int:
    """Code bits of an optimal prefix code."""
    heap = list(counts)
    heapq.heapify(heap)
    bits = counts[0] if len(counts) == 1 else 0
    while len(heap) > 1:
        both = heapq.heappop(heap) + heapq.heappop(heap)
        bits += both
        heapq.heappush(heap, both)
    return bits


def hutucker_lengths(weights: list[int]) -> list[int]:
    """Depths of the optimal order-preserving code.

    The first neighbours whose outer weights do not fall become one, which moves left past all lighter ones;
    the depths in the tree of these steps are those of an ordered one. Only the place where a step changed the
    row is looked at again; the row is two stacks that meet there, so that a step moves what it passes only.
    """
    n = len(weights)
    if n < 2:
        return [1] * n
    row, pairs = [(w, i) for i, w in enumerate(weights)], []
    done, ahead = row[:2], row[:1:-1]
    while len(done) > 1:
        while ahead and done[-2][0] > ahead[-1][0]:
            done.append(ahead.pop())
        b, right = done.pop()
        a, left = done.pop()
        while done and done[-1][0] < a + b:
            ahead.append(done.pop())
        ahead.append((a + b, n + len(pairs)))
        pairs.append((left, right))
        while ahead and len(done) < 2:
            done.append(ahead.pop())
    depth = [0] * (n + len(pairs))
    for i in range(len(pairs) - 1, -1, -1):  # a pair is made after what it holds
        for child in pairs[i]:
            depth[child] = depth[n + i] + 1
    return depth[:n]


def timed(action: Callable[[], object]) -> tuple[object, float]:
    began = time.perf_counter()
    out = action()
    return out, time.perf_counter() - began


def io_blocks(passes: int, symbols: int, block: int, k: int) -> int:
    """Blocks that the disk version moves at worst: passes * (symbols / block + k)."""
    return passes * (-(-symbols // block) + k)


def semi_external(degrees: DataFrame, block: int, id_bytes: int = 4) -> DataFrame:
    """(edges, scan_blocks, random_blocks) of plain lists on disk with the nodes in memory, from degrees(node, size).

    A scan reads all m ids once; reading the lists apart in any order touches each one's own blocks.
    """
    each = F.when(F.col("size") > 0, F.ceil(F.col("size") * id_bytes / F.lit(block))).otherwise(0)
    total = degrees.agg(F.sum("size").alias("edges"), F.sum(each).alias("random_blocks"))
    return total.select(F.col("edges").cast("long").alias("edges"), F.ceil(F.col("edges") * id_bytes / F.lit(block)).alias("scan_blocks"), F.col("random_blocks").cast("long").alias("random_blocks"))


def memory_budget(symbols: int, mem_ratio: float, k: int) -> dict[str, int]:
    """Integers held while building: the text, the table's share, and a heap of k."""
    return {"text": symbols, "table": math.ceil(symbols * mem_ratio), "heap": k}


def extrapolate(spark: SparkSession, rows: list[tuple[str, int, float, float]]) -> DataFrame:
    """(name, edges, ram_bytes, disk_bytes, plain_bytes, speedup) of rows (name, edges, ram bits, disk bits per edge)."""
    table = spark.createDataFrame(rows, "name string, edges long, ram double, disk double")
    return table.selectExpr("name", "edges", "ram * edges / 8 as ram_bytes", "disk * edges / 8 as disk_bytes", "4D * edges as plain_bytes", "32 / disk as speedup")


def compare(left: DataFrame, right: DataFrame) -> DataFrame:
    """(component, left_bits, right_bits, times_smaller) of two bits_by_component frames, totals included."""
    joined = left.select("component", F.col("bits").alias("left_bits")).join(right.select("component", F.col("bits").alias("right_bits")), "component", "full")
    return joined.withColumn("times_smaller", F.col("right_bits") / F.col("left_bits"))


def lossless(packed: pieces.Packed, edges: DataFrame) -> bool:
    """Whether the packed graph has exactly the given edges."""
    out = pieces.edges(packed)
    return out.exceptAll(edges.select("src", "dst")).isEmpty() and edges.select("src", "dst").exceptAll(out).isEmpty()


def locality(links: DataFrame) -> DataFrame:
    """(links, inside, share): links(url, target) whose ends share their host."""
    host = lambda c: F.regexp_extract(c, r"^[a-zA-Z]+://([^/?#]*)", 1)
    same = (F.lower(host("url")) == F.lower(host("target"))).cast("long")
    return links.agg(F.count("*").alias("links"), F.sum(same).alias("inside"), F.avg(same).alias("share"))
