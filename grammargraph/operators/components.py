"""Connected components of an undirected edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.operators.scratch import shared_folder


def materialise(df: DataFrame) -> DataFrame:
    """Write df to the session's checkpoint folder; lost executors then cost no recomputation of its past."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, component) of every node that has an edge to another; component is the smallest reachable node.

    Each round hangs a node's larger neighbours on its smallest one, then flattens what hangs below; the
    number of rounds grows with the logarithm of the longest path. Edges with a null end are no edges.
    """
    pairs = edges.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x <> y")
    current = materialise(pairs.select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct())
    before = _state(current)
    for _ in range(max_rounds):
        both = current.union(current.select("b", "a"))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        lowest = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(lowest, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*").where("a <> b").distinct()
        current = materialise(small)
        after = _state(current)
        if after == before:
            return current.select(F.col("a").alias("node"), F.col("b").alias("component")).union(current.select("b", "b").distinct())
        before = after
    raise RuntimeError("components did not settle")
