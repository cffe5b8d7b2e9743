"""Cutting by community: nodes that share neighbours get neighbouring ids, so fewer links leave their piece."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.operators import ids, pieces
from grammargraph.operators.components import materialise


def labels(edges: DataFrame, rounds: int = 4) -> DataFrame:
    """(node, label) after some rounds in which every node takes its neighbours' most frequent label, ties to the smallest.

    Counts are summed per node and label before they meet, so a hub's neighbours do not.
    """
    both = materialise(edges.select("src", "dst").union(edges.select("dst", "src")).where("src <> dst").distinct())
    every = edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()
    state = materialise(every.withColumn("label", F.col("node")))
    for _ in range(rounds):
        votes = both.join(state.withColumnRenamed("node", "src"), "src").groupBy("dst", "label").agg(F.count("*").alias("n"))
        best = votes.groupBy(F.col("dst").alias("node")).agg(F.min_by("label", F.struct(-F.col("n"), "label")).alias("next"))
        state = materialise(state.join(best, "node", "left").select("node", F.coalesce("next", "label").alias("label")))
    return state


def order(edges: DataFrame, rounds: int = 4) -> DataFrame:
    """(node, id) with ids dense in the order of (label, node)."""
    return ids._dense(labels(edges, rounds), ["label", "node"]).select("node", "id")


def external_share(edges: DataFrame, cut: DataFrame) -> DataFrame:
    """(edges, outside, share): links whose target lies in another piece than their source."""
    piece = lambda c, name: pieces.locate(edges.select(F.col(c).alias("node")).distinct(), cut).select(F.col("node").alias(c), F.col("piece").alias(name))
    placed = edges.join(piece("src", "p"), "src").join(piece("dst", "q"), "dst", "left")
    outside = F.coalesce((F.col("p") != F.col("q")).cast("long"), F.lit(1).cast("long"))
    return placed.agg(F.count("*").alias("edges"), F.sum(outside).alias("outside"), F.avg(outside).alias("share"))
