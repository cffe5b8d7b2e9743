"""Dense node ids: lexicographic by key, hashed, or as given; without a global window."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grammargraph.operators.components import materialise


def _dense(keys: DataFrame, order: list[Column | str], base: int = 0) -> DataFrame:
    """keys with id, counted in order: range partitions are sorted, counted, and shifted by the counts before them."""
    spread = keys.repartitionByRange(*order).sortWithinPartitions(*order)
    placed = materialise(spread.withColumn("_part", F.spark_partition_id()).withColumn("_place", F.monotonically_increasing_id()))
    counts = placed.groupBy("_part").agg(F.count("*").alias("_n"), F.min("_place").alias("_first"))
    # one row a partition
    before = counts.selectExpr("_part", "_first", f"sum(_n) over (order by _part) - _n + {base} as _before")
    return placed.join(F.broadcast(before), "_part").withColumn("id", (F.col("_place") - F.col("_first") + F.col("_before")).cast("long")).drop("_part", "_place", "_first", "_before")


def lexicographic(keys: DataFrame, key: str = "key", base: int = 0) -> DataFrame:
    """(key, id) of the distinct keys, ids dense in byte order. Null keys get no id."""
    return _dense(keys.select(key).where(F.col(key).isNotNull()).distinct(), [key], base)


def hashed(keys: DataFrame, key: str = "key", seed: int = 0, base: int = 0) -> DataFrame:
    """(key, id) in a seeded random order."""
    mixed = keys.select(key).where(F.col(key).isNotNull()).distinct().withColumn("_h", F.xxhash64(F.lit(seed), key))
    return _dense(mixed, ["_h", key], base).drop("_h")


def natural(keys: DataFrame, key: str = "key") -> DataFrame:
    """(key, id) with the keys, which must be numbers, as they are."""
    return keys.select(key).where(F.col(key).isNotNull()).distinct().withColumn("id", F.col(key).cast("long"))


def host_reversed(url: Column) -> Column:
    """Sort key that puts pages of one domain together: host labels from the last to the first, then the rest."""
    host = F.regexp_extract(url, r"^[a-zA-Z]+://([^/?#:]*)", 1)
    rest = F.regexp_replace(url, r"^[a-zA-Z]+://[^/?#]*", "")
    return F.concat_ws("", F.array_join(F.reverse(F.split(F.lower(host), r"\.")), "."), rest)


def by_signature(lists: DataFrame, width: int = 4) -> DataFrame:
    """(node, id): nodes ordered by their first targets, so that similar lists get neighbouring ids."""
    signed = lists.select("node", F.slice("syms", 1, width).alias("_sig"))
    return _dense(signed, ["_sig", "node"]).drop("_sig")


def relabel(edges: DataFrame, names: DataFrame, key: str = "node") -> DataFrame:
    """Edges with both ends renamed by names(key, id); ends without a name keep none and the edge is dropped."""
    left = names.select(F.col(key).alias("src"), F.col("id").alias("_s"))
    right = names.select(F.col(key).alias("dst"), F.col("id").alias("_d"))
    return edges.join(left, "src").join(right, "dst").select(F.col("_s").alias("src"), F.col("_d").alias("dst"))
