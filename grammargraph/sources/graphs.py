"""Graphs of the given tables as edges(src, dst), each edge once. Rows with a null end are no edges."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grammargraph.operators import ids
from grammargraph.sources.tables import links, table


def _edges(df: DataFrame, src: str, dst: str) -> DataFrame:
    return df.selectExpr(f"cast({src} as long) as src", f"cast({dst} as long) as dst").where("src is not null and dst is not null").distinct()


def g1(spark: SparkSession, d: str) -> DataFrame:
    """Customer to part."""
    items = table(spark, d, "lineitem", "l_orderkey", "l_partkey")
    return _edges(table(spark, d, "orders", "o_orderkey", "o_custkey").join(items, F.col("o_orderkey") == F.col("l_orderkey")), "o_custkey", "l_partkey")


def g2(spark: SparkSession, d: str) -> DataFrame:
    """Supplier to part."""
    return _edges(table(spark, d, "lineitem", "l_suppkey", "l_partkey"), "l_suppkey", "l_partkey")


def g3(spark: SparkSession, d: str) -> DataFrame:
    """Part to supplier, the transpose of g2."""
    return transpose(g2(spark, d))


def g4(spark: SparkSession, d: str) -> DataFrame:
    """Order to part."""
    return _edges(table(spark, d, "lineitem", "l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def next_in_order(df: DataFrame, value: str, order: list[str], bucket: F.Column) -> DataFrame:
    """(value, next value) along a total order, without one task that sees all rows.

    Rows are dealt by bucket, which must rise with the order; inside a bucket a window looks ahead, and each
    bucket's last row is tied to the first row of the next bucket that has any.
    """
    rows = df.select(F.col(value).alias("v"), F.struct(*order).alias("o"), bucket.alias("b"))
    within = rows.selectExpr("v", "lead(v) over (partition by b order by o) as w", "b").where("w is not null").select("v", "w")
    edge = rows.groupBy("b").agg(F.min_by("v", "o").alias("first"), F.max_by("v", "o").alias("last"))
    across = edge.selectExpr("last as v", "lead(first) over (order by b) as w").where("w is not null")  # one row a bucket
    return within.union(across)


def g5(spark: SparkSession, d: str) -> DataFrame:
    """User to the user of the next event."""
    events = table(spark, d, "events", "user_id", "ts", "event_id")
    return _edges(next_in_order(events, "user_id", ["ts", "event_id"], F.date_trunc("day", "ts")), "v", "w")


def _words(spark: SparkSession, d: str) -> DataFrame:
    """(doc_id, words) of the documents' lower-cased words."""
    docs = table(spark, d, "documents", "doc_id", "text").where("text is not null")
    return docs.select("doc_id", F.filter(F.split(F.lower("text"), "[ \n\t\r]+"), lambda w: w != "").alias("words"))


def tokens(spark: SparkSession, d: str) -> DataFrame:
    """(doc_id, pos, token) of the documents' lower-cased words."""
    return _words(spark, d).select("doc_id", F.posexplode("words").alias("pos", "token"))


def g6(spark: SparkSession, d: str) -> DataFrame:
    """Document to token, tokens numbered in byte order."""
    words = tokens(spark, d).select("doc_id", "token").distinct()
    names = ids.lexicographic(words, "token")
    return _edges(words.join(names, "token"), "doc_id", "id")


def g7(spark: SparkSession, d: str) -> DataFrame:
    """Page to link target, all addresses numbered in byte order."""
    found = links(table(spark, d, "pages", "url", "html"))
    names = ids.lexicographic(found.select(F.col("url").alias("key")).union(found.select("target")))
    source = names.select(F.col("key").alias("url"), F.col("id").alias("s"))
    target = names.select(F.col("key").alias("target"), F.col("id").alias("t"))
    return _edges(found.join(source, "url").join(target, "target"), "s", "t")


#: Offsets that keep the key ranges of g8 apart. Room for ten billion keys a table.
ROOM = 10_000_000_000


def g8(spark: SparkSession, d: str) -> DataFrame:
    """The key hierarchy: region, nation, then supplier and customer, order, part."""
    nation = table(spark, d, "nation", "n_nationkey", "n_regionkey")
    customer = table(spark, d, "customer", "c_custkey", "c_nationkey")
    supplier = table(spark, d, "supplier", "s_suppkey", "s_nationkey")
    orders = table(spark, d, "orders", "o_orderkey", "o_custkey")
    parts = [
        _edges(nation, "n_regionkey", f"n_nationkey + {ROOM}"),
        _edges(customer, f"c_nationkey + {ROOM}", f"c_custkey + {2 * ROOM}"),
        _edges(supplier, f"s_nationkey + {ROOM}", f"s_suppkey + {3 * ROOM}"),
        _edges(orders, f"o_custkey + {2 * ROOM}", f"o_orderkey + {4 * ROOM}"),
        _edges(table(spark, d, "lineitem", "l_orderkey", "l_partkey"), f"l_orderkey + {4 * ROOM}", f"l_partkey + {5 * ROOM}"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def g9(spark: SparkSession, d: str, k: int = 10, block: int = 4096) -> DataFrame:
    """Vector to its k nearest by cosine, ties to the smaller id. Queries go in blocks of fixed size against all rows.

    Each task keeps its k best per query of a block, so what is shuffled is k rows per query and task.
    """
    vectors = table(spark, d, "embeddings", "vec_id", "embedding").where("vec_id is not null and embedding is not null")
    schema = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("sim", T.DoubleType())])
    blocks = vectors.withColumn("_b", F.pmod(F.xxhash64("vec_id"), F.lit(max(1, -(-vectors.count() // block)))))
    out = None
    for b in [r[0] for r in blocks.select("_b").distinct().orderBy("_b").collect()]:
        rows = blocks.where(F.col("_b") == b).select("vec_id", "embedding").orderBy("vec_id").collect()
        q_ids, q = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], np.float64)
        q /= np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-30)
        sent = spark.sparkContext.broadcast((q_ids, q))

        def near(batches, sent=sent):
            q_ids, q = sent.value
            for batch in batches:
                t_ids = batch.column(0).to_numpy()
                t = np.array(batch.column(1).to_pylist(), np.float64).reshape(len(t_ids), -1)
                t /= np.maximum(np.linalg.norm(t, axis=1, keepdims=True), 1e-30)
                sim = q @ t.T if len(t_ids) else np.empty((len(q), 0))
                sim[q_ids[:, None] == t_ids[None, :]] = -2.0
                by_id = np.argsort(t_ids, kind="stable")  # of equal similarities the smaller id comes first
                top = by_id[np.argsort(-sim[:, by_id], axis=1, kind="stable")[:, :k]]
                src = np.repeat(q_ids, top.shape[1])
                yield pa.RecordBatch.from_pydict({"src": src, "dst": t_ids[top.ravel()], "sim": np.take_along_axis(sim, top, 1).ravel()})

        part = vectors.mapInArrow(near, schema)
        out = part if out is None else out.union(part)
    if out is None:
        return spark.createDataFrame([], "src long, dst long")
    return out.where("sim > -1.5").selectExpr("src", "dst", "row_number() over (partition by src order by sim desc, dst) as r").where(f"r <= {k}").select("src", "dst")


#: Names that q1 sends to every task as one Arrow array; more of them are joined.
SENT_NAMES = 4_000_000


def _different(batches):
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pc.unique(batch.column(0).flatten())], names=["token"])


def q1(spark: SparkSession, d: str) -> DataFrame:
    """(node, syms): each document's token ids in the order of its text; documents without a word have no row."""
    words = _words(spark, d).where("size(words) > 0")
    names = ids.lexicographic(words.select("words").mapInArrow(_different, "token string"), "token")
    if names.count() > SENT_NAMES:
        placed = words.withColumn("row", F.monotonically_increasing_id()).select("row", "doc_id", F.posexplode("words").alias("pos", "token"))
        rows = placed.join(names, "token").groupBy("row", "doc_id").agg(F.sort_array(F.collect_list(F.struct("pos", "id"))).alias("x"))
        return rows.select(F.col("doc_id").alias("node"), F.transform("x", lambda e: e["id"]).alias("syms"))
    known = names.toArrow()
    order = np.argsort(known.column("id").to_numpy())
    sent = spark.sparkContext.broadcast(known.column("token").combine_chunks().take(pa.array(order)))

    def coded(batches):
        for batch in batches:
            column = batch.column(1)
            found = pc.index_in(column.flatten(), sent.value.cast(column.type.value_type)).cast(pa.int64())
            sizes = pc.list_value_length(column).to_numpy(zero_copy_only=False)
            syms = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes))), pa.int32()), found)
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), syms], names=["node", "syms"])

    return words.mapInArrow(coded, "node long, syms array<bigint>")


def q2(spark: SparkSession, d: str) -> DataFrame:
    """(node, syms): each user's event types by time, coded in byte order."""
    events = table(spark, d, "events", "user_id", "ts", "event_id", "event_type").where("user_id is not null and event_type is not null")
    names = ids.lexicographic(events, "event_type")
    rows = events.join(F.broadcast(names), "event_type").groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "id"))).alias("x"))
    return rows.select(F.col("user_id").alias("node"), F.transform("x", lambda e: e["id"]).alias("syms"))


def transpose(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {"g1": g1, "g2": g2, "g3": g3, "g4": g4, "g5": g5, "g6": g6, "g7": g7, "g8": g8, "g9": g9}
