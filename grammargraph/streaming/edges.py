"""Streams: edges and transitions of event streams, windows, sessions, and new nodes appended as pieces."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from grammargraph.operators import codecs, lists, pieces
from grammargraph.operators.components import materialise

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, path: str, files_per_batch: int | None = None) -> DataFrame:
    """A stream of the files at path, which may be a folder or a single file (the pattern stands for both)."""
    reader = spark.readStream.schema(EVENTS)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.parquet(f"{path}*")


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Process all that is there and return what was written. Sink and checkpoint lie in the shared folder."""
    spark = stream.sparkSession
    materialise(spark.range(1))  # settles the shared folder
    folder = f"{spark.conf.get('spark.checkpoint.dir', None) or spark.sparkContext.getCheckpointDir()}/stream-{uuid.uuid4().hex}"
    query = stream.writeStream.format("parquet").outputMode(mode).option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception() is not None:
        raise query.exception()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out")


def tumbling(stream: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, event_type, events) of tumbling windows, or sliding ones if slide is given; late rows beyond the watermark go."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    counted = stream.withWatermark("ts", late).groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("events"))
    return counted.select(F.col("w.start").alias("start"), "event_type", "events")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, start, events): trails cut where a user pauses."""
    counted = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("events"))
    return counted.select("user_id", F.col("s.start").alias("start"), "events")


def edge_stream(stream: DataFrame, src: str, dst: str, late: str = "1 hour") -> DataFrame:
    """Edges of a stream, each once within the watermark."""
    edges = stream.select(F.col(src).alias("src"), F.col(dst).alias("dst"), "ts").where("src is not null and dst is not null")
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def _follow(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
    last = state.get[0] if state.exists else None
    before = rows["event_id"].shift(1)
    if last is not None and len(rows):
        before.iloc[0] = last
    state.update((int(rows["event_id"].iloc[-1]),))
    out = pd.DataFrame({"user_id": key[0], "prev_id": before, "event_id": rows["event_id"]}).dropna()
    yield out.astype("int64")


def transitions(stream: DataFrame) -> DataFrame:
    """(user_id, prev_id, event_id): each event with the same user's last one, which is kept as state."""
    keyed = stream.where("user_id is not null").select("user_id", "ts", "event_id").groupBy("user_id")
    return keyed.applyInPandasWithState(_follow, "user_id long, prev_id long, event_id long", "last long", "append", GroupStateTimeout.NoTimeout)


def append_pieces(codec: codecs.Codec, store: str) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: a batch's edges become a piece of their own, keyed by the batch.

    A node that comes again gets a second list in a later piece; read_appended merges them. Writing under the
    batch's number makes a repeated batch overwrite itself.
    """

    def write(batch: DataFrame, number: int) -> None:
        built = lists.build(batch.select("src", "dst"))
        packed = pieces.pack(built, codec)
        packed.blobs.write.mode("overwrite").parquet(f"{store}/batch={number}")

    return write


def read_appended(spark: SparkSession, store: str, codec: codecs.Codec) -> DataFrame:
    """Distinct edges of all appended pieces."""
    return pieces.edges(pieces.Packed(spark.read.parquet(store).drop("batch"), codec)).distinct()


def compact(spark: SparkSession, store: str, codec: codecs.Codec, most: int) -> pieces.Packed:
    """All appended pieces as one packed graph, cut anew."""
    built = materialise(lists.build(read_appended(spark, store, codec)))
    return pieces.pack(built, codec, pieces.cut(built, most))
