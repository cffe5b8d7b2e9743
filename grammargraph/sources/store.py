"""A packed graph as a directory of Parquet files, and as a data source that serves edges of chosen nodes."""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from grammargraph.operators import codecs, pieces

KINDS = {c.__name__: c for c in (codecs.GrammarCodec, codecs.LzCodec, codecs.PlainCodec, codecs.CopyListCodec, codecs.VirtualNodeCodec)}


def save(packed: pieces.Packed, path: str) -> None:
    """Blobs sorted by piece, so row-group statistics prune a lookup, and a manifest that names the codec."""
    packed.blobs.repartitionByRange("piece").sortWithinPartitions("piece").write.mode("overwrite").parquet(f"{path}/pieces")
    manifest = json.dumps({"codec": type(packed.codec).__name__, "options": asdict(packed.codec)})
    packed.blobs.sparkSession.createDataFrame([(manifest,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load(spark: SparkSession, path: str) -> pieces.Packed:
    manifest = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    return pieces.Packed(spark.read.parquet(f"{path}/pieces"), KINDS[manifest["codec"]](**manifest["options"]))


class _Part(InputPartition):
    def __init__(self, file: str, nodes: list[int] | None) -> None:
        super().__init__((file, nodes))
        self.file, self.nodes = file, nodes


class _Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.path = options["path"]
        self.nodes = [int(x) for x in options["nodes"].split(",") if x.strip()] if options.get("nodes") else None

    def partitions(self) -> list[_Part]:
        import pyarrow.dataset as ds

        return [_Part(f, self.nodes) for f in ds.dataset(f"{self.path}/pieces").files]

    def read(self, partition: _Part):
        import numpy as np
        import pyarrow as pa
        import pyarrow.dataset as ds
        import pyarrow.parquet as pq

        from grammargraph.functions import bits as bt

        listed = ds.dataset(f"{self.path}/manifest", format="csv").files
        with open(listed[0]) as file:
            text = file.read()
        manifest = json.loads(text)
        codec = KINDS[manifest["codec"]](**manifest["options"])
        for batch in pq.ParquetFile(partition.file).iter_batches(16):
            for row in batch.to_pylist():
                meta, arrays = bt.load(row["blob"])
                nodes = codecs.nodes_of(meta, arrays)
                at = np.arange(len(nodes)) if partition.nodes is None else np.flatnonzero(np.isin(nodes, partition.nodes))
                if len(at):
                    out = codec.read(meta, arrays, at)
                    yield pa.RecordBatch.from_pydict({"src": np.repeat(nodes[at], out.sizes), "dst": out.values})


class GrammarGraphSource(DataSource):
    """spark.read.format("grammargraph").option("nodes", "1,2").load(path): edges of a saved graph, all or of some nodes.

    Files are opened by the workers themselves, so the path must be one that they mount; load() reads any store.
    """

    @classmethod
    def name(cls) -> str:
        return "grammargraph"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> _Reader:
        return _Reader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(GrammarGraphSource)


def edges_of(spark: SparkSession, path: str) -> DataFrame:
    return pieces.edges(load(spark, path))
