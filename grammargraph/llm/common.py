"""Helpers that all corpus operators share."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from grammargraph.operators.scratch import remove, shared_folder

#: The white space of every word and line contract here: space and U+0009 to U+000D.
SPACES = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def cut(df: DataFrame) -> DataFrame:
    """Materialise df in the shared checkpoint folder and cut its lineage; the files go with the folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


class Scratch:
    """Written tables of one run in the shared folder. All of them go when the run leaves the with block."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.folder, self.made = spark, f"{shared_folder(spark)}/scratch-{uuid.uuid4().hex}", 0
        self.paths: dict[int, str] = {}

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, *_: object) -> None:
        remove(self.spark, self.folder)

    def keep(self, df: DataFrame) -> DataFrame:
        """df written and read again: its past is cut, and later reads take the columns that they need."""
        path = f"{self.folder}/{self.made}"
        self.made += 1
        df.write.parquet(path)
        back = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(back)] = path
        return back

    def drop(self, df: DataFrame) -> None:
        """Remove a kept table that nothing reads any more."""
        remove(self.spark, self.paths.pop(id(df)))


def numbered(docs: DataFrame, name: str) -> DataFrame:
    """docs with a key of each row that every later read of the frame repeats.

    Rows of Parquet files are named by file and place, which costs nothing; other frames are written once.
    """
    if docs._jdf.queryExecution().analyzed().nodeName() == "LogicalRelation" and "_metadata" not in docs.columns:
        try:
            return docs.withColumn(name, F.struct(F.xxhash64("_metadata.file_path").alias("f"), F.col("_metadata.row_index").alias("i")))
        except AnalysisException:  # a store whose files have no row numbers
            pass
    return cut(docs.withColumn(name, F.struct(F.lit(0).cast("long").alias("f"), F.monotonically_increasing_id().alias("i"))))


def map_texts(docs: DataFrame, make: Callable[[], Callable[[bytes], tuple]], fields: str, keep: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """One output row per document: the columns of keep, then what make()'s function returns for its bytes.

    The text crosses to Python as Arrow binary; null is an empty text. Only keep and text are read, so
    further columns of any name do no harm.
    """
    chosen = docs.select(*keep, F.col(text).cast("binary").alias("_bytes"))
    schema = T.StructType([*chosen.select(*keep).schema.fields, *T._parse_datatype_string(fields).fields])
    return chosen.mapInArrow(_runner(make, len(keep), schema), schema)


#: Bytes of text that a worker turns into Python objects at a time.
SLICE = 8 << 20


def slices(batches: Iterable[pa.RecordBatch], column: int, most: int = SLICE) -> Iterator[pa.RecordBatch]:
    """The batches in runs of rows whose texts add up to most bytes, one row at least; nothing is copied."""
    for batch in batches:
        ends = np.cumsum(pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False), dtype=np.int64)
        start = 0
        while start < batch.num_rows:
            before = int(ends[start - 1]) if start else 0
            stop = max(start + 1, int(np.searchsorted(ends, before + most, "right")))
            yield batch.slice(start, stop - start)
            start = stop


def _runner(make: Callable, width: int, schema: T.StructType) -> Callable:
    def run(batches):
        each, arrow = make(), to_arrow_schema(schema)
        for batch in slices(batches, width):
            rows = [each(x or b"") for x in batch.column(width).to_pylist()]
            made = zip(*rows) if rows else [()] * (len(arrow) - width)
            columns = [pa.array(list(c), arrow.field(width + i).type) for i, c in enumerate(made)]
            kept = [batch.column(i).cast(arrow.field(i).type) for i in range(width)]
            yield pa.RecordBatch.from_arrays([*kept, *columns], schema=arrow)

    return run


def salted_lookup(rows: DataFrame, small: DataFrame, on: list[str], spread: Column, salts: int = 16, how: str = "inner") -> DataFrame:
    """Join many rows with a table that has each key once, whatever share of the rows one key holds.

    Each row goes to one of salts copies of its key, so a hot key's rows are dealt over that many tasks.
    Spark still broadcasts the small side by itself where its measured size allows.
    """
    salted = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    spread_rows = rows.withColumn("_salt", F.pmod(F.xxhash64(spread), F.lit(salts)).cast("int"))
    return spread_rows.join(salted, [*on, "_salt"], how).drop("_salt")
