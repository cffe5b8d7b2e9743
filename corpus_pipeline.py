"""A corpus pipeline: quality, line dedup, near-duplicates, mixing, packing. Each stage works on what the last kept."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grammargraph.llm import line_dedup, mixing, packing, quality_crf, simhash
from grammargraph.llm.common import documents, numbered, remove, shared_folder

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the line model rejects go; a null text is scored as an empty one."""
    return quality_crf.keep_good(docs, quality_crf.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines held by several documents stay in the smallest of them; text and n_chars change, no document goes."""
    whole = docs.withColumn("_row", F.struct(*[c for c in docs.columns if c != "text"]))
    cleaned = line_dedup.dedup_lines(whole, carry="_row")
    changed = {"text": F.col("kept"), "n_chars": F.char_length("kept").cast("long")}
    return cleaned.select(*[(changed[c] if c in changed else F.col("_row")[c]).alias(c) for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates (five-word runs, similarity 0.8 or more), one row of the smallest doc_id stays."""
    rows = numbered(docs, "_row")
    gone = simhash.similar_groups(rows, row_col="_row").where("not stays").select("_row")
    return rows.join(gone, "_row", "left_anti").select(*docs.columns)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mixture takes it: not at all, or up to three times; rows with null or equal ids have copies of their own."""
    rows = numbered(docs, "_doc")
    copies = mixing.mix(rows, carry=("_doc",)).where("copies > 0").select("_doc", F.col("copies").cast("int").alias("_copies"))
    return rows.join(copies, "_doc").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies")))).select(*docs.columns)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents' token ids with their sequence and offset."""
    return packing.pack(docs)


STAGES: list[tuple[str, Stage]] = [("quality classifier", quality), ("line dedup", lines), ("near-duplicates", near_duplicates), ("mixing", mixture), ("packing", sequences)]
#: SQL expresses neither the trained model nor the fingerprints' votes; tests compare with brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to the documents; each is written to the shared folder, read by the next, then removed."""
    docs, folder = documents(spark, sf_dir), f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        if k:
            remove(spark, f"{folder}/{k - 1}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs
