"""The registered corpus queries: each applies its operator to its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from grammargraph.llm import html_blocks, line_dedup, line_rules, mixing, packing, pii, quality_crf, secrets, simhash, tiff
from grammargraph.llm.common import documents


def op1_crf_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = quality_crf.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = quality_crf.classify(docs, model)
    return scored.selectExpr("doc_id", "crc32(cast(doc_id as string)) % 5 = 0 as held_out", "score", "predicted", "n_lines", "n_good_lines")


def op2_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash.near_duplicate_groups(documents(spark, sf_dir), size=3)
    return groups.selectExpr("doc_id", "lpad(lower(hex(fp)), 16, '0') as fingerprint", "component_id")


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(documents(spark, sf_dir), full=False)


def op4_entropy_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


def op5_line_frequency_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_rules.judge(documents(spark, sf_dir)).drop("n_lost_words")


def op6_pii_bootstrap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find_personal_data(documents(spark, sf_dir))


def op7_block_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op8_tiff_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tiff.text_digests(documents(spark, sf_dir))


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.find_secrets(documents(spark, sf_dir))


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir))


OP3_SQL = r"""
with split as (select doc_id, string_split(coalesce(text, ''), chr(10)) as ls from documents),
lines as (select doc_id, unnest(ls) as line, unnest(range(len(ls))) as pos from split),
keyed as (
  select *, translate(regexp_replace(regexp_replace(line, '^[\x20\x09-\x0D]+', ''), '[\x20\x09-\x0D]+$', ''),
    'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as k from lines),
owners as (select k, min(doc_id) as owner, count(distinct doc_id) as holders from keyed where length(k) >= 10 group by k having count(distinct doc_id) > 1),
marked as (select keyed.*, holders, owner is not null and owner <> doc_id as gone from keyed left join owners using (k))
select doc_id, count(*) as n_lines, cast(sum(cast(gone as int)) as bigint) as n_dropped,
  sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not gone), '')) as kept_sha256,
  count(holders) as n_shared, coalesce(max(holders), 0) as most_holders
from marked group by doc_id
"""

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_crf_quality": op1_crf_quality,
    "op2_simhash_groups": op2_simhash_groups,
    "op3_line_dedup": op3_line_dedup,
    "op4_entropy_mixing": op4_entropy_mixing,
    "op5_line_frequency_rules": op5_line_frequency_rules,
    "op6_pii_bootstrap": op6_pii_bootstrap,
    "op7_block_extraction": op7_block_extraction,
    "op8_tiff_media": op8_tiff_media,
    "op9_secret_scan": op9_secret_scan,
    "op10_best_fit_packing": op10_best_fit_packing,
}
ORACLE_SQL: dict[str, str] = {"op3_line_dedup": OP3_SQL}
