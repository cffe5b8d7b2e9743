"""Scans: the given tables, edge files and links of web pages."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edges(spark: SparkSession, path: str, fmt: str = "tsv") -> DataFrame:
    """(src, dst) from tab- or comma-separated text, Parquet, or JSON lines {"node": n, "neighbors": [...]}."""
    if fmt == "parquet":
        return spark.read.parquet(path).selectExpr("cast(src as long) as src", "cast(dst as long) as dst")
    if fmt == "json":
        lists = spark.read.schema("node long, neighbors array<long>").json(path)
        return lists.select(F.col("node").alias("src"), F.explode("neighbors").alias("dst"))
    if fmt not in ("tsv", "csv"):
        raise ValueError(f"unknown edge format {fmt}")
    return spark.read.schema("src long, dst long").csv(path, sep="\t" if fmt == "tsv" else ",")


def links(pages: DataFrame, keep_query: bool = True) -> DataFrame:
    """(url, target): hrefs resolved on the page's address, host in lower case, fragments and non-web schemes dropped.

    Pages without an address or text have no links.
    """
    href = F.explode(F.expr(r"""regexp_extract_all(html, 'href="([^"]*)"', 1)"""))
    found = pages.where("url is not null and html is not null").select("url", href.alias("h"))
    host = F.regexp_extract("url", r"^([a-zA-Z]+://[^/?#]*)", 1)
    base = F.regexp_extract("url", r"^([a-zA-Z]+://[^?#]*/)", 1)
    bare = F.regexp_replace("h", "#.*$", "")
    parts = found.select("url", bare.alias("h"), host.alias("host"), F.when(base == "", F.concat(host, F.lit("/"))).otherwise(base).alias("base"))
    full = (
        F.when(F.col("h").rlike("^https?://"), F.col("h"))
        .when(F.col("h").startswith("//"), F.concat(F.regexp_extract("url", "^([a-zA-Z]+:)", 1), F.col("h")))
        .when(F.col("h").startswith("/"), F.concat("host", "h"))
        .otherwise(F.concat("base", "h"))
    )
    usable = parts.where(r"h <> '' and not (h rlike '^[a-zA-Z][a-zA-Z0-9+.-]*:' and not h rlike '^https?:')")
    found = usable.select("url", (full if keep_query else F.regexp_replace(full, r"\?.*$", "")).alias("t"))
    front = "^([a-zA-Z]+://[^/?]*)"
    return found.select("url", F.concat(F.lower(F.regexp_extract("t", front, 1)), F.regexp_replace("t", front, "")).alias("target"))
