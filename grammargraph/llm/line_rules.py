"""Quality rules with DataFrame functions only: word statistics of each text and cross-document line frequency.

Normalised lines are hashed and counted over the documents of each host. clean() removes the lines that too many
documents of their host hold; judge() rejects documents that lose most of themselves so, or keep too little.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grammargraph.llm.common import SPACES, WORD, cut, salted_lookup

SYMBOLS = r"[#*$%&|<>]"
WINDOW = 8
#: A line is frequent if more documents of its host hold it than this many and than this share of them.
MAX_DOCS = 20
MAX_SHARE = 0.005
#: A document is depleted if its frequent lines hold more than this share of its words.
MAX_LOST = 0.7
MIN_WORDS = 20


def words_of(text: Column) -> Column:
    """The words in order; none for null and blank texts."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACES + "+"), lambda w: w != "")


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once; an expression used inside a lambda is otherwise computed for each element."""
    return F.element_at(F.transform(F.array(value), body), 1)


def window_hashes(hashes: Column, window: int = WINDOW) -> Column:
    """A hash of every run of window words, by its first word; hashes has one hash per word."""
    starts = F.sequence(F.lit(1), F.greatest(F.size(hashes) - (window - 1), F.lit(1)))
    return F.transform(starts, lambda i: F.xxhash64(F.slice(hashes, i, window)))


def covered_words(windows: Column, window: int = WINDOW) -> Column:
    """How many words lie in windows whose hash occurs twice or more; windows must be a plain column."""

    def places(ordered: Column) -> Column:
        hash_at = lambda i: F.get(ordered, i)["h"]
        twice = lambda i: ((i > 0) & (hash_at(i - 1) == hash_at(i))) | (F.coalesce(hash_at(i + 1) == hash_at(i), F.lit(False)))
        return F.array_sort(F.transform(F.filter(ordered, lambda x, i: twice(i)), lambda x: x["i"]))

    def total(at: Column) -> Column:
        return F.aggregate(F.transform(at, lambda x, k: F.when(k == 0, F.lit(window)).otherwise(F.least(F.lit(window), x - F.get(at, k - 1)))), F.lit(0), lambda n, x: n + x)

    ordered = F.array_sort(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    return _let(_let(ordered, places), total)


def line_hash(line: Column) -> Column:
    """A hash of the line in lower case, white space at its ends cut and elsewhere one space."""
    return F.xxhash64(F.trim(F.regexp_replace(F.lower(line), SPACES + "+", " ")))


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """Base statistics and the hashed lines of each row: (id, host, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, lines)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    split = docs.select(F.col(id_col).alias("id"), F.col(host_col).cast("string").alias("host"), text.alias("t"))
    parts = split.withColumn("w", words_of(F.col("t"))).withColumn("l", F.filter(F.split("t", "\n"), lambda x: F.regexp_like(x, F.lit(WORD))))
    hashed = parts.withColumn("h", F.transform("w", lambda x: F.xxhash64(x))).withColumn("win", window_hashes(F.col("h")))
    repeats = (F.size("h") > WINDOW) & (F.size(F.array_distinct("win")) < F.size("win"))
    lines = F.transform("l", lambda x: F.struct(line_hash(x).alias("h"), F.regexp_count(x, F.lit(WORD)).alias("n")))
    return hashed.select(
        "id", "host",
        F.size("w").cast("long").alias("n_words"),
        F.char_length(F.array_join("w", "")).cast("long").alias("word_chars"),
        F.regexp_count("t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        (F.size("l") - F.size(F.array_distinct("l"))).cast("long").alias("n_dup_lines"),
        F.when(repeats, covered_words(F.col("win"))).otherwise(F.lit(0)).cast("long").alias("n_repeat_words"),
        lines.alias("lines"),
    )


def frequent_lines(measured: DataFrame, max_docs: int = MAX_DOCS, max_share: float = MAX_SHARE) -> DataFrame:
    """(host, h) of the lines that exceed both limits of distinct documents in their host."""
    single = measured.select("id", "host", F.explode(F.array_distinct(F.transform("lines", lambda x: x["h"]))).alias("h"))
    counted = single.groupBy("host", "h").agg(F.count("*").alias("docs")).where(F.col("docs") > max_docs)
    sizes = measured.groupBy("host").agg(F.count("*").alias("all"))
    return counted.alias("c").join(sizes.alias("s"), F.expr("c.host <=> s.host")).where(f"docs > {max_share} * all").select("c.host", "h")


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """(id, base statistics, base_failed, n_lost_words, kept) per row.

    Null and blank texts have no words and fail the base rules. A null host is a host of its own. Rows that
    repeat an id count as documents of their own. kept is false for base failures and depleted documents.
    """
    measured = cut(measure(docs, id_col, text_col, host_col).withColumn("row", F.monotonically_increasing_id()))
    key = lambda df: df.withColumn("k", F.xxhash64("host", F.isnull("host"), "h"))
    frequent = cut(key(frequent_lines(measured)).select("k").distinct())
    rows = key(measured.select("row", "host", F.explode("lines").alias("x")).select("row", "host", "x.h", "x.n"))
    lost = salted_lookup(rows.select("row", "k", "n"), frequent, ["k"], F.col("row")).groupBy("row").agg(F.sum("n").alias("lost"))
    base_failed = F.expr(f"n_words < {MIN_WORDS} or 100 * n_repeat_words > 30 * n_words")
    depleted = F.expr(f"lost > {MAX_LOST} * n_words or n_words - lost < {MIN_WORDS}")
    judged = measured.drop("lines").join(lost, "row", "left").withColumn("lost", F.coalesce("lost", F.lit(0).cast("long"))).withColumn("base_failed", base_failed)
    return judged.select(F.col("id").alias(id_col), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", F.col("lost").alias("n_lost_words"), (~F.col("base_failed") & ~depleted).alias("kept"))


def clean(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """(id, text, n_removed) per row: the text without the frequent lines of its host, all other lines in order.

    These are the lines that judge() counts as lost. Lines without a word stay; a null text stays null.
    """
    base = cut(docs.select(F.col(id_col).alias("id"), F.col(host_col).cast("string").alias("host"), F.col(text_col).alias("t")).withColumn("row", F.monotonically_increasing_id()))
    lines = base.select("row", "host", F.posexplode(F.split("t", "\n")).alias("pos", "line")).withColumn("h", F.when(F.regexp_like("line", F.lit(WORD)), line_hash(F.col("line"))))
    hashed = lines.where("h is not null").groupBy("row", "host").agg(F.collect_list(F.struct("h")).alias("lines")).withColumnRenamed("row", "id")
    sizes = base.select(F.col("row").alias("id"), "host").join(hashed.select("id", "lines"), "id", "left").withColumn("lines", F.coalesce("lines", F.array().cast("array<struct<h:bigint>>")))
    key = F.xxhash64("host", F.isnull("host"), "h")
    frequent = cut(frequent_lines(cut(sizes)).select(key.alias("k")).distinct()).withColumn("gone", F.lit(True))
    marked = salted_lookup(lines.withColumn("k", F.when(F.col("h").isNotNull(), key)), frequent, ["k"], F.struct("row", "pos"), how="left")
    kept = F.collect_list(F.when(F.col("gone").isNull(), F.struct("pos", "line")))
    rebuilt = marked.groupBy("row").agg(F.array_join(F.transform(F.sort_array(kept), lambda x: x["line"]), "\n").alias("text"), F.count("gone").alias("n_removed"))
    out = base.select("row", "id").join(rebuilt, "row", "left")
    return out.select(F.col("id").alias(id_col), F.col("text").alias(text_col), F.coalesce("n_removed", F.lit(0)).cast("long").alias("n_removed"))
