"""The pipeline's stages one after another, each judged on its own input."""

from __future__ import annotations

import corpus_pipeline
from grammargraph.llm import mixing, simhash

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        before, docs = docs, stage(spark, docs, SF).cache()
        seen[name] = (before, docs)
        if name != "packing":
            assert docs.columns == columns
    before, after = seen["quality classifier"]
    assert set(map(tuple, after.collect())) <= set(map(tuple, before.collect()))
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    kept = {r["doc_id"] for r in after.collect()}
    wrong = [i for i in (r["doc_id"] for r in before.collect()) if i in labels and (i in kept) != (labels[i] == 1)]
    assert len(wrong) <= 0.05 * len(labels)
    before, after = seen["line dedup"]
    assert before.count() == after.count() and all(r["n_chars"] == len(r["text"]) for r in after.collect())
    before, after = seen["near-duplicates"]
    groups = simhash.similar_groups(before).collect()
    assert sorted(r["doc_id"] for r in after.collect()) == sorted(r["doc_id"] for r in groups if r["stays"]) == sorted({r["component_id"] for r in groups})
    before, after = seen["mixing"]
    copies = {r["doc_id"]: r["copies"] for r in mixing.mix(before).collect()}
    taken = [r["doc_id"] for r in after.collect()]
    assert all(taken.count(i) == n for i, n in copies.items()) and max(copies.values()) <= 3
    before, after = seen["packing"]
    assert after.select("doc_id").distinct().count() == len(set(taken)) and after.where("start = 0").count() == len(taken)


def test_stages_take_odd_documents(spark):
    rows = [(1, None, None, None, None), (1, None, None, None, None), (2, "", "en", "s", 0), (None, "a line of some words here", "en", "s", 25), (3, "x " * 4000, "en", "s", 8000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    assert set(map(tuple, corpus_pipeline.quality(spark, docs, SF).collect())) <= set(rows)
    docs = corpus_pipeline.lines(spark, docs, SF).cache()
    assert docs.count() == 5
    docs = corpus_pipeline.near_duplicates(spark, docs, SF).cache()
    assert sorted(str(r["doc_id"]) for r in docs.collect()) == ["1", "3", "None"]  # texts without a word are alike
    want = sum(r["copies"] for r in mixing.mix(docs).collect())
    docs = corpus_pipeline.mixture(spark, docs, SF).cache()
    assert docs.count() == want > 0
    assert corpus_pipeline.sequences(spark, docs, SF).where("start = 0").count() == want
    empty = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, SF)
        assert empty.count() == 0


def test_near_duplicates_judge_rows(spark):
    """Of two rows with one id, the one that is near another row goes and the unique one stays; of equal rows one stays."""
    own = lambda x: " ".join(f"{x}{i}" for i in range(100))
    rows = [(1, own("a"), "en", "s", 1), (5, own("a") + " end", "en", "s", 2), (5, own("b"), "en", "s", 3), (7, own("c"), "en", "s", 4), (7, own("c"), "en", "s", 4), (None, own("d"), "en", "s", 5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r["n_chars"] for r in corpus_pipeline.near_duplicates(spark, docs, SF).collect()) == [1, 3, 4, 5]


def test_mixture_keeps_copies_of_each_row(spark):
    """Rows with null ids survive, and rows that share an id have the copies that the mixture gave to each."""
    rows = [(None, f"null id {i} " + "w " * 20, "en", "a", 60) for i in range(6)] + [(7, f"row {i} " + "w " * (5 + i % 9), "en", "b", 30) for i in range(60)] + [(8, "x " * 40, "en", None, 80)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    want = sum(r["copies"] for r in mixing.mix(docs).collect())
    size = lambda source: sum(len(r["text"].split()) for r in got if r["source"] == source)
    got = corpus_pipeline.mixture(spark, docs, SF).collect()
    assert len(got) == want and set(map(tuple, got)) <= set(rows)
    target = {r["source"]: r["target"] for r in mixing.mix(docs.withColumn("s", docs["source"])).join(docs.select("doc_id", "source").distinct(), "doc_id").collect()}
    assert sum(r["doc_id"] is None for r in got) == 18 and abs(size("b") - target["b"]) <= 20
