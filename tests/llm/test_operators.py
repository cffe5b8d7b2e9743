"""Each corpus operator against a plain version of its contract, and on nulls, ties, empty tables and clashing columns."""

from __future__ import annotations

import hashlib
import html
import random
import re
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from grammargraph.llm import html_blocks, line_dedup, line_features, line_rules, mixing, packing, perfect_hash, pii, quality_crf, queries, secrets, simhash, tiff

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD = [None, "", " ", "\n\n", "a", "a b", "\t x \n x\t\n", "ÄÖ é ñ ÿ", "日本 語", "x" * 5000, "word " * 3000, "same line here\nsame line here", "same line here"]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Odd texts, a repeated row, a null id, and columns whose names clash with the operators' own."""
    rows = [(i, t, None if i % 3 else "s", i, 0.5) for i, t in enumerate(ODD)] + [(3, "\n\n", "s", 0, 0.5), (None, "no id at all here", None, 0, 0.5)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, fp long, score double")


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], "doc_id long, text string, source string")


def texts(df):
    return {r["doc_id"]: r["text"] for r in df.collect()}


# quality --------------------------------------------------------------------------------------------------------
def test_marginals_equal_enumeration():
    rng = np.random.default_rng(1)
    per_text, score, step = np.array([3, 1, 4]), rng.normal(size=8), rng.normal(size=(2, 2))
    good, pairs = quality_crf.marginals(score, step, per_text)
    at, want, total = 0, [], np.zeros((2, 2))
    for n in per_text:
        weights = {}
        for code in range(2**n):
            y = [code >> i & 1 for i in range(n)]
            weights[tuple(y)] = np.exp(sum(score[at + i] * y[i] for i in range(n)) + sum(step[y[i], y[i + 1]] for i in range(n - 1)))
        z = sum(weights.values())
        want += [sum(w for y, w in weights.items() if y[i]) / z for i in range(n)]
        for y, w in weights.items():
            for i in range(n - 1):
                total[y[i], y[i + 1]] += w / z
        at += n
    assert np.allclose(good, want) and np.allclose(pairs, total)


def test_quality_on_held_out_documents(spark):
    found = queries.op1_crf_quality(spark, "/root/testdata/sf0.01").where("held_out").join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id").select("score", "predicted", "quality").collect()
    assert len(found) > 50 and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.3) for r in found)
    good, bad = [r["score"] for r in found if r["quality"] == 1], [r["score"] for r in found if r["quality"] == 0]
    assert sum(g > b for g in good for b in bad) / (len(good) * len(bad)) > 0.95
    assert sum(r["predicted"] == r["quality"] for r in found) / len(found) > 0.95


def test_quality_of_odd_texts_and_without_labels(spark, odd, nothing):
    none = spark.createDataFrame([], "doc_id long, quality int")
    model = quality_crf.fit(odd, none)
    assert {r["score"] for r in quality_crf.classify(odd, model).collect()} == {0.5}
    labels = spark.createDataFrame([(i, i % 2) for i in range(13)] + [(1, None), (None, 1)], "doc_id long, quality int")
    model = quality_crf.fit(odd, labels)
    rows = quality_crf.classify(odd, model).collect()
    assert len(rows) == odd.count() and all(0 <= r["score"] <= 1 for r in rows)
    assert quality_crf.classify(nothing, model).count() == 0
    assert quality_crf.keep_good(odd, model).columns == odd.columns


def test_line_features_count_lines_and_do_not_depend_on_company():
    some = [(t or "").encode() for t in ODD]
    bins, length, per_text = line_features.line_bins(some)
    assert per_text.tolist() == [t.count(b"\n") + 1 for t in some] and length.sum() == sum(len(t) - t.count(b"\n") for t in some)
    at = 0
    for t, n in zip(some, per_text):
        assert (line_features.line_bins([t])[0] == bins[at : at + n]).all()
        at += n


def test_line_features_of_long_texts_are_those_of_short_ones():
    rng = random.Random(6)
    pieces = ["the", "Word", "word", "x", "99", "a.", "b!", "#|", "é", " ", "  ", "\t", "\n", "\n", "\n\n", "the word\n", "longer" * 9]
    for _ in range(400):
        text = " ".join(rng.choice(pieces) for _ in range(rng.randrange(60))).encode()
        for part in (1, 7, 40):
            for got, want in zip(line_features.long_line_bins(text, part), line_features.line_bins([text])):
                assert (got == want).all(), (text, part)
    for long in (b"word and line\n" * 300_000, b"word " * 600_000, b"x" * 3_000_000, b"a b " + b"y" * 1_500_000 + b" c\nd" * 400_000):
        bins, length, per_text = line_features.bounded_line_bins([b"a short one", long])
        want = line_features.line_bins([b"a short one", long])
        assert (bins == want[0]).all() and (length == want[1]).all() and (per_text == want[2]).all()


def test_quality_scores_do_not_depend_on_the_batch(docs):
    some = [(t or "").encode() for t in texts(docs).values()][:150] + [(t or "").encode() for t in ODD]
    rng = np.random.default_rng(4)
    model = quality_crf.Model(rng.normal(size=quality_crf._SIDES * quality_crf._WIDE), rng.normal(size=(2, 2)), 0.7, 0.1)
    together = quality_crf.scores(model, some)[0]
    assert all(quality_crf.scores(model, [t])[0][0] == x for t, x in zip(some, together))
    bins, _, per_text = line_features.line_bins(some)
    assert np.allclose(quality_crf.line_scores(model.emit, bins, per_text), model.emit[quality_crf.with_neighbours(bins, per_text)].sum(axis=1))


def test_quality_training_is_bounded_and_takes_an_id_once(spark):
    rows = [(i, f"line {i}\n" * 50) for i in range(40)] + [(3, "another")] * 5
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id long, quality int")
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    seen = []
    was, quality_crf.train = quality_crf.train, lambda bins, length, per_text, labels: seen.append((len(bins), len(per_text)))
    try:
        quality_crf.fit(docs, labels)
        quality_crf.fit(docs, labels, lines=200)
    finally:
        quality_crf.train = was
    usable = sum(zlib.crc32(str(i).encode()) % 5 != 0 for i in range(40))
    assert seen[0][1] == usable and seen[1][0] <= 200 and seen[1][1] >= 3


# simhash --------------------------------------------------------------------------------------------------------
def plain_fingerprint(text, size=3):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    hashes = [xxhash.xxh64_intdigest(" ".join(words[i : i + size]).encode(), seed=42) for i in range(max(1, len(words) - size + 1))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_groups(prints):
    parent = {i: i for i in prints}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    every = list(prints)
    for i, a in enumerate(every):
        for b in every[:i]:
            if (prints[a] ^ prints[b]).bit_count() <= 2:
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in prints}


def test_simhash_groups(spark, docs):
    prints = {i: plain_fingerprint(t) for i, t in texts(docs).items()}
    want = plain_groups(prints)
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in queries.op2_simhash_groups(spark, SF).collect()}
    assert got == {i: (f"{prints[i]:016x}", want[i]) for i in prints}


@pytest.mark.parametrize("pairwise", [1, 4, 48])
def test_links_join_exactly_the_components(spark, pairwise):
    rng = random.Random(pairwise)
    prints, centre = {}, rng.getrandbits(64)
    for i in range(120):
        x = centre if i < 90 else rng.getrandbits(64)
        for _ in range(rng.randrange(4)):
            x ^= 1 << rng.randrange(64)
        prints[i] = x
    first = {}
    for i, x in prints.items():
        first.setdefault(x, i)
    frame = spark.createDataFrame([(simhash._signed(x), i) for x, i in first.items()], "fp long, node long")
    links = [tuple(r) for r in simhash.links_within_two(frame, pairwise).collect()]
    assert all((prints[a] ^ prints[b]).bit_count() <= 2 for a, b in links)
    from grammargraph.operators.components import connected_components

    groups = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert {i: groups.get(i, i) for i in first.values()} == plain_groups({i: prints[i] for i in first.values()})


def test_links_travel_by_quarters_and_not_by_keys(spark):
    """A fingerprint is shuffled once a quarter; its keys, 66 rows before, are made where it arrives."""
    from pyspark.sql import functions as F

    links = simhash.links_within_two(spark.range(100).select(F.xxhash64("id").alias("fp"), F.col("id").alias("node")))
    plan = links._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Generate") == 1 and plan.count("posexplode(array(") == 1 and "Join" not in plan and plan.count("65535") == 4


def test_many_stars_are_sorted_in_parts(monkeypatch):
    rng = np.random.default_rng(3)
    centre = rng.integers(0, 1 << 62, 3, dtype=np.uint64)
    fp = np.unique(centre[rng.integers(0, 3, 400)] ^ (np.uint64(1) << rng.integers(0, 64, 400, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 400, dtype=np.uint64)))
    whole = simhash._starred(fp, np.arange(len(fp)))
    monkeypatch.setattr(simhash, "STARS", 1000)
    parts = simhash._starred(fp, np.arange(len(fp)))
    assert len(whole) == 1 and len(parts) > 20
    assert (np.unique(np.concatenate(parts), axis=0) == whole[0]).all()


def test_simhash_edge_cases(odd, nothing):
    rows = simhash.near_duplicate_groups(odd, size=3).collect()
    assert len(rows) == odd.count()
    blank = [r for r in rows if r["fp"] == 0 and r["doc_id"] is not None and r["doc_id"] < 4]
    assert len(blank) == 5 and {r["component_id"] for r in blank} == {0}
    assert simhash.near_duplicate_groups(nothing).count() == 0 and simhash.similar_groups(nothing).count() == 0


def test_similar_groups_against_all_pairs(spark, docs):
    rng = random.Random(4)
    base = [t for t in texts(docs).values() if t and len(t.split()) > 60][:40]
    rows = []
    for t in base:
        rows.append(t)
        for _ in range(2):
            words = t.split()
            for _ in range(max(1, len(words) // 150)):
                words[rng.randrange(len(words))] = "edited"
            rows.append(" ".join(words))
    frame = spark.createDataFrame(list(enumerate(rows)) + [(1000, ""), (1001, None)], "doc_id long, text string")
    runs = {i: {tuple(t.lower().split()[j : j + 5]) for j in range(len(t.split()) - 4)} for i, t in enumerate(rows)}
    parent = {i: i for i in runs}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in runs:
        for b in range(a):
            if len(runs[a] & runs[b]) >= 0.8 * len(runs[a] | runs[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(frame).collect()}
    assert got[1001] == got[1000] == 1000
    assert sum(got[i] != find(i) for i in runs) <= 0.02 * len(runs)
    assert all(find(got[i]) == find(i) for i in runs)  # nothing is joined that should not be


def test_similar_groups_find_every_pair(spark):
    """Rare near copies on both sides of unrelated texts, a family on one key, and similarities down to the limit."""
    rng, rows = random.Random(8), []
    for family in range(60):
        words = [f"w{rng.randrange(400)}" for _ in range(rng.choice([12, 40, 150, 600]))]
        for _ in range(2 if family else 70):
            edited = list(words)
            for at in rng.sample(range(len(words)), rng.randrange(1 + len(words) // 40)):
                edited[at] = f"e{rng.randrange(10**6)}"
            rows.append(" ".join(edited[: len(edited) - rng.randrange(1 + len(edited) // 12)]))
    sets = [{tuple(t.split()[j : j + 5]) for j in range(len(t.split()) - 4)} for t in rows]
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    got = simhash.similar_groups(spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["component_id"] for r in got} == {i: find(i) for i in range(len(rows))}
    assert len({find(i) for i in range(len(rows))}) < len(rows) - 40


def test_similar_groups_judge_sets_and_not_repeats(spark):
    phrase = " ".join("abcde") + " "
    own = lambda x: " ".join(f"{x}{i}" for i in range(200))
    rows = [(1, phrase * 100 + own("x")), (2, phrase * 100 + own("y")), (3, phrase * 3 + own("z")), (4, phrase * 90 + own("z")), (5, own("q")), (5, own("r")), (6, own("r") + " end")]
    got = simhash.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(map(tuple, got)) == [(1, 1, True), (2, 2, True), (3, 3, True), (4, 3, False), (5, 5, True), (5, 5, True), (6, 5, False)]


def test_similar_groups_judge_rows_and_not_ids(spark):
    own = lambda x: " ".join(f"{x}{i}" for i in range(100))
    rows = [(1, own("a")), (5, own("a") + " end"), (5, own("b")), (7, own("c")), (7, own("c")), (None, own("d")), (None, own("e")), (None, own("e"))]
    got = simhash.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, [(1, 1, True), (5, 1, False), (5, 5, True), (7, 7, True), (7, 7, False), (None, None, True), (None, None, True), (None, None, False)]))


def test_sketches_bound_the_difference_of_sets():
    rng = np.random.default_rng(5)
    for n in (0, 1, 40, 900, 4000):
        a, b = (rng.choice(6000, n, replace=False).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) for _ in range(2))
        apart = sum(int(x ^ y).bit_count() for x, y in zip(simhash._sketch(a).view("<u8"), simhash._sketch(b).view("<u8")))
        assert apart <= len(np.setxor1d(a, b))


def test_kept_tables_go_with_their_run(spark):
    from grammargraph.llm.common import Scratch, remove  # noqa: F401

    with Scratch(spark) as scratch:
        kept = scratch.keep(spark.range(10))
        assert kept.count() == 10
        folder = scratch.folder
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    assert not path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path)


# line dedup -----------------------------------------------------------------------------------------------------
def plain_line_dedup(rows):
    strip = lambda x: re.sub(r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "", x)
    key = lambda x: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in strip(x))
    held = defaultdict(set)
    for i, t in rows:
        for x in (t or "").split("\n"):
            if len(key(x)) >= 10:
                held[key(x)].add(i)
    out = []
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if not (len(held.get(key(x), ())) > 1 and min(held[key(x)]) != i)]
        holders = [len(held.get(key(x), ())) for x in lines if len(held.get(key(x), ())) > 1]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest(), len(holders), max(holders, default=0)))
    return sorted(out)


@pytest.mark.parametrize("limit", [0, line_dedup.MAX_BROADCAST])
def test_line_dedup_both_ways(docs, odd, nothing, limit):
    for frame in (docs, odd.where("doc_id is not null")):
        got = sorted(tuple(r) for r in line_dedup.dedup_lines(frame, full=False, max_broadcast=limit).collect())
        assert got == plain_line_dedup([(r["doc_id"], r["text"]) for r in frame.collect()])
    assert line_dedup.dedup_lines(odd, max_broadcast=limit).count() == odd.count()
    assert line_dedup.dedup_lines(nothing, max_broadcast=limit).count() == 0


def test_perfect_hash_is_minimal_and_rejects_by_fingerprint():
    rng = np.random.default_rng(2)
    for n in (0, 1, 2, 100, 5000):
        keys = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
        index = perfect_hash.PerfectHash.build(keys)
        assert sorted(index.slots(keys)) == list(range(len(keys)))
        other = rng.integers(0, 2**63, 500).astype(np.uint64)
        slot = index.slots(other)
        assert ((slot >= -1) & (slot < max(len(keys), 1))).all()


# mixing ---------------------------------------------------------------------------------------------------------
def plain_targets(sizes):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    full: set = set()
    while True:
        left = sum(sizes.values()) - sum(3 * sizes[s] for s in full)
        level = left / (sum(weight[s] for s in order if s not in full) or 1)
        target = {s: 3 * sizes[s] if s in full else weight[s] * level for s in order}
        over = {s for s in order if target[s] > 3 * sizes[s] + 1e-9} - full
        if not over:
            return target
        full |= over


def test_mixing(spark):
    rng = random.Random(1)
    rows = [(i, "w " * rng.choice([0, 1, 5, 30, 200]), s) for i, s in enumerate([*["big"] * 400, *["a"] * 8, *["b"] * 60, *[None] * 50, *["empty"] * 3])]
    rows = [(i, None if s == "empty" else t, s) for i, t, s in rows]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(frame).collect()
    sizes, source = Counter(), {i: s for i, _, s in rows}
    for i, t, s in rows:
        sizes[s] += len(WORD.findall(t or ""))
    target = plain_targets(dict(sizes))
    taken = Counter()
    for r in got:
        taken[source[r["doc_id"]]] += r["taken"]
        assert r["source_size"] == sizes[source[r["doc_id"]]] and abs(r["target"] - target[source[r["doc_id"]]]) < 1e-6 * (1 + r["target"])
        assert 0 <= r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"]
    assert len(got) == len(rows) and target["a"] == 3 * sizes["a"]
    for s, t in target.items():
        assert abs(taken[s] - t) <= 200
    assert sorted(map(tuple, mixing.mix(frame).collect())) == sorted(map(tuple, got))


def test_mixing_edge_cases(odd, nothing):
    assert mixing.mix(odd).count() == odd.count() and mixing.mix(nothing).count() == 0


def test_mixing_and_rules_run_no_python(spark, docs):
    for frame in (mixing.mix(docs), line_rules.judge(docs)):
        plan = frame._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|InArrow", plan)


# rules ----------------------------------------------------------------------------------------------------------
def plain_rules(text):
    text = text or ""
    words, seen, dup = WORD.findall(text), set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    count = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    covered = {j for i in range(len(words) - 7) if count[tuple(words[i : i + 8])] > 1 for j in range(i, i + 8)}
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(covered), len(words) < 20 or 100 * len(covered) > 30 * len(words)


def test_rules_base(spark, docs, odd, nothing):
    for frame in (docs, odd):
        want = sorted((r["doc_id"] if r["doc_id"] is not None else -1, *plain_rules(r["text"])) for r in frame.collect())
        got = sorted((r["doc_id"] if r["doc_id"] is not None else -1, *[r[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")]) for r in line_rules.judge(frame).collect())
        assert got == want
    assert line_rules.judge(nothing).count() == 0


def test_rules_reject_documents_made_of_frequent_lines(spark):
    common = " ".join(f"common{i}" for i in range(25))
    own = lambda i: " ".join(f"own{i}x{j}" for j in range(40))
    rows = [(i, f"{common}\n{own(i)}", "h") for i in range(60)] + [(100 + i, f"{common}\nshort tail {i}", "h") for i in range(10)] + [(200, f"{common}\nelsewhere", "other")]
    kept = {r["doc_id"]: r["kept"] for r in line_rules.judge(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert all(kept[i] for i in range(60)) and not any(kept[100 + i] for i in range(10)) and kept[200]


def test_rules_remove_frequent_lines(spark, nothing):
    common = lambda i: ("Shared  footer line" if i % 2 else " shared footer LINE ")
    rows = [(i, f"own {i}\n\n{common(i)}\nend {i}\n", "h") for i in range(40)] + [(40, common(0), "h"), (41, common(0), "other"), (42, None, "h"), (None, f"a\n{common(1)}", "h"), (1, "twice", None)]
    got = line_rules.clean(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    want = [(i, f"own {i}\n\nend {i}\n", 1) for i in range(40)] + [(40, "", 1), (41, common(0), 0), (42, None, 0), (None, "a", 1), (1, "twice", 0)]
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)
    assert line_rules.clean(nothing).count() == 0


def plain_judge(rows):
    """kept of each row by the method: base rules, then words lost to lines that too many documents of their host hold."""
    holders, sizes, lines = Counter(), Counter(), []
    for text, host in rows:
        own = [x for x in (text or "").split("\n") if WORD.search(x)]
        keyed = [(" ".join(WORD.findall(x.lower())), len(WORD.findall(x))) for x in own]
        lines.append(keyed)
        sizes[host] += 1
        holders.update({(host, k) for k, _ in keyed})
    out = []
    for (text, host), keyed in zip(rows, lines):
        words = WORD.findall(text or "")
        windows = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
        twice = {w for w, n in Counter(windows).items() if n > 1}
        covered = {j for i, w in enumerate(windows) if w in twice for j in range(i, i + 8)}
        lost = sum(n for k, n in keyed if holders[host, k] > line_rules.MAX_DOCS and holders[host, k] > line_rules.MAX_SHARE * sizes[host])
        base = len(words) < 20 or 100 * len(covered) > 30 * len(words)
        out.append(not base and not (lost > line_rules.MAX_LOST * len(words) or len(words) - lost < line_rules.MIN_WORDS))
    return out


def test_rules_verdict_against_a_plain_version(spark, docs):
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    common = [" ".join(word() for _ in range(12)) for _ in range(4)]
    rows = [(r["text"], r["source"]) for r in docs.collect()]
    for i in range(120):
        own = [" ".join(word() for _ in range(rng.randrange(3, 30))) for _ in range(rng.randrange(1, 4))]
        shared = [rng.choice((x, x.upper(), f"  {x}\t")) for x in rng.sample(common, rng.randrange(5))]
        rows.append(("\n".join(rng.sample(own + shared, len(own) + len(shared))), rng.choice(("host", None))))
    frame = spark.createDataFrame([(i, t, h) for i, (t, h) in enumerate(rows)], "doc_id long, text string, source string")
    got = {r["doc_id"]: r["kept"] for r in line_rules.judge(frame).collect()}
    want = plain_judge(rows)
    assert [got[i] for i in range(len(rows))] == want and any(want[-120:]) and not all(want[-120:])


# personal data ----------------------------------------------------------------------------------------------------
def plain_pii(t):
    out = [(0, *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [(1, *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub("[^0-9]", "", m[0])
        if 13 <= len(d) <= 19 and sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(d[::-1])) % 10 == 0:
            out.append((2, *m.span()))
    out += [(3, *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return out


def test_pii_base(spark, docs):
    rng = random.Random(2)
    for t in ["".join(rng.choice("a.@-+ 0129%x(é") for _ in range(60)) for _ in range(3000)] + [t for t in texts(docs).values() if t]:
        assert pii.base_spans(t) == plain_pii(t)
    rows = queries.op6_pii_bootstrap(spark, SF).collect()
    all_texts = texts(docs)
    for r in rows:
        base = plain_pii(all_texts[r["doc_id"]] or "")
        spelled = ",".join(f"{pii.KINDS[k]}:{s}:{e}" for k, s, e in sorted(base))
        assert r["base_sha256"] == hashlib.sha256(spelled.encode()).hexdigest() and set(filter(None, spelled.split(","))) <= set(r["spans"].split(","))
        assert [r["n_email"], r["n_ip"], r["n_card"], r["n_phone"]] == [sum(k == x for k, _, _ in base) for x in range(4)]


def test_pii_learns_a_format_from_its_context(spark):
    rows = [(i, f"please call me under +1 (555) 010-{1000 + i} for more") for i in range(30)]
    rows += [(100, "please call me under 030 1234567 for more"), (101, "we sold 030 1234567 items"), (102, None)]
    got = {r["doc_id"]: r for r in pii.find_personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[100]["n_phone"] == 0 and got[100]["spans"].startswith("phone:21:") and got[100]["n_added"] == 1
    assert got[101]["spans"] == "" and got[102]["spans"] == "" and got[0]["n_phone"] == 1


def plain_bootstrap(rows):
    """(row number, spans) by dictionaries, generation by generation."""
    found = [pii.mentions(t or "") for t in rows]
    seen = defaultdict(set)
    instance = lambda k, t, s, e: (k, t[s:e])
    patterns_of = lambda k, t, s: [(k, c) for c in pii._contexts(t, s)]
    seeds = {instance(k, t, s, e) for t, ms in zip(rows, found) for k, s, e, seed in ms if seed}
    for t, ms in zip(rows, found):
        for k, s, e, _ in ms:
            for p in patterns_of(k, t, s):
                seen[p].add(instance(k, t, s, e))
    edge_seed = {(p, instance(k, t, s, e)) for t, ms in zip(rows, found) for k, s, e, seed in ms if seed for p in patterns_of(k, t, s)}
    for generation in range(pii.GENERATIONS):
        used = {p: xs for p, xs in seen.items() if sum((p, x) in edge_seed for x in xs) >= pii.LEAST_SEEDS}
        best = {}
        for _ in range(pii.ROUNDS):
            score = {p: sum(1.0 if (p, x) in edge_seed else best.get(x, 0.0) for x in xs) / (len(xs) + 1) for p, xs in used.items()}
            best = {}
            for p, xs in used.items():
                for x in xs:
                    if (p, x) not in edge_seed:
                        best[x] = max(best.get(x, 0.0), score[p])
        new = {x for x, v in best.items() if v >= pii.LEAST_SCORE}
        if generation == pii.GENERATIONS - 1 or not new:
            break
        edge_seed |= {(p, x) for p, xs in seen.items() for x in xs if x in new}
    good = {p for p, v in score.items() if v >= pii.LEAST_SCORE}
    out = []
    for t, ms in zip(rows, found):
        spans = {(k, s, e) for k, s, e, seed in ms if seed or good & set(patterns_of(k, t, s))}
        out.append(",".join(f"{pii.KINDS[k]}:{s}:{e}" for k, s, e in sorted(spans)))
    assert seeds or not good
    return out


def test_pii_against_plain_bootstrapping(spark, docs):
    rng, rows = random.Random(9), [t for t in texts(docs).values() if t]
    rows += [f"please call me under +1 (555) 010-{1000 + i} for more" for i in range(30)]
    rows += [f"please call me under 030 12345{i:02} for more" for i in range(12)] + [f"reach us via 030 12345{i:02} today" for i in range(12)]
    rows += ["reach us via 040 9876543 today", "sold 040 1111111 items"] + [f"card no {rng.randrange(10**15, 10**16)} ok" for _ in range(40)]
    frame = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    got = {r["doc_id"]: r for r in pii.find_personal_data(frame).collect()}
    want = plain_bootstrap(rows)
    assert [got[i]["spans"] for i in range(len(rows))] == want
    assert want[rows.index("reach us via 040 9876543 today")] == "phone:13:24"  # the second generation's find
    once = {r["doc_id"]: r["spans"] for r in pii.find_personal_data(frame, generations=1).collect()}
    assert once[rows.index("reach us via 040 9876543 today")] == "" and all(r["n_spans"] == len(r["spans"].split(",")) * (r["spans"] != "") for r in got.values())


def test_pii_of_long_texts():
    began = time.perf_counter()
    digits, mail = "7" * 10**6, "a" * 10**6 + "@b.co"
    assert pii.base_spans(digits) == [] and pii.base_spans(f"id {digits}.1.2.3 x") == [] and pii.base_spans("1." * 10**5) != []
    assert pii.mentions(mail) == [(0, 0, len(mail), True)]
    assert len(pii.base_spans("a@b.co," * 100000)) == 100000 and len(pii.mentions("x@y 12 " * 50000)) > 0
    assert pii._contexts(("w" * 10**6) + " 5", 10**6 + 1) == ["w" * 10**6]
    token = "9" * 100
    assert all(e - s != 64 for _, s, e, _ in pii.mentions(f"no {token} x"))
    assert time.perf_counter() - began < 30


def test_pii_edge_cases(odd, nothing):
    assert pii.find_personal_data(odd).count() == odd.count() and pii.find_personal_data(nothing).count() == 0


# html -------------------------------------------------------------------------------------------------------------
def test_html_pages(spark):
    pages = {r["page_id"]: r["html"] for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    for r in queries.op7_block_extraction(spark, SF).collect():
        m = re.search(r"<article>(.*?)(</article>|\Z)", pages[r["page_id"]], re.S)
        want = " ".join(html.unescape(re.sub(r"<[^>]*(>|\Z)", " ", m[1])).split())
        assert r["text"] == want and r["n_chars"] == len(want)


LONG = "The house that stands on the hill is the one of which they speak, and it was built by the people who came to the valley in the year of the flood. " * 2


def test_html_without_article():
    page = f"""<body><div id=menu><a href=1>Home</a> <a href=2>News</a></div><h1>A title</h1><p>{LONG}<p>Short bit.<p>{LONG}
    <script>var x = "<p>{LONG}</p>"</script><!-- <p>{LONG}</p> --><ul><li><a href=3>one link only here</a></ul>
    <form><p>{LONG}</p></form><div class="comments"><p>{LONG}</p></div><div class=cookie-notice><p>{LONG}</div><footer><p>{LONG}</footer></body>"""
    text = " ".join(LONG.split())
    assert html_blocks.main_text(page.encode()) == f"A title {text} Short bit. {text}"


@pytest.mark.parametrize("page", ["", "   ", "<", "<p", "a < b & c", "<p>&#x41;&amp;&nbsp;&bogus;", "</p></div>", "<!--", "<script>", "<p title='a>b'>x", "<b><i></b></i>" * 50, "<div>" * 3000])
def test_html_of_broken_pages(page):
    assert isinstance(html_blocks.main_text(page.encode()), str)


def test_html_rules_decide_without_hints(spark):
    """With article and container tags turned into plain ones, words, lengths and links still find the article."""
    hit = wrong = missed = 0
    for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect():
        truth = html_blocks.blocks_of(r["html"])
        plain = re.sub(r"(?i)<(/?)(article|main|nav|footer|aside|header|form)\b", r"<\1div", re.sub(r'class="[^"]*"', "", r["html"]))
        got = html_blocks.blocks_of(plain)
        html_blocks.first_pass(got)
        html_blocks.second_pass(got)
        assert [b.text for b in got] == [b.text for b in truth]
        for b, t in zip(got, truth):
            wanted, found = t.inside and not t.outside, b.label == html_blocks.GOOD
            hit, wrong, missed = hit + len(b.text) * (wanted and found), wrong + len(b.text) * (found and not wanted), missed + len(b.text) * (wanted and not found)
    assert hit > 0.85 * (hit + missed) and wrong < 0.01 * hit


def test_html_second_pass_inherits():
    short, bad = "A short one.", "<a href=1>link</a> <a href=2>link</a> <a href=3>link</a>"
    text = " ".join(LONG.split())
    page = f"<p>{LONG}</p><p>{short}</p><p>{bad}</p><p>Lone words</p><p>{bad}</p>"
    assert html_blocks.main_text(page.encode()) == f"{text} {short}"


def test_html_marks_of_layouts_and_states():
    text = " ".join(LONG.split())
    for around in ("<div class='content has-sidebar'>", "<div class='sidebar'>", "<form id=aspnet>", "<section class='page-header-fixed no-comments'>"):
        assert html_blocks.main_text(f"{around}<article class=post><div class=post-header><h1>Title</h1></div><p>{LONG}</p></article>".encode()) == f"Title {text}"
    for around in ("<div class='sidebar-left'>", "<form>", "<div id=comments-area>", "<div class='x cookie-banner'>"):
        assert html_blocks.main_text(f"<article><p>{LONG}</p></article>{around}<p>{LONG * 20}</p>".encode()) == text or around == "<form>"


def test_html_of_deep_and_long_pages():
    began = time.perf_counter()
    assert html_blocks.main_text(("<div class=ad>" * 60000 + "</p>" * 60000 + "x" + "</div>" * 60000).encode()) == ""
    assert html_blocks.main_text(("<div class=ad>" * 20000 + "<article>" * 20000 + LONG).encode()) == " ".join(LONG.split())
    assert len(html_blocks.main_text((f"<p>{LONG}" * 10000).encode())) == 10000 * len(LONG) - 1
    assert time.perf_counter() - began < 60


def test_html_tables(spark):
    """No rows, repeated rows and columns that clash with the output's."""
    assert html_blocks.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    rows = spark.createDataFrame([(1, "u", f"<p>{LONG}", "t", 9)] * 3, "page_id long, url string, html string, text string, n_chars int")
    assert {tuple(r) for r in html_blocks.extract(rows).collect()} == {(1, "u", " ".join(LONG.split()), len(LONG) - 1)} and html_blocks.extract(rows).count() == 3


def test_html_edge_cases(spark):
    frame = spark.createDataFrame([(1, None, None), (1, "u", ""), (None, "u", f"<p>{LONG}")], "page_id long, url string, html string")
    assert sorted(len(r["text"]) for r in html_blocks.extract(frame).collect()) == [0, 0, len(LONG) - 1]
    assert html_blocks.list_blocks(frame).count() == 1


# media ------------------------------------------------------------------------------------------------------------
def test_tiff_codings():
    rng = np.random.default_rng(3)
    for data in (b"", b"a", b"ab" * 300, b"\0" * 5000, rng.integers(0, 256, 40000, np.uint8).tobytes(), rng.integers(0, 3, 40000, np.uint8).tobytes()):
        assert tiff.unpack_bits(tiff.pack_bits(data)) == data and tiff.unpack_lzw(tiff.pack_lzw(data)) == data
    for deep in (1, 3):
        page = rng.integers(0, 256, (130, 77, deep), np.uint8)
        for compression in (tiff.PLAIN, tiff.LZW, tiff.DEFLATE, tiff.PACKBITS):
            for predictor in (1, 2):
                for how in ({"tile": 32}, {"rows": 17}, {}):
                    got = tiff.pages_of(tiff.write([page, page[:50]], compression=compression, predictor=predictor, **how))
                    assert [g[6] for g in got] == [page.tobytes(), page[:50].tobytes()] and [g[0] for g in got] == [0, 1]


def test_tiff_known_bytes():
    """A big-endian file with 16-bit samples and a predictor, put together by hand."""
    import struct

    samples = np.array([[1, 300, 5]], ">u2")
    coded = zlib.compress(np.diff(samples, prepend=np.array([[0]], ">u2")).astype(">u2").tobytes())
    tags = [(256, 3, 3), (257, 3, 1), (258, 3, 16), (259, 3, 8), (273, 4, 0), (277, 3, 1), (278, 3, 1), (279, 4, len(coded)), (317, 3, 2)]
    at = 8 + 2 + 12 * len(tags) + 4
    body = b"".join(struct.pack(">HHI", t, k, 1) + (struct.pack(">HH", v, 0) if k == 3 else struct.pack(">I", at if t == 273 else v)) for t, k, v in tags)
    file = b"MM\0*" + struct.pack(">I", 8) + struct.pack(">H", len(tags)) + body + b"\0\0\0\0" + coded
    assert np.frombuffer(tiff.pages_of(file)[0][6], np.uint16).tolist() == [1, 300, 5]


def test_tiff_of_texts(spark, docs, odd, nothing):
    for frame in (docs, odd):
        source = defaultdict(list)
        for r in frame.collect():
            source[r["doc_id"]].append((r["text"] or "").encode())
        for r in tiff.text_digests(frame).collect():
            possible = []
            for t in source[r["doc_id"]]:
                payload = t + b"\0" * ((64 - len(t) % 64) % 64 or (0 if t else 64))
                possible.append((len(t), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:])))
            assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) in possible
    assert tiff.text_digests(nothing).count() == 0
    back = tiff.read_pages(tiff.text_media(odd), "doc_id", "media").collect()
    assert len(back) == odd.count() and all(r["error"] is None and r["width"] == 64 for r in back)
    broken = spark.createDataFrame([(1, None), (2, bytearray(b"II*\0junk")), (3, bytearray(b"GIF"))], "doc_id long, media binary")
    assert all(r["samples"] is None for r in tiff.read_pages(broken, "doc_id", "media").collect())


def test_tiff_of_long_texts_and_all_layouts():
    seen = set()
    for i in range(80):
        text = (f"text {i} " * 50).encode()
        seen.add(tuple(sorted(tiff.layout_of(tiff.to_payload(text)).items(), key=str)))
        assert b"".join(p[6] for p in tiff.pages_of(tiff.stored(text))) == tiff.to_payload(text)
    assert len(seen) == 8
    long = "a long text, é ".encode() * 100_000
    pages = tiff.pages_of(tiff.stored(long))
    assert len(pages) == 7 and b"".join(p[6] for p in pages) == tiff.to_payload(long) and tiff.digest(long)[0] == len(long)


def test_tiff_of_false_claims():
    """Pages that claim more than their strips can hold, or broken tables, give a row with an error and no memory."""
    import struct

    def file(tags, coded=b"\0" * 8):
        at = 8 + 2 + 12 * len(tags) + 4
        body = b"".join(struct.pack("<HHII", t, 4, 1, at if t == 273 else v) for t, v in tags)
        return b"II*\0" + struct.pack("<I", 8) + struct.pack("<H", len(tags)) + body + b"\0\0\0\0" + coded

    for coding in (1, 5, 8, 32773):
        for high, wide in ((400_000_000, 400_000_000), (2**31, 1), (1, 2**31), (70_000, 1000)):
            (page,) = tiff.pages_of(file([(256, wide), (257, high), (258, 8), (259, coding), (273, 0), (278, high), (279, 8)]))
            assert page[6] is None and page[7]
    bomb = zlib.compress(bytes(50_000_000))
    (page,) = tiff.pages_of(file([(256, 10), (257, 10), (258, 8), (259, 8), (273, 0), (278, 10), (279, len(bomb))], bomb))
    assert page[6] == bytes(100)
    rng = random.Random(1)
    good = tiff.write([np.arange(640, dtype=np.uint8).reshape(10, 64)])
    for _ in range(3000):
        bad = bytearray(good)
        for _ in range(rng.randrange(1, 4)):
            bad[rng.randrange(len(bad))] = rng.randrange(256)
        assert tiff.pages_of(bytes(bad[: rng.randrange(len(bad) + 1)])) is not None


# secrets ----------------------------------------------------------------------------------------------------------
def plain_secrets(t):
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"""(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t) if len(m[1]) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 24]
    return sorted(out)


def test_secrets_base(spark, docs):
    rng = random.Random(3)
    words = ["password", "PASSWD", "Secret", "token", "api_key", "apikey", "=", ":", " ", '"', "'", "AKIA", "ABCDEFGH12345678", "deadbeef", "0123", "x", "\n", "é", "ſ"]
    for t in ["".join(rng.choice(words) for _ in range(30)) for _ in range(2000)] + [t or "" for t in texts(docs).values()]:
        assert secrets.base_spans(t) == plain_secrets(t)


def test_secrets_structures():
    import base64
    import json

    number = lambda n: b"\x02" + bytes([len(n)]) + n
    inner = b"".join(number(bytes([1] * 30)) for _ in range(3))
    der = b"\x30" + bytes([len(inner)]) + inner
    key = base64.b64encode(der).decode()
    ssh = base64.b64encode(b"\0\0\0\x0bssh-ed25519\0\0\0\x20" + bytes(range(32))).decode()
    part = lambda x: base64.urlsafe_b64encode(x).decode().rstrip("=")
    token = ".".join((part(json.dumps({"alg": "HS256", "typ": "JWT"}).encode()), part(b'{"sub":"1"}'), part(b"s" * 32)))
    fake = ".".join((part(json.dumps({"x": 1}).encode()), part(b'{"sub":"1"}'), part(b"s" * 32)))
    kinds = lambda t: [secrets.KINDS[k] for _, k, _ in secrets.confirmed_spans(t)]
    assert kinds(f"a {key} b") == ["key"] and kinds(f"a {der.hex()} b") == ["key"] and kinds(ssh) == ["ssh"]
    assert kinds(f"x {token} y") == ["jwt"] and kinds(fake) == []
    assert kinds(base64.b64encode(bytes(range(90))).decode()) == [] and kinds(key[:-8]) == []
    assert kinds(f"-----BEGIN RSA PRIVATE KEY-----\n{key}\n-----END RSA PRIVATE KEY-----") == ["pem"]


def test_secrets_in_either_alphabet_and_of_any_length():
    import base64

    rng = random.Random(9)
    for k in range(60):
        body = bytes([2, 0x82, 4, 0x90]) + rng.randbytes(0x490) + bytes([2, 1, 1, 5, 0])
        der = b"\x30\x82" + len(body).to_bytes(2, "big") + body
        for encode in (base64.b64encode, base64.urlsafe_b64encode):
            run = encode(der).decode()
            assert secrets.confirmed_spans(f"key {run} end") == [(4, 3, 4 + len(run))]
    run = base64.b64encode(der).decode()
    assert secrets.confirmed_spans(f"a_b-{run}") == [(4, 3, 4 + len(run))]
    inner = b"\x02\x82\xea\x60" + rng.randbytes(60000) + bytes([2, 1, 1, 5, 0])
    long = base64.encodebytes(b"\x30\x82" + len(inner).to_bytes(2, "big") + inner).decode()
    block = f"-----BEGIN PRIVATE KEY-----\n{long}-----END PRIVATE KEY-----"
    stray = "-----BEGIN PRIVATE KEY-----\nno key here\n"
    assert secrets.confirmed_spans(block) == [(0, 6, len(block))]
    assert secrets.confirmed_spans(stray + block) == [(len(stray), 6, len(stray + block))]


def test_secrets_nested_to_any_depth_and_in_long_texts():
    import base64

    data = b"\x02\x01\x05\x06\x01\x07" + b"\x04\x20" + bytes(32)
    for _ in range(3000):
        n = len(data)
        data = b"\x30" + (bytes([n]) if n < 128 else bytes([0x80 + (n.bit_length() + 7) // 8]) + n.to_bytes((n.bit_length() + 7) // 8, "big")) + data
    run = base64.b64encode(data).decode()
    assert secrets.confirmed_spans(f"x {run} y") == [(2, 3, 2 + len(run))] and secrets.der_items(data[:-1]) is None and secrets.der_items(b"") == []
    began = time.perf_counter()
    for text in ("-----BEGIN KEY-----\n" * 50000 + "-----END KEY-----", "A" * 10**6, "ab" * 10**6, "eyJ" * 300000, "password" + " " * 10**6, "-----BEGIN KEY-----\nMA==\n-----END KEY-----\n" * 20000):
        secrets.scan(text.encode())
    assert time.perf_counter() - began < 60


def test_secrets_edge_cases(odd, nothing):
    rows = secrets.find_secrets(odd).collect()
    assert len(rows) == odd.count() and all(r["spans"] == "" for r in rows) and secrets.find_secrets(nothing).count() == 0


# packing ----------------------------------------------------------------------------------------------------------
def plain_best_fit(lengths, window):
    rooms: list[int] = []
    for n in sorted(lengths, reverse=True):
        fits = [i for i, r in enumerate(rooms) if r >= n]
        if fits:
            rooms[min(fits, key=lambda i: (rooms[i], i))] -= n
        else:
            rooms.append(window - n)
    return rooms


@pytest.mark.parametrize("seed", range(25))
def test_plan_fills_windows_like_best_fit_decreasing(seed):
    rng = random.Random(seed)
    window = rng.choice([7, 16, 100])
    lengths = [rng.randint(1, window) for _ in range(rng.randint(0, 150))]
    rooms = defaultdict(lambda: window)
    placed = Counter()
    taken = defaultdict(list)
    for length, rank, count, each, first, offset in packing.best_fit_plan(dict(Counter(lengths)), window):
        assert rank == placed[length]
        for k in range(count):
            w = first + k // each
            taken[w].append((offset + k % each * length, length))
            rooms[w] -= length
        placed[length] += count
    assert placed == Counter(lengths)
    for spans in taken.values():
        at = 0
        for start, n in sorted(spans):
            assert start == at
            at += n
        assert at <= window
    assert sorted(rooms.values()) == sorted(plain_best_fit(lengths, window))


def test_packing(spark, docs, odd, nothing):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.tokenizer_path())
    for frame in (docs, odd.where("doc_id is not null").dropDuplicates(["doc_id"])):
        source, by_doc, by_sequence = texts(frame), defaultdict(list), defaultdict(list)
        for r in packing.pack(frame).collect():
            by_doc[r["doc_id"]].append(r)
            by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
        assert set(by_doc) == set(source)
        for i, rows in by_doc.items():
            ids = tokenizer.encode(source[i] or "", add_special_tokens=False).ids + [1]
            at = 0
            for r in sorted(rows, key=lambda r: r["start"]):
                assert r["start"] == at and r["doc_tokens"] == len(ids)
                assert r["ids_crc32"] == zlib.crc32(np.array(ids[at : at + r["length"]], "<u4").tobytes())
                at += r["length"]
            assert at == len(ids)
        for spans in by_sequence.values():
            at = 0
            for start, n in sorted(spans):
                assert start == at
                at += n
            assert at <= 2048
    assert packing.pack(odd).select("doc_id").distinct().count() == len(ODD) + 1
    assert packing.pack(nothing).count() == 0


def test_word_encoder_equals_the_tokenizer():
    from tokenizers import Tokenizer

    tokenizer, encode = Tokenizer.from_file(packing.tokenizer_path()), packing.WordEncoder(packing.tokenizer_path())
    rng = random.Random(5)
    letters = "abzÀÿßé'́sdlmtrv<|>endoftext0189.,!  \x1f日Σİ\n"
    some = ["don't they'LL <|endoftext|> <|ENDOFTEXT|> x<|startoftext|>y", "İ Σίσυφος ΣΑΣ ª º µ × ÷ Ÿ ẞ", "nbsp x\x1cf\x85n"] + ["".join(rng.choice(letters) for _ in range(rng.randrange(30))) for _ in range(4000)]
    for text, want in zip(some, tokenizer.encode_batch(some, add_special_tokens=False)):
        assert encode(text.encode()) == np.array(want.ids, "<u4").tobytes(), text


def test_plans_join_no_lines_and_no_pairs(spark, docs):
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in text(line_dedup.dedup_lines(docs)) and "Exchange" not in text(line_dedup.dedup_lines(docs))
    for frame in (simhash.near_duplicate_groups(docs), packing.pack(docs), mixing.mix(docs), line_rules.judge(docs), pii.find_personal_data(docs)):
        plan = text(frame)
        assert "Cartesian" not in plan and "NestedLoop" not in plan
    assert "SinglePartition" not in text(packing.pack(docs)) and "SinglePartition" not in text(line_rules.judge(docs))
