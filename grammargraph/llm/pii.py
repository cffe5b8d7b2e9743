"""Personal data: base patterns, and bootstrapped contextual extraction of identifiers that they miss.

The spans of the base patterns are seeds. The words before an identifier are a lexical pattern; tokens that
look like identifiers are its instances. Scores travel over the graph of patterns and instances: a pattern
is as good as its instances, an instance as its best patterns. Patterns that end with a high score, and with
enough different seeds, point out identifiers of formats that no base pattern knows; these are the seeds of a
next generation, which finds patterns that no base seed stands behind.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from itertools import accumulate

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.llm.common import cut, salted_lookup, slices

KINDS = ("email", "ip", "card", "phone")
# Fixed patterns of the base kinds.
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
#: A match that starts inside a run of digits would also start with the run, so only run starts are tried.
IP = re.compile(r"(?<![0-9])([0-9]++)\.([0-9]++)\.([0-9]++)\.([0-9]++)")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

#: A token that may be an identifier: it has a digit, an at sign or a spelled-out one; groups of digits after it belong to it.
_CANDIDATE = re.compile(r"(?<!\S)(?:[A-Za-z0-9._%+-]+\s?[\[(]\s?at\s?[\])]\s?[A-Za-z0-9-]+(?:\s?(?:\.|[\[(]\s?dot\s?[\])])\s?[A-Za-z0-9-]+)+|(?=\S*[0-9@])\S{2,}(?:\x20(?=[(0-9])[()0-9.-]{2,})*)")
_EDGE = "\"'`.,;:!?()[]{}<>"
#: Words of context on the left; the whole of them and the nearest one are patterns.
LEFT = 2
#: A pattern needs so many different seed instances and this score; scores lie between 0 and 1.
LEAST_SEEDS = 4
LEAST_SCORE = 0.8
ROUNDS = 3
#: Generations of seeds: those of the base patterns, and those that patterns found so far point out.
GENERATIONS = 3


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = ord(d) - 48
        total += x if i % 2 == 0 else (2 * x if x < 5 else 2 * x - 9)
    return total % 10 == 0


def _octet(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) <= 3 and int(part or "0") <= 255


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind number, start, end), leftmost and without overlaps in each kind; failing matches are dropped."""
    out: list[tuple[int, int, int]] = []
    if "@" in text:
        out += [(0, m.start(), m.end()) for m in _emails(text)]
    if _DIGIT_DOT.search(text):
        out += [(1, m.start(), m.end()) for m in IP.finditer(text) if all(_octet(p) for p in m.groups())]
    if _DIGITS.search(text):
        for m in CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append((2, m.start(), m.end()))
    if "+" in text:
        out += [(3, m.start(), m.end()) for m in PHONE.finditer(text) if 9 <= sum("0" <= c <= "9" for c in m[0]) <= 15]
    return out


_DIGIT_DOT = re.compile(r"[0-9]\.[0-9]")
_DIGITS = re.compile(r"[0-9]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def _emails(text: str):
    """Leftmost matches of EMAIL: tried from the start of the run of name characters before each at sign only."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = EMAIL.match(text, start) if start < at else None
        if m:
            yield m
            done = m.end()
        at = text.find("@", max(at + 1, done))


def shape_kind(token: str) -> int | None:
    """The kind that a candidate's form allows, None if it allows none."""
    if "@" in token or re.search(r"[\[(]\s?at\s?[\])]", token, re.I):
        return 0
    if token.count(":") >= 2 and re.fullmatch(r"[0-9A-Fa-f:.]+", token) or re.fullmatch(r"[0-9]+(?:\.[0-9]+){3}(?::[0-9]+)?", token):
        return 1
    digits = sum(c.isdigit() for c in token)
    if digits >= 12 and re.fullmatch(r"[0-9](?:[ -]?[0-9])+", token):
        return 2
    if 6 <= digits <= 15 and re.fullmatch(r"[+(]?[0-9](?:[ ().-]{0,2}[0-9])*", token):
        return 3
    return None


_MASK = str.maketrans("0123456789", "0000000000")


def _contexts(text: str, start: int) -> list[str]:
    """The nearest words before start, whole ones, in lower case and with digits masked: the last one, the last two."""
    words: list[str] = []
    at = start
    while at and len(words) < LEFT:
        if not text[at - 1].isalnum():
            at -= 1
            continue
        end = at
        while at and text[at - 1].isalnum():
            at -= 1
        words.insert(0, text[at:end].lower().translate(_MASK))
    return [" ".join(words[-n:]) for n in range(1, len(words) + 1)]


def mentions(text: str) -> list[tuple[int, int, int, bool]]:
    """(kind, start, end, seed): base spans, then candidates that overlap none of them."""
    base = base_spans(text)
    out = [(k, s, e, True) for k, s, e in base]
    if not (_DIGITS.search(text) or "@" in text or "at" in text and ("[at" in text or "(at" in text or "[ at" in text or "( at" in text)):
        return out
    taken = sorted((s, e) for _, s, e in base)
    starts, reach = [s for s, _ in taken], list(accumulate((e for _, e in taken), max))
    for m in _CANDIDATE.finditer(text):
        raw = m[0]
        start = m.start() + len(raw) - len(raw.lstrip(_EDGE.replace("(", "").replace("[", "")))
        end = m.end() - (len(raw) - len(raw.rstrip(_EDGE)))
        kind = shape_kind(text[start:end]) if start < end else None
        before = bisect_left(starts, end)
        if kind is not None and not (before and reach[before - 1] > start):
            out.append((kind, start, end, False))
    return out


def _key(*parts: object) -> int:
    x = xxhash.xxh64_intdigest("\0".join(map(str, parts)))
    return x - (1 << 64) if x >> 63 else x


def _gather(batches):
    """Per batch, each (pattern, instance) once: pattern and instance as hashes, whether the instance is a seed."""
    for batch in slices(batches, 0):
        found = set()
        for raw in batch.column(0).to_pylist():
            if raw and _MAY.search(raw):
                text = raw.decode("utf-8", "replace")
                for kind, start, end, seed in mentions(text):
                    instance = _key(kind, text[start:end])
                    found.update((_key(kind, c), instance, seed) for c in _contexts(text, start))
        rows = list(found)
        yield pa.RecordBatch.from_pydict({"p": pa.array([r[0] for r in rows], pa.int64()), "i": pa.array([r[1] for r in rows], pa.int64()), "seed": pa.array([r[2] for r in rows], pa.bool_())})


_MAY = re.compile(rb"[0-9@]|[\[(] ?at", re.I)


def pattern_graph(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(p, i, seed) distinct edges between patterns and instances, over all documents."""
    edges = docs.select(F.col(text_col).cast("binary")).mapInArrow(_gather, "p long, i long, seed boolean")
    return edges.groupBy("p", "i").agg(F.max("seed").alias("seed"))


def score_patterns(edges: DataFrame, rounds: int = ROUNDS, least_seeds: int = LEAST_SEEDS, least_score: float = LEAST_SCORE, generations: int = GENERATIONS) -> DataFrame:
    """(p, score, seeds) of every pattern with enough different seeds, after some rounds over the graph in each generation.

    A pattern's score is the mean of its instances' with one doubt added; an unknown instance's is that of its
    best pattern. Seeds stay at 1. Patterns with too few seeds take no part in a generation. What patterns of
    least_score or more point out are seeds of the next generation; the run ends when there are no new ones.
    Hot patterns and instances are dealt over salts.
    """
    graph = cut(edges)
    for generation in range(generations):
        supported = graph.where("seed").groupBy("p").agg(F.count("*").alias("seeds")).where(F.col("seeds") >= least_seeds)
        kept = cut(salted_lookup(graph, supported, ["p"], F.col("i")))
        state = kept.withColumn("s", F.col("seed").cast("double"))
        for turn in range(rounds):
            patterns = cut(state.groupBy("p").agg((F.sum("s") / (F.count("*") + 1)).alias("score"), F.first("seeds").alias("seeds")))
            best = salted_lookup(kept.drop("seeds").where("not seed"), patterns, ["p"], F.col("i")).groupBy("i").agg(F.max("score").alias("best"))
            if turn < rounds - 1:
                known = salted_lookup(kept, best, ["i"], F.col("p"), how="left")
                state = known.withColumn("s", F.when(F.col("seed"), 1.0).otherwise(F.coalesce("best", F.lit(0.0))))
        found = cut(best.where(F.col("best") >= least_score).select("i", F.lit(True).alias("new")))
        if generation == generations - 1 or found.isEmpty():
            break
        graph = cut(salted_lookup(graph, found, ["i"], F.col("p"), how="left").select("p", "i", (F.col("seed") | F.col("new").isNotNull()).alias("seed")))
    return patterns


def _spelled(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in spans)


def _candidates(batches):
    """Per document, its base result, and its candidates with the hashes of their patterns."""
    for batch in slices(batches, 1):
        rows = []
        for doc, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            text = raw.decode("utf-8", "replace") if raw and _MAY.search(raw) else ""
            found = mentions(text) if text else []
            base = sorted((k, s, e) for k, s, e, seed in found if seed)
            more = [(k, s, e, [_key(k, c) for c in _contexts(text, s)]) for k, s, e, seed in found if not seed]
            rows.append((doc, *[sum(k == kind for k, _, _ in base) for kind in range(4)], hashlib.sha256(_spelled(base).encode()).hexdigest(), base, [dict(zip(("k", "s", "e", "ps"), c)) for c in more]))
        names = ["id", *(f"n_{k}" for k in KINDS), "base_sha256", "base", "more"]
        span = pa.struct([("k", pa.int32()), ("s", pa.int32()), ("e", pa.int32())])
        kinds = [batch.column(0).type, *[pa.int64()] * 4, pa.string(), pa.list_(span), pa.list_(pa.struct([("k", pa.int32()), ("s", pa.int32()), ("e", pa.int32()), ("ps", pa.list_(pa.int64()))]))]
        columns = list(zip(*rows)) if rows else [()] * len(names)
        columns[6] = [[dict(zip("kse", x)) for x in spans] for spans in columns[6]]
        yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, kinds)], names=names)


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_score: float = LEAST_SCORE, least_seeds: int = LEAST_SEEDS, rounds: int = ROUNDS, generations: int = GENERATIONS) -> DataFrame:
    """(id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added, n_spans) per row.

    Counts and the digest are those of the base patterns; spans also lists what patterns of high score point
    out. Null texts are empty. Rows that repeat an id each keep their row. Hot patterns are dealt over salts.
    """
    patterns = score_patterns(pattern_graph(docs, text_col), rounds, least_seeds, least_score, generations).where(F.col("score") >= least_score).select("p")
    kind = docs.schema[id_col].dataType.simpleString()
    span = "struct<k:int,s:int,e:int"
    marked = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("_bytes")).mapInArrow(
        _candidates, f"id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, base array<{span}>>, more array<{span},ps:array<bigint>>>")
    found = cut(marked.withColumn("row", F.monotonically_increasing_id()))
    asked = found.select("row", F.explode("more").alias("x")).select("row", F.struct("x.k", "x.s", "x.e").alias("span"), F.explode("x.ps").alias("p"))
    added = salted_lookup(asked, cut(patterns), ["p"], F.col("row")).groupBy("row").agg(F.collect_set("span").alias("added"))
    joined = found.drop("more").join(added, "row", "left").withColumn("added", F.coalesce("added", F.expr(f"cast(array() as array<{span}>>)")))
    named = F.transform(F.array_sort(F.concat("base", "added")), lambda x: F.concat_ws(":", F.element_at(F.array(*map(F.lit, KINDS)), x["k"] + 1), x["s"], x["e"]))
    return joined.select(F.col("id").alias(id_col), "n_email", "n_ip", "n_card", "n_phone", "base_sha256", F.concat_ws(",", named).alias("spans"), F.size("added").cast("long").alias("n_added"), (F.size("base") + F.size("added")).cast("long").alias("n_spans"))
