"""Packing token sequences: best-fit decreasing over a segment tree of remaining capacities.

Best-fit decreasing needs the lengths only, and there are at most `window` different ones. So the plan is
made from the histogram of lengths: windows with equal room are kept as ranges of ids, a segment tree over
the capacities 0..window finds the tightest room, and a length class is placed range by range. The plan's
size depends on the window, not on the corpus. Pieces then look up their place by class and rank.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections import deque
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grammargraph.llm.common import cut, slices

WINDOW = 2048
END_ID = 1
#: Distinct words kept per task.
CACHE = 300_000


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from grammargraph import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


#: Parts of which the tokenizer's normaliser only lowers the case: printable ASCII and Latin-1 letters.
_PLAIN = re.compile("[!-~\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+")
#: The tokenizer's own word pattern, written for such parts in lower case. Fixed values of its file.
_SPLIT = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-z\u00df-\u00f6\u00f8-\u00ff]+|[0-9]|[^a-z0-9\u00df-\u00f6\u00f8-\u00ff]+")


def _byte_letters() -> dict[int, int]:
    """Byte-level vocabularies spell a byte as its Latin-1 character if that is printable, the rest from U+0100 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: 256 + i for i, b in enumerate(hidden)}


class WordEncoder:
    """Ids of a text by a tokenizer that drops white space, so that space-separated parts are encoded apart and kept.

    Plain parts are cut into the tokenizer's words and given to its model; all others take its whole encoder.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.known: dict[bytes, bytes] = {}
        self.words: dict[str, bytes] = {}
        self.letters = _byte_letters()

    def __call__(self, text: bytes) -> bytes:
        """The ids as little-endian unsigned 32-bit numbers."""
        parts = (text if b"<|" in text else text.lower()).split()
        if len(self.known) > CACHE:
            self.known.clear()
        if len(self.words) > CACHE:
            self.words.clear()
        known = self.known
        found = list(map(known.get, parts))
        for i in [i for i, got in enumerate(found) if got is None]:
            part = parts[i]
            found[i] = got = known.get(part) or self.part(part)
            if len(part) <= 64:
                known[part] = got
        return b"".join(found)

    def forget(self) -> None:
        self.known.clear()
        self.words.clear()

    def part(self, part: bytes) -> bytes:
        if part.isalpha():  # ASCII letters only
            return self.word(part.decode())
        if part[:-1].isalpha() and part[-1] in b".,;:!?|":
            return self.word(part[:-1].decode()) + self.word(chr(part[-1]))
        text = part.decode("utf-8", "replace")
        if not _PLAIN.fullmatch(text) or "<|" in text:
            return self.spelled(self.tokenizer.encode(text, add_special_tokens=False).ids)
        return b"".join([self.word(w) for w in _SPLIT.findall(text.lower())])

    def word(self, word: str) -> bytes:
        """One word of the tokenizer's pattern, or any ASCII letters or single sign of it."""
        got = self.words.get(word)
        if got is None:
            letters = word.lower() if word.isascii() else word.encode().decode("latin-1").translate(self.letters)
            got = self.spelled([t.id for t in self.model.tokenize(letters)])
            if len(word) <= 64:
                self.words[word] = got
        return got

    @staticmethod
    def spelled(ids: list[int]) -> bytes:
        return _SPELL[len(ids)](*ids) if len(ids) < len(_SPELL) else struct.pack(f"<{len(ids)}I", *ids)


_SPELL = [struct.Struct(f"<{n}I").pack for n in range(24)]
_ENCODERS: dict[str, WordEncoder] = {}


def _pieces(path: str, window: int, full: bool, schema: pa.Schema) -> Callable:
    def run(batches):
        if path not in _ENCODERS:
            _ENCODERS[path] = WordEncoder(path)
        encode = _ENCODERS[path]
        end = END_ID.to_bytes(4, "little")
        for batch in slices(batches, 1):
            rows = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                ids = encode(text or b"") + end
                n = len(ids) // 4
                for start in range(0, n, window):
                    part = ids[4 * start : 4 * (start + window)]
                    rows.append((doc, start, len(part) // 4, zlib.crc32(part), n, *([part] if full else [])))
            columns = [pa.array(list(c), t.type) for c, t in zip(zip(*rows), schema)] if rows else [pa.array([], t.type) for t in schema]
            yield pa.RecordBatch.from_arrays(columns, schema=schema)
        encode.forget()  # workers are used again by other operators

    return run


def pieces(docs: DataFrame, path: str, window: int = WINDOW, full: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, start, length, ids_crc32, doc_tokens[, ids]): full windows of overlong documents, then what remains."""
    from pyspark.sql.pandas.types import to_arrow_schema

    chosen = docs.select(id_col, F.col(text_col).cast("binary").alias("_bytes"))
    rest = "start long, length long, ids_crc32 long, doc_tokens long" + (", ids binary" if full else "")
    schema = T.StructType([chosen.schema[0], *T._parse_datatype_string(rest).fields])
    return chosen.mapInArrow(_pieces(path, window, full, to_arrow_schema(schema)), schema)


class CapacityTree:
    """Which remaining capacities have an open window; the least one that is at least some length, in log time."""

    def __init__(self, most: int) -> None:
        self.base = 1 << most.bit_length()
        self.open = [False] * (2 * self.base)

    def set(self, capacity: int, value: bool) -> None:
        i = capacity + self.base
        self.open[i] = value
        while i > 1:
            i //= 2
            self.open[i] = self.open[2 * i] or self.open[2 * i + 1]

    def tightest(self, length: int) -> int | None:
        i = length + self.base
        if self.open[i]:
            return length
        while i > 1 and (i % 2 or not self.open[i + 1]):
            i //= 2
        if i <= 1:
            return None
        i += 1
        while i < self.base:
            i = 2 * i if self.open[2 * i] else 2 * i + 1
        return i - self.base


def best_fit_plan(histogram: dict[int, int], window: int = WINDOW) -> list[tuple[int, int, int, int, int, int]]:
    """Rows (length, first_rank, count, per_window, first_window, offset) of best-fit decreasing over the histogram.

    Ranks first_rank.. of a class fill the windows first_window.. in order, per_window in each, from offset.
    Placing one item leaves a room that is again the tightest if the length still fits, so a range of equal
    windows takes per_window = room // length items each before the next range is asked.
    """
    tree, ranges, plan, made = CapacityTree(window), {}, [], 0

    def put(room: int, first: int, count: int) -> None:
        if room and count:
            ranges.setdefault(room, deque()).append((first, count))
            tree.set(room, True)

    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        while left:
            room = tree.tightest(length)
            if room is None:
                each = window // length
                first, count, room = made, -(-left // each), window
                made += count
            else:
                first, count = ranges[room].popleft()
                if not ranges[room]:
                    tree.set(room, False)
                each = room // length
            used = min(count, -(-left // each))
            placed = min(left, used * each)
            plan.append((length, rank, placed, each, first, window - room))
            whole, part = divmod(placed, each)
            put(room - each * length, first, whole)
            if part:
                put(room - part * length, first + whole, 1)
            if used < count:
                ranges.setdefault(room, deque()).appendleft((first + used, count - used))
                tree.set(room, True)
            left, rank = left - placed, rank + placed
    return plan


def pack(docs: DataFrame, path: str | None = None, window: int = WINDOW, full: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pieces with sequence_id and offset: gapless sequences of at most window ids, none of them in two places.

    A null text is an empty one and holds the end id only. Rows that repeat an id are packed as they come. The
    ranks inside a length class come from a hash of id and start over a number of groups that grows with the
    corpus, so that no length, however common, is ranked in one task.
    """
    cut_up = cut(pieces(docs, path or tokenizer_path(), window, full, id_col, text_col))
    classes = cut_up.groupBy("length").count().collect()  # at most window rows
    spark, total = docs.sparkSession, sum(r["count"] for r in classes)
    plan = best_fit_plan({r["length"]: r["count"] for r in classes}, window)
    groups = max(64, total // 50_000)
    mixed = cut_up.withColumn("_mix", F.xxhash64(F.lit(7), F.col(id_col), F.col("start"))).withColumn("_group", F.pmod("_mix", F.lit(groups)))
    sums = mixed.groupBy("length", "_group").agg(F.count("*").alias("_n"))
    before = sums.selectExpr("length", "_group", "_n", "sum(_n) over (partition by length order by _group) - _n as _before")
    here = mixed.selectExpr("*", f"row_number() over (partition by length, _group order by _mix, `{id_col}`, start) - 1 as _row")
    table = spark.createDataFrame(plan or [(0, 0, 0, 1, 0, 0)], "length long, _first long, _count long, _each long, _window long, _at long")
    steps = table.groupBy("length").agg(F.sort_array(F.collect_list(F.struct("_first", "_count", "_each", "_window", "_at"))).alias("_all"))
    # a group's ranks run on, so few of its class's steps concern it; they are picked once per group
    met = F.filter("_all", lambda s: (s["_first"] < F.col("_before") + F.col("_n")) & (F.col("_before") < s["_first"] + s["_count"]))
    grouped = before.join(F.broadcast(steps), "length").select("length", "_group", "_before", met.alias("_steps"))
    ranked = here.join(grouped, ["length", "_group"]).withColumn("_rank", F.col("_row") + F.col("_before"))
    place = F.element_at(F.filter("_steps", lambda s: (s["_first"] <= F.col("_rank")) & (F.col("_rank") < s["_first"] + s["_count"])), 1)
    found = ranked.withColumn("_p", place).withColumn("_k", F.col("_rank") - F.col("_p._first"))
    out = found.withColumn("sequence_id", F.col("_p._window") + F.floor(F.col("_k") / F.col("_p._each"))).withColumn("offset", F.col("_p._at") + F.pmod(F.col("_k"), F.col("_p._each")) * F.col("length"))
    return out.select(*cut_up.columns, "sequence_id", "offset")
