"""Line dedup: a sharded minimal perfect hash over repeated line hashes, probed by the documents.

One pass hashes the lines and finds, per distinct line, its owner (the smallest document that holds it) and
its count. Lines held by two documents or more go into shards: a perfect hash gives each of them a slot in
compact arrays of fingerprints, counts and owners. A second pass probes the arrays; no lines are joined.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grammargraph.llm.common import cut, slices
from grammargraph.llm.perfect_hash import PerfectHash

#: Arrays of at most so many bytes are broadcast; larger ones are probed shard by shard on the executors.
MAX_BROADCAST = 64 << 20
KEYS_A_SHARD = 200_000
NO_ID = (1 << 63) - 1
_SALTS = 8


def split_lines(text: bytes) -> list[bytes]:
    return text.split(b"\n")


def line_hashes(lines: list[bytes], least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Positions of the lines whose stripped, A-Z lower-cased key has least code points, and two hashes of each."""
    at, digests = [], []
    for i, line in enumerate(lines):
        if len(line) >= least:
            key = line.strip().lower()
            n = len(key)
            if n >= 4 * least or n >= least and (key.isascii() or sum(c & 0xC0 != 0x80 for c in key) >= least):
                at.append(i)
                digests.append(xxhash.xxh3_128_digest(key))
    halves = np.frombuffer(b"".join(digests), "<u8").reshape(-1, 2)
    return np.array(at, np.int64), halves[:, 0], halves[:, 1]


def _holder(least: int) -> Callable:
    """Per batch of documents, each distinct line once with its smallest and largest holder and its holders."""

    def run(batches):
        for batch in slices(batches, 1):
            ids, firsts, seconds = [], [], []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                _, h, f = line_hashes(split_lines(text or b""), least)
                if len(h):
                    h, once = np.unique(h, return_index=True)
                    ids.append(np.full(len(h), NO_ID if doc is None else doc, np.int64))
                    firsts.append(h)
                    seconds.append(f[once])
            if ids:
                h, f, d = np.concatenate(firsts), np.concatenate(seconds), np.concatenate(ids)
                order = np.lexsort((d, f, h))
                h, f, d = h[order], f[order], d[order]
                new = np.concatenate(([True], (h[1:] != h[:-1]) | (f[1:] != f[:-1])))
                start = np.flatnonzero(new)
                end = np.append(start[1:], len(h))
                yield pa.RecordBatch.from_pydict({"h": h[start].view(np.int64), "f": f[start].view(np.int64), "lo": d[start], "hi": d[end - 1], "n": end - start})

    return run


def repeated_lines(docs: DataFrame, id_col: str, text_col: str, least: int) -> DataFrame:
    """(h, f, owner, n) of each line key that at least two documents hold; copies are summed before the shuffle."""
    chosen = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("binary"))
    held = chosen.mapInArrow(_holder(least), "h long, f long, lo long, hi long, n long")
    return held.groupBy("h", "f").agg(F.min("lo").alias("owner"), F.max("hi").alias("hi"), F.sum("n").alias("n")).where("owner < hi").drop("hi")


def _shard_of(h: np.ndarray, shards: int) -> np.ndarray:
    return ((h >> np.uint64(33)) % np.uint64(shards)).astype(np.int64)


def _build(shards: int) -> Callable:
    def run(batches):
        table = pa.Table.from_batches(list(batches), schema=pa.schema([("h", pa.int64()), ("f", pa.int64()), ("owner", pa.int64()), ("n", pa.int64())]))
        h, f, owner, n = (table.column(i).to_numpy() for i in range(4))
        h, f = h.view(np.uint64), f.view(np.uint64)
        shard = _shard_of(h, shards)
        for s in np.unique(shard):
            mine = shard == s
            # two lines with one 64-bit hash would share a slot: those are listed apart
            keys, where, count = np.unique(h[mine], return_index=True, return_counts=True)
            index = PerfectHash.build(keys)
            slot = index.slots(keys)
            rows = np.flatnonzero(mine)[where]
            arrays = [np.empty(len(keys), t) for t in ("<u8", "<i8", "<u4")]
            for array, values in zip(arrays, (f[rows], owner[rows], np.minimum(n[rows], 0xFFFFFFFF))):
                array[slot] = values
            twice = np.flatnonzero(mine)[np.isin(h[mine], keys[count > 1])]
            side = np.stack([h[twice], f[twice], owner[twice].view(np.uint64), n[twice].view(np.uint64)]).astype("<u8").tobytes() if len(twice) else b""
            yield pa.RecordBatch.from_pydict({"shard": [int(s)], "sizes": [index.sizes], "bits": [index.words.tobytes()], "prints": [arrays[0].tobytes()], "owners": [arrays[1].tobytes()], "counts": [arrays[2].tobytes()], "side": [side]}, schema=_BLOB)

    return run


_BLOB = pa.schema([("shard", pa.int32()), ("sizes", pa.list_(pa.int64())), ("bits", pa.binary()), ("prints", pa.binary()), ("owners", pa.binary()), ("counts", pa.binary()), ("side", pa.binary())])
_BLOB_DDL = "shard int, sizes array<long>, bits binary, prints binary, owners binary, counts binary, side binary"


class Shard:
    """One shard's arrays, ready to be probed."""

    def __init__(self, row: dict) -> None:
        self.index = PerfectHash(list(row["sizes"]), np.frombuffer(row["bits"], "<u8"))
        self.prints, self.owners, self.counts = (np.frombuffer(row[x], t) for x, t in (("prints", "<u8"), ("owners", "<i8"), ("counts", "<u4")))
        side = np.frombuffer(row["side"], "<u8").reshape(4, -1) if row["side"] else np.empty((4, 0), np.uint64)
        self.side = {(int(a), int(b)): (int(np.uint64(c).view(np.int64)), int(n)) for a, b, c, n in side.T}

    def probe(self, h: np.ndarray, f: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Owner and holders of each line: NO_ID - its own document's affair - and 0 where it is not a repeated line."""
        slot = self.index.slots(h)
        known = slot >= 0
        known[known] = self.prints[slot[known]] == f[known]
        owner, count = np.full(len(h), NO_ID, np.int64), np.zeros(len(h), np.int64)
        owner[known], count[known] = self.owners[slot[known]], self.counts[slot[known]]
        if self.side:
            for i, pair in enumerate(zip(h.tolist(), f.tolist())):
                if pair in self.side:
                    owner[i], count[i] = self.side[pair]
        return owner, count


def build_shards(repeated: DataFrame, shards: int) -> DataFrame:
    """The arrays, one row a shard, from the repeated lines dealt out by shard."""
    where = F.pmod(F.shiftrightunsigned("h", 33), F.lit(shards))
    return repeated.select("h", "f", "owner", "n").repartition(shards, where).mapInArrow(_build(shards), _BLOB_DDL)


def _strip(doc: int | None, lines: list[bytes], at: np.ndarray, owner: np.ndarray, count: np.ndarray, full: bool) -> tuple:
    """A line goes if two documents or more hold it, by the count array, and a smaller one than this owns it."""
    drop = set(at[(count > 1) & (owner < (NO_ID if doc is None else doc))].tolist())
    kept = b"\n".join(x for i, x in enumerate(lines) if i not in drop) if drop else b"\n".join(lines)
    return (len(lines), len(drop), hashlib.sha256(kept).hexdigest(), int((count > 1).sum()), int(count.max(initial=0)), *([kept.decode("utf-8", "replace")] if full else []))


def _rows(batch: pa.RecordBatch, made: list[tuple], width: int, schema: pa.Schema) -> pa.RecordBatch:
    """The id, what was made of each row, and the columns of batch that follow the first width ones."""
    carried = [batch.column(i) for i in range(width, batch.num_columns)]
    fields = list(schema)[1 : len(schema) - len(carried)]
    columns = [pa.array(list(c), t.type) for c, t in zip(zip(*made), fields)] if made else [pa.array([], t.type) for t in fields]
    kept = [c.cast(schema.field(len(schema) - len(carried) + i).type) for i, c in enumerate(carried)]
    return pa.RecordBatch.from_arrays([batch.column(0), *columns, *kept], schema=schema)


def _probe_all(blobs, shards: int, least: int, full: bool, schema: pa.Schema) -> Callable:
    def run(batches):
        arrays = {row["shard"]: Shard(row) for row in blobs.value}
        for batch in slices(batches, 1):
            ids = batch.column(0).to_pylist()
            docs = [split_lines(x or b"") for x in batch.column(1).to_pylist()]
            hashed = [line_hashes(x, least) for x in docs]
            h, f = np.concatenate([x[1] for x in hashed]), np.concatenate([x[2] for x in hashed])
            owner, count, shard = np.full(len(h), NO_ID, np.int64), np.zeros(len(h), np.int64), _shard_of(h, shards)
            for s in np.unique(shard):
                if s in arrays:
                    mine = shard == s
                    owner[mine], count[mine] = arrays[s].probe(h[mine], f[mine])
            bounds = np.cumsum([len(x[0]) for x in hashed])[:-1]
            made = [_strip(d, x, k[0], o, n, full) for d, x, k, o, n in zip(ids, docs, hashed, np.split(owner, bounds), np.split(count, bounds))]
            yield _rows(batch, made, 2, schema)

    return run


def _asks(least: int, shards: int) -> Callable:
    def run(batches):
        for batch in slices(batches, 1):
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                _, h, f = line_hashes(split_lines(text or b""), least)
                if len(h):
                    h, once = np.unique(h, return_index=True)
                    yield pa.RecordBatch.from_pydict({"shard": _shard_of(h, shards).astype(np.int32), "h": h.view(np.int64), "f": f[once].view(np.int64), "doc": np.full(len(h), NO_ID if doc is None else doc, np.int64)})

    return run


def _answer(batches):
    held: tuple | None = None
    for batch in batches:
        shard = batch.column("shard").to_numpy()
        for s in np.unique(shard):
            part = batch.filter(pa.array(shard == s))
            row = part.column("sizes").is_valid().to_numpy(zero_copy_only=False)
            if row.any():
                held = (s, Shard(part.filter(pa.array(row)).slice(0, 1).to_pylist()[0]))
            part = part.filter(pa.array(~row))
            if held and held[0] == s and part.num_rows:
                h, f, doc = (part.column(c).to_numpy() for c in ("h", "f", "doc"))
                owner, count = held[1].probe(h.view(np.uint64), f.view(np.uint64))
                hit = count > 0
                yield pa.RecordBatch.from_pydict({"doc": doc[hit], "h": h[hit], "f": f[hit], "owner": owner[hit], "n": count[hit]})


def _probe_answers(least: int, full: bool, schema: pa.Schema) -> Callable:
    def run(batches):
        for batch in slices(batches, 1):
            made = []
            for doc, text, found in zip(*(batch.column(i).to_pylist() for i in range(3))):
                lines = split_lines(text or b"")
                at, h, f = line_hashes(lines, least)
                known = {(x["h"], x["f"]): (x["owner"], x["n"]) for x in found or []}
                told = np.array([known.get(p, (NO_ID, 0)) for p in zip(h.view(np.int64).tolist(), f.view(np.int64).tolist())], np.int64).reshape(-1, 2)
                made.append(_strip(doc, lines, at, told[:, 0], told[:, 1], full))
            yield _rows(batch, made, 3, schema)

    return run


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = 10, full: bool = True, max_broadcast: int = MAX_BROADCAST, carry: str | None = None) -> DataFrame:
    """(id, n_lines, n_dropped, kept_sha256, n_shared, most_holders[, kept][, carried]) per row: repeated lines stay in their smallest document only.

    n_shared counts the row's lines that several documents hold, most_holders is the greatest count of any of
    them; both are read from the count arrays. Ids must be whole numbers. A line's key is the line without white space at its ends, A-Z lower-cased; shorter keys always stay. A
    null or empty text is one empty line. Rows that repeat an id count as one document; a null id sorts last.
    Where the arrays exceed max_broadcast bytes, the documents' line hashes travel to the shards instead, in
    salted streams that hold one shard at a time, and the answers come back by document. carry names a column of docs that is passed through.
    """
    id_type = docs.schema[id_col].dataType
    named = "n_lines long, n_dropped long, kept_sha256 string, n_shared long, most_holders long" + (", kept string" if full else "")
    extra = [T.StructField(carry, docs.schema[carry].dataType)] if carry else []
    schema = T.StructType([T.StructField(id_col, T.LongType()), *T._parse_datatype_string(named).fields, *extra])
    chosen = docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col).cast("binary").alias("_bytes"), *([carry] if carry else []))
    repeated = cut(repeated_lines(docs, id_col, text_col, least))
    shards = max(1, -(-repeated.count() // KEYS_A_SHARD))
    blobs = cut(build_shards(repeated, shards))
    total = blobs.select(F.sum(F.length("bits") + F.length("prints") + F.length("owners") + F.length("counts") + F.length("side"))).first()[0] or 0
    if total <= max_broadcast:
        sent = docs.sparkSession.sparkContext.broadcast([r.asDict() for r in blobs.collect()])
        out = chosen.mapInArrow(_probe_all(sent, shards, least, full, _arrow(schema)), schema)
    else:
        asks = chosen.mapInArrow(_asks(least, shards), "shard int, h long, f long, doc long").withColumn("salt", F.pmod(F.xxhash64("doc"), F.lit(_SALTS)).cast("int"))
        arrays = blobs.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(_SALTS - 1))))
        mixed = arrays.unionByName(asks, allowMissingColumns=True).repartition("shard", "salt").sortWithinPartitions("shard", "salt", F.col("sizes").isNull())
        found = mixed.drop("salt").mapInArrow(_answer, "doc long, h long, f long, owner long, n long").groupBy("doc").agg(F.collect_set(F.struct("h", "f", "owner", "n")).alias("found"))
        joined = chosen.join(found, F.coalesce(F.col(id_col), F.lit(NO_ID)) == F.col("doc"), "left").select(id_col, "_bytes", "found", *([carry] if carry else []))
        out = joined.mapInArrow(_probe_answers(least, full, _arrow(schema)), schema)
    return out.withColumn(id_col, F.col(id_col).cast(id_type))


def _arrow(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)
