"""SimHash near-duplicates through deletion-variant signatures.

A fingerprint is cut into so few segments that, of two fingerprints within the distance, one segment
differs in at most one bit. Every segment is indexed under each one-bit wildcard; fingerprints that share an
index key are compared. One quarter of two such halves is equal, so a fingerprint travels once for each of its
four quarters and the keys are made where it arrives. Keys shared by many fingerprints are not expanded into
pairs: their fingerprints meet at stars of all one-bit neighbours, which is exact for a distance of two.

Similarity of sets of word runs has no fingerprints: similar_groups finds every pair by exact sieves.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from grammargraph.llm.common import Scratch, cut, map_texts, numbered, salted_lookup, slices
from grammargraph.operators.components import connected_components

#: Fingerprints on one key that are compared pair by pair; a fuller key takes the star path instead.
PAIRWISE = 48


def shingle_hashes(text: bytes, size: int) -> np.ndarray:
    """XXH64 (seed 42) of every run of size words, A-Z lower-cased, one space between; short texts give one run."""
    words = text.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    size = min(size, len(words))
    last = len(words) - size + 1
    hashed = xxhash.xxh64_intdigest
    return np.array([hashed(line[i:j], 42) for i, j in zip(starts[:last].tolist(), ends[size - 1 :].tolist())], np.uint64)


def majority(hashes: np.ndarray) -> int:
    """The 64 bits that are set in over half the hashes, as an unsigned number."""
    votes = np.zeros(64, np.int64)
    for i in range(0, len(hashes), 1 << 16):
        part = hashes[i : i + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8)
        votes += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * votes > len(hashes), bitorder="little").view("<u8")[0])


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _fingerprinter(size: int) -> Callable:
    return lambda: lambda text: (_signed(majority(shingle_hashes(text, size))),)


def fingerprints(docs: DataFrame, size: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp long) per row; null and empty texts have fingerprint 0."""
    return map_texts(docs, _fingerprinter(size), "fp long", (id_col,), text_col)


def variant_keys(fp: Column) -> Column:
    """Index keys of a 64-bit fingerprint for distance 2: both halves whole and under each one-bit wildcard."""
    keys = []
    for half in (0, 1):
        part = F.shiftrightunsigned(fp, 32) if half else fp.bitwiseAND(F.lit(0xFFFFFFFF))
        for bit in range(33):
            kept = part if bit == 32 else part.bitwiseAND(F.lit(0xFFFFFFFF & ~(1 << bit)))
            keys.append(kept.bitwiseOR(F.lit((half << 38) | (bit << 32)).cast("long")))
    return F.array(*keys)


def _pairs_near(fp: np.ndarray, key: np.ndarray, pairwise: int, full: np.ndarray) -> list[np.ndarray]:
    """(i, j) of the rows that share a key and differ in at most 2 bits; rows of keys of over pairwise rows are marked in full."""
    order = np.argsort(key, kind="stable")
    starts = np.flatnonzero(np.concatenate((np.ones(min(1, len(key)), bool), key[order[1:]] != key[order[:-1]])))
    sizes = np.diff(np.append(starts, len(key)))
    full[order[np.repeat(sizes > pairwise, sizes)]] = True
    left = np.repeat(sizes, sizes) - np.arange(len(key)) + np.repeat(starts, sizes) - 1  # rows of the key behind each
    left[np.repeat(sizes > pairwise, sizes)] = 0
    found, at = [], np.flatnonzero(left)
    for step in range(1, pairwise):
        at = at[left[at] >= step]
        if not len(at):
            break
        i, j = order[at], order[at + step]
        close = np.bitwise_count(fp[i] ^ fp[j]) <= 2
        found.append(np.column_stack((i[close], j[close])))
    return found


#: Stars that a task sorts at a time, 16 bytes each.
STARS = 4_000_000


def _starred(fp: np.ndarray, node: np.ndarray) -> list[np.ndarray]:
    """Links of nodes to the smallest one at each of their stars: the fingerprint and its 64 one-bit neighbours.

    Two fingerprints differ in at most 2 bits if and only if they share a star; a star itself is no node.
    """
    flips = np.append(np.uint64(1) << np.arange(64, dtype=np.uint64), np.uint64(0))
    parts, found = -(-65 * len(fp) // STARS), []
    order = np.argsort(node, kind="stable")
    fp, node = fp[order], node[order]
    for part in range(parts):
        stars, rows = [], []
        for flip in flips:
            star = fp ^ flip
            mine = np.flatnonzero((star * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)) % np.uint64(parts) == part)
            stars.append(star[mine])
            rows.append(mine)
        star, row = np.concatenate(stars), np.concatenate(rows)
        by = np.lexsort((row, star))
        star, row = star[by], row[by]
        starts = np.flatnonzero(np.concatenate((np.ones(min(1, len(star)), bool), star[1:] != star[:-1])))
        least = np.repeat(row[starts], np.diff(np.append(starts, len(star))))
        found.append(np.unique(np.column_stack((node[row], node[least]))[row != least], axis=0))
    return found


def _near(pairwise: int) -> Callable:
    def run(batches):
        columns = [[batch.column(i).to_numpy() for i in range(3)] for batch in batches if batch.num_rows]
        if not columns:
            return
        fp, node, q = (np.concatenate(x) for x in zip(*columns))
        fp, full, links = fp.view(np.uint64), np.zeros(len(fp), bool), []
        # the quarter that q shares stays whole, its neighbour in the half is made the wildcards of
        q = q.astype(np.uint64)
        fixed, free = ((fp >> (q ^ np.uint64(x)) * np.uint64(16)) & np.uint64(0xFFFF) for x in (0, 1))
        base = (q << np.uint64(32)) | (fixed << np.uint64(16))
        for bit in range(16):
            found = _pairs_near(fp, base | (free & np.uint64(0xFFFF & ~(1 << bit))), pairwise, full)
            if found:
                links.append(np.unique(node[np.concatenate(found)], axis=0))
        if full.any():
            some, first = np.unique(fp[full], return_index=True)
            links += _starred(some, node[full][first])
        if links:
            a, b = np.unique(np.sort(np.concatenate(links), axis=1), axis=0).T
            yield pa.RecordBatch.from_pydict({"a": pa.array(b, pa.int64()), "b": pa.array(a, pa.int64())})

    return run


#: Rows (a fingerprint has four) of a task that compares them.
NEAR_ROWS = 80_000


def links_within_two(distinct: DataFrame, pairwise: int = PAIRWISE, width: int = 0) -> DataFrame:
    """Links (a, b) between the nodes of distinct(fp, node) that join exactly the components of distance <= 2.

    Of two such fingerprints a half differs in at most one bit, so one of its quarters is equal: rows are dealt
    out by each quarter, to width tasks, and meet there under the wildcards of its neighbour. Keys with up to
    pairwise fingerprints are expanded and verified; the fingerprints of fuller keys are linked to the smallest
    one at each of their one-bit stars.
    """
    width = width or int(distinct.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = distinct.select("fp", F.col("node").cast("long").alias("node"), F.posexplode(F.array(*[F.shiftrightunsigned("fp", 16 * q).bitwiseAND(F.lit(0xFFFF)) for q in range(4)])).alias("q", "part"))
    return dealt.repartition(width, "q", "part").select("fp", "node", "q").mapInArrow(_near(pairwise), "a long, b long").distinct()


def near_duplicate_groups(docs: DataFrame, size: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp long, component_id) per row: documents whose fingerprints are linked by steps of at most 2 bits.

    component_id is the smallest id reachable, the row's own included. Equal fingerprints are one node, so
    groups of exact copies cost nothing; texts without a word share fingerprint 0. Repeated rows each keep
    their row; rows with a null id get the component of their fingerprint, null if no row of it has an id.
    """
    marked = cut(fingerprints(docs, size, id_col, text_col))
    distinct = cut(marked.groupBy("fp").agg(F.min(id_col).alias("node")))
    # a row's work is in its wildcards, so rows are dealt out by number and not by their bytes
    width = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), 4 * distinct.count() // NEAR_ROWS)
    groups = connected_components(links_within_two(distinct.where("node is not null"), width=width))
    named = distinct.join(groups, "node", "left").select("fp", F.coalesce(F.col("component").cast(distinct.schema["node"].dataType), "node").alias("component_id"))
    return salted_lookup(marked, named, ["fp"], F.coalesce(F.col(id_col), F.lit(-1)), 8)


#: Of all runs' hashes, the part (in 8ths) that the sieve counts, and the rounds of hubs on rare runs before all remaining pairs.
SIEVE = 3
ROUNDS = 2
#: Bits of a set's parity sketch; the sketches of two sets differ in no more bits than the sets in elements.
SKETCH = 1024


def _sketch(runs: np.ndarray) -> np.ndarray:
    odd = np.bincount((runs >> np.uint64(20) & np.uint64(SKETCH - 1)).astype(np.int64), minlength=SKETCH) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<i8")


def _arrays(arrays: list[np.ndarray]) -> pa.ListArray:
    """The arrays as one column; they stay arrays, for texts have as many runs as they have words."""
    offsets = np.concatenate(([0], np.cumsum([len(x) for x in arrays])))
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(arrays).view(np.int64)))


def _over_sets(size: int, whole: bool, schema: pa.Schema):
    at = len(schema) - (4 if whole else 3)  # the text stands behind the columns that are kept

    def run(batches):
        for batch in slices(batches, at, 2 << 20):
            sets = [np.unique(shingle_hashes(x or b"", size)) for x in batch.column(at).to_pylist()]
            kept = [batch.column(i).cast(schema.field(i).type) for i in range(at)]
            counts = pa.array([len(x) for x in sets], pa.int64())
            if whole:
                prints = pa.array([_signed(majority(x)) for x in sets], pa.int64())
                made = [counts, prints, _arrays([_sketch(x) for x in sets]), _arrays(sets)]
            else:
                digests = pa.array([hashlib.blake2b(x.tobytes(), digest_size=16).digest() for x in sets], pa.binary())
                made = [counts, digests, _arrays([x[x & np.uint64(7) < SIEVE] for x in sets])]
            yield pa.RecordBatch.from_arrays([*kept, *made], schema=schema)

    return run


def shingle_sets(docs: DataFrame, size: int, keep: tuple[str, ...], text_col: str, whole: bool = True) -> DataFrame:
    """(*keep, n, ...) per row of the set of its n word runs: its SimHash fp, its parity sketch and the set s; or else a 128-bit digest and the sieve part s."""
    chosen = docs.select(*keep, F.col(text_col).cast("binary").alias("_bytes"))
    rest = "n long, fp long, sketch array<bigint>, s array<bigint>" if whole else "n long, digest binary, s array<bigint>"
    schema = T.StructType([*chosen.drop("_bytes").schema.fields, *T._parse_datatype_string(rest).fields])
    return chosen.mapInArrow(_over_sets(size, whole, to_arrow_schema(schema)), schema)


def _slack(least: float) -> Column:
    """How many elements of a set of n may be missing in a partner that is at least `least` similar."""
    return F.col("n") - F.ceil(F.lit(least) * F.col("n") - 1e-9)


def may_have_partners(nodes: DataFrame, runs: DataFrame, least: float) -> DataFrame:
    """nodes(digest, d, n, ...) without those that have, among runs(d, key), more elements of their own than a partner may lack.

    d is half the digest; nodes that share it, which chance all but rules out, stay.
    """
    held = runs.groupBy("key").agg(F.min("d").alias("d"), F.max("d").alias("e"))
    alone = held.where("d = e").groupBy("d").agg(F.count("*").alias("own"))
    twins = nodes.groupBy("d").agg(F.count("*").alias("twins")).where("twins > 1")
    joined = nodes.where("n > 0").join(alone, "d", "left").join(twins, "d", "left")
    return joined.where((F.coalesce("own", F.lit(0)) <= _slack(least)) | F.col("twins").isNotNull()).select(*nodes.columns)


def rare_keys(sets: DataFrame, least: float) -> DataFrame:
    """(key, node, n, own) such that any two of sets(node, n, s) that are at least `least` similar share a key.

    Elements are ordered from rare to common. A partner lacks at most the slack of a set, so among its first
    slack + 1 elements one is common to both; the own ones, that one set alone holds, count but are no keys.
    """
    keyed = sets.select("node", "n", F.explode("s").alias("key"))
    common = keyed.groupBy("key").agg(F.count("*").alias("c")).where("c > 1")
    held = keyed.join(common, "key").groupBy("node", "n").agg(F.sort_array(F.collect_list(F.struct("c", "key"))).alias("held"))
    own = F.col("n") - F.size("held")
    room = (_slack(least) + 1 - own).cast("int")
    first = held.where(room > 0).select("node", "n", own.alias("own"), F.explode(F.slice("held", F.lit(1), room)).alias("x"))
    return first.select("x.key", "node", "n", "own")


def close_keys(sets: DataFrame, owners: DataFrame) -> DataFrame:
    """(key, node, n, own): the index keys of the fingerprints of sets(node, fp) for the nodes of owners(node, n, own).

    Cut in two halves, fingerprints that differ in up to three bits have a half with one differing bit at most.
    """
    prints = sets.select("node", "fp").join(owners.select("node", "n", "own").distinct(), "node")
    return prints.select(F.explode(variant_keys(F.col("fp"))).alias("key"), "node", "n", "own")


def sketches_allow(least: float) -> Column:
    """False where a_sketch and b_sketch differ in more bits than sets of a_n and b_n elements that are so similar can differ in elements."""
    apart = F.aggregate(F.zip_with("a_sketch", "b_sketch", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda total, x: total + x)
    return apart <= (F.col("a_n") + F.col("b_n")) * ((1 - least) / (1 + least)) + 1e-6


def similar_pairs(links: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """The links (a, b, a_n, b_n) whose sets(node, sketch, s) of word runs have a Jaccard similarity of at least `least`.

    Sketches reject what cannot be similar; only then are sets fetched.
    """
    for end in ("a", "b"):
        links = links.join(sets.select(F.col("node").alias(end), F.col("sketch").alias(f"{end}_sketch")), end)
    near = links.where(sketches_allow(least)).select("a", "b")
    for end in ("a", "b"):
        near = near.join(sets.select(F.col("node").alias(end), F.col("s").alias(f"{end}_s")), end)
    shared = F.size(F.array_intersect("a_s", "b_s"))
    return near.where(shared >= least * (F.size("a_s") + F.size("b_s") - shared) - 1e-9).select("a", "b")


def similar_links(close: DataFrame, rare: DataFrame, sets: DataFrame, least: float, scratch: Scratch) -> DataFrame:
    """Links (a, b) that join exactly the components of all similar pairs that share a rare key.

    In each round the nodes of a key are compared with one of them, its hub: under their fingerprints' keys and
    under rare runs, then under rare runs again. That settles families of copies in linear time. Then every pair
    that shares a rare key, still lies in two components and may be similar by its numbers and sketches is compared.
    """
    found = groups = None
    # what both hold is neither's own, so it is at most what the smaller one shares with any text
    overlap = F.least(F.col("a_n") - F.col("a_own"), F.col("b_n") - F.col("b_own"))
    possible = (F.col("a_at") != F.col("b_at")) & (overlap >= least * (F.col("a_n") + F.col("b_n") - overlap) - 1e-9)
    columns = ("node", "n", "own", "at")

    def placed(keys: DataFrame) -> DataFrame:
        return keys.withColumn("at", F.col("node")) if groups is None else keys.join(groups, "node", "left").withColumn("at", F.coalesce("component", "node")).drop("component")

    def ends(rows: DataFrame, end: str, source: str = "", sketch: bool = False) -> DataFrame:
        return rows.select("key", *[F.col(source + c).alias(f"{end}_{c}") for c in (*columns, *(["sketch"] if sketch else []))])

    def open_keys(rows: DataFrame, turn: int) -> DataFrame:
        hub = F.min(F.struct(F.xxhash64(F.lit(turn), "node").alias("h"), *columns)).alias("hub")
        return rows.groupBy("key").agg(F.min("at").alias("lo"), F.max("at").alias("hi"), hub).where("lo <> hi")

    def fit(pairs: DataFrame) -> DataFrame:
        low = F.col("a_node") < F.col("b_node")
        picked = [F.when(low, F.col(f"{x}_{c}")).otherwise(F.col(f"{y}_{c}")).alias(name) for name, x, y, c in (("a", "a", "b", "node"), ("b", "b", "a", "node"), ("a_n", "a", "b", "n"), ("b_n", "b", "a", "n"))]
        return pairs.where(possible).select(*picked).distinct()

    def with_hubs(keys: DataFrame, turn: int) -> DataFrame:
        rows = scratch.keep(placed(keys))
        return fit(ends(rows, "a").join(ends(open_keys(rows, turn), "b", "hub."), "key"))

    for turn in range(ROUNDS):
        pairs = with_hubs(rare, turn) if turn else with_hubs(close, turn).union(with_hubs(rare, turn)).distinct()
        links = scratch.keep(similar_pairs(scratch.keep(pairs), sets, least))
        found = links if found is None else found.union(links)
        groups = scratch.keep(near_labels(found) if turn < ROUNDS - 1 else connected_components(found))
    rows = placed(rare)
    rest = scratch.keep(rows.join(open_keys(rows, 0).select("key"), "key").join(sets.select("node", "sketch"), "node"))
    sketched = [ends(rest, end, sketch=True) for end in ("a", "b")]
    joined = sketched[0].join(sketched[1], "key").where((F.col("a_node") < F.col("b_node")) & possible & sketches_allow(least))
    return found.union(similar_pairs(fit(joined), sets, least))


def near_labels(links: DataFrame) -> DataFrame:
    """(node, component): the smallest node within two links. Nodes with one label are surely linked, and a hub's nodes have one.

    That settles families in two steps; whole components, which take more, are only needed before all pairs.
    """
    both = links.select(F.col("a").alias("node"), F.col("b").alias("other")).union(links.select("b", "a"))
    one = both.groupBy("node").agg(F.least("node", F.min("other")).alias("label"))
    two = both.join(one.withColumnRenamed("node", "other"), "other").groupBy("node").agg(F.min("label").alias("component"))
    return two.join(one, "node").select("node", F.least("component", "label").alias("component"))


def similar_groups(docs: DataFrame, size: int = 5, least: float = 0.8, id_col: str = "doc_id", text_col: str = "text", row_col: str | None = None) -> DataFrame:
    """(id, component_id, stays[, row]) per row: documents linked by pairs whose sets of word runs are at least `least` similar.

    Fingerprints under deletion variants link close copies, each link verified by the sets; what they leave is
    completed exactly: sets that may have a partner meet under their rare elements, so that no similar pair is
    lost. Rows with equal sets, by a 128-bit digest, are one node, so exact copies cost nothing; texts without
    words are alike. component_id is the smallest id of the component, null if no row of it has an id; stays
    marks one row of each component, of smallest id. Rows that share an id, and rows without one, are judged
    apart. row_col names a key of the rows, which then is returned, too.
    """
    rows = docs if row_col else numbered(docs.select(id_col, text_col), "_row")
    row = row_col or "_row"
    with Scratch(docs.sparkSession) as scratch:
        named = rows.select(F.col(id_col).alias("id"), F.col(row).alias("row"), F.col(text_col).alias("text"))
        marked = scratch.keep(shingle_sets(named, size, ("id", "row"), "text", whole=False))
        half = F.conv(F.hex(F.substring("digest", 1, 7)), 16, 10).cast("long")
        order = F.struct(F.isnull("id").alias("late"), "id", "row")
        nodes = scratch.keep(marked.groupBy("digest").agg(F.min(order).alias("first"), F.first("n").alias("n")).withColumn("d", half))
        wanted = scratch.keep(may_have_partners(nodes, marked.select(half.alias("d"), F.explode("s").alias("key")), least).select("first", "digest", F.monotonically_increasing_id().alias("node")))
        states = scratch.keep(marked.select("id", "row", "digest"))
        scratch.drop(marked)
        texts = named.join(wanted.select(F.col("first.row").alias("row"), "node"), "row")
        sets = scratch.keep(shingle_sets(texts, size, ("node",), "text"))
        rare = scratch.keep(rare_keys(sets, least))
        groups = connected_components(scratch.keep(similar_links(close_keys(sets, rare), rare, sets, least, scratch)))
        linked = scratch.keep(wanted.join(groups, "node").select("digest", "first", "component"))
        smallest = linked.groupBy("component").agg(F.min("first").alias("best"))
        joined = linked.join(smallest, "component").select("digest", "best")
        best = nodes.join(joined, "digest", "left").select("digest", F.coalesce("best", "first").alias("best"))
        found = salted_lookup(states, best, ["digest"], F.col("row"), 8)
        out = found.select(F.col("id").alias(id_col), F.col("best.id").alias("component_id"), (F.col("row") == F.col("best.row")).alias("stays"), *([F.col("row").alias(row_col)] if row_col else []))
        return cut(out)
