"""Rules shared by pieces: learnt on a sample of lists, applied to all rows, then every piece goes on by itself."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.functions import flat as fl
from grammargraph.functions.flat import Flat
from grammargraph.operators import codecs, pieces
from grammargraph.operators.components import materialise
from grammargraph.operators.compress import compress
from grammargraph.operators.lists import gap


@dataclass
class Shared:
    """Pieces over rewritten lists, and the rules (first + i stands for left[i] right[i]) that all of them use."""

    packed: pieces.Packed
    first: int
    left: np.ndarray
    right: np.ndarray
    gaps: bool


def learn(lists: DataFrame, share: float, most: int, gaps: bool, seed: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(left, right, pass) of at most `most` rules from the lists that a seeded hash puts into the sample."""
    part = lists.where(F.pmod(F.xxhash64(F.lit(seed), "node"), F.lit(1_000_000)) < int(share * 1_000_000))
    rows = compress(part, k=max(1, most // 4), gaps=gaps, max_rules=most).rules.orderBy("sym").collect()
    return tuple(np.array([r[c] for r in rows], np.int64) for c in ("left", "right", "pass"))


def pack(lists: DataFrame, codec: codecs.Codec, bounds: DataFrame | None = None, share: float = 0.1, most: int = 10_000, gaps: bool = True) -> Shared:
    """One scan applies the learnt rules in the order of their passes; pieces then find what repeats inside them.

    Sample symbols stay below `first`, the largest symbol of all lists plus one, so that no id is taken twice.
    The codec must neither take gaps nor reorder by itself: rewritten lists are plain sequences.
    """
    gapped = materialise(lists.select("node", (gap(F.col("syms")) if gaps else F.col("syms")).cast("array<bigint>").alias("syms")))
    first = int(gapped.select(F.max(F.array_max("syms"))).first()[0] or 0) + 1
    left, right, born = learn(lists, share, most, gaps)
    low = int(lists.where(F.pmod(F.xxhash64(F.lit(1), "node"), F.lit(1_000_000)) < int(share * 1_000_000)).select(F.max(F.array_max(gap(F.col("syms")) if gaps else F.col("syms")))).first()[0] or 0) + 1
    shift = lambda x: np.where(x >= low, x - low + first, x)  # noqa: E731  nonterminals of the sample's run move above all symbols
    left, right = shift(left), shift(right)
    sent = lists.sparkSession.sparkContext.broadcast((left, right, born))

    def run(batches):
        a, b, turn = sent.value
        for batch in batches:
            seqs = Flat.from_arrow(batch.column(1))
            for p in np.unique(turn):
                mine = np.flatnonzero(turn == p)
                at, rule = fl.takes(seqs, a[mine], b[mine])
                seqs = fl.replaced(seqs, at, first + mine[rule])
            yield pa.RecordBatch.from_arrays([batch.column(0), seqs.to_arrow()], names=["node", "syms"])

    rewritten = materialise(gapped.mapInArrow(run, "node long, syms array<bigint>"))
    return Shared(pieces.pack(rewritten, codec, bounds), first, left, right, gaps)


def edges(shared: Shared) -> DataFrame:
    """(src, dst): the pieces' lists, then the shared rules, then the gaps undone."""
    codec, first, gaps = shared.packed.codec, shared.first, shared.gaps
    sent = shared.packed.blobs.sparkSession.sparkContext.broadcast((shared.left, shared.right))

    def run(batches):
        from grammargraph.functions import bits as bt

        left, right = sent.value
        for batch in batches:
            for row in batch.to_pylist():
                meta, arrays = bt.load(row["blob"])
                nodes = codecs.nodes_of(meta, arrays)
                out = fl.expand(codec.read(meta, arrays, np.arange(len(nodes))), first, left, right)
                out = fl.ungaps(out) if gaps else out
                yield pa.RecordBatch.from_pydict({"src": np.repeat(nodes, out.sizes), "dst": out.values})

    return shared.packed.blobs.select("blob").mapInArrow(run, "src long, dst long")
