"""Functions for SQL users: scalar functions, and table functions over a packed graph."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grammargraph.functions import bits as bt


@F.pandas_udf(T.ArrayType(T.LongType()))
def gap_list(syms: pd.Series) -> pd.Series:
    return syms.map(lambda x: None if x is None else np.diff(np.asarray(x, np.int64), prepend=0).tolist())


@F.pandas_udf(T.ArrayType(T.LongType()))
def ungap_list(syms: pd.Series) -> pd.Series:
    return syms.map(lambda x: None if x is None else np.cumsum(np.asarray(x, np.int64)).tolist())


@F.pandas_udf(T.LongType())
def zeta_bits(values: pd.Series, k: pd.Series) -> pd.Series:
    out = np.zeros(len(values), np.int64)
    for j in k.unique():
        mine = (k == j).to_numpy()
        out[mine] = bt.zeta_length(values[mine].to_numpy(), int(j))
    return pd.Series(out)


@F.pandas_udf(T.BinaryType())
def pack_bits(syms: pd.Series, width: pd.Series) -> pd.Series:
    return pd.Series([bt.pack(np.asarray(x, np.int64), int(w)).tobytes() for x, w in zip(syms, width)])


@F.pandas_udf(T.ArrayType(T.LongType()))
def unpack_bits(words: pd.Series, width: pd.Series, count: pd.Series) -> pd.Series:
    return pd.Series([bt.unpack(np.frombuffer(x, "<u8"), int(w), np.arange(int(n))).tolist() for x, w, n in zip(words, width, count)])


@F.pandas_udf(T.DoubleType())
def h0_bits(counts: pd.Series) -> float:
    """Zero-order entropy in bits of a group's counts."""
    n = counts.to_numpy(float)
    return float((n * np.log2(n.sum() / n)).sum()) if len(n) else 0.0


def register(spark: SparkSession, packed=None) -> None:
    """Register the scalar functions, and for a packed graph the views gg_edges and gg_bpe, gg_neighbors(node) and gg_has_edge(src, dst)."""
    for name, function in (("gg_gap", gap_list), ("gg_ungap", ungap_list), ("gg_zeta_bits", zeta_bits), ("gg_pack_bits", pack_bits), ("gg_unpack_bits", unpack_bits), ("gg_h0_bits", h0_bits)):
        spark.udf.register(name, function)
    if packed is None:
        return
    from grammargraph.operators import codecs, pieces

    pieces.edges(packed).createOrReplaceTempView("gg_edges")
    pieces.bits_by_component(packed).createOrReplaceTempView("gg_bpe")
    # only the table of pieces' bounds and blobs up to the limit travel with the function
    total = packed.blobs.select(F.sum(F.length("blob"))).first()[0] or 0
    if total > 256 << 20:
        raise ValueError("too large for a table function; use pieces.neighbors")
    rows = [(r["first_node"], r["last_node"], bytes(r["blob"])) for r in packed.blobs.select("first_node", "last_node", "blob").orderBy("first_node").collect()]
    codec = packed.codec

    @F.udtf(returnType="nbr: bigint")
    class Neighbors:
        def eval(self, node: int):
            for first, last, blob in rows:
                if node is not None and first <= node <= last:
                    meta, arrays = bt.load(blob)
                    at = np.flatnonzero(codecs.nodes_of(meta, arrays) == node)
                    for x in codec.read(meta, arrays, at).values.tolist() if len(at) else ():
                        yield (x,)

    spark.udtf.register("gg_neighbors", Neighbors)

    @F.pandas_udf(T.BooleanType())
    def has_edge(src: pd.Series, dst: pd.Series) -> pd.Series:
        found = np.zeros(len(src), bool)
        for first, last, blob in rows:
            meta, arrays = bt.load(blob)
            have = codecs.nodes_of(meta, arrays)
            for node in np.unique(src[(src >= first) & (src <= last)]):
                at = np.flatnonzero(have == node)
                if len(at):
                    mine = (src == node).to_numpy()
                    found[mine] |= np.isin(dst[mine], codec.read(meta, arrays, at).values)
        return pd.Series(found)

    spark.udf.register("gg_has_edge", has_edge)


def register_rules(spark: SparkSession, compressed) -> None:
    """Register gg_expand(sym), the symbols that a nonterminal of a Compressed graph stands for."""
    from grammargraph.functions.flat import Flat, expand

    rules = compressed.rules.orderBy("sym").select("left", "right").collect()
    left, right = np.array([r[0] for r in rules], np.int64), np.array([r[1] for r in rules], np.int64)
    first = compressed.first

    @F.udtf(returnType="sym: bigint")
    class Expand:
        def eval(self, sym: int):
            for x in expand(Flat.of([[sym]]), first, left, right).values.tolist() if sym is not None else ():
                yield (x,)

    spark.udtf.register("gg_expand", Expand)
