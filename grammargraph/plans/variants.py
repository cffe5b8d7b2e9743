"""The variant grid: gaps or reordering, compact dictionary, bit vectors instead of pointers; and the evaluated set."""

from __future__ import annotations

from itertools import product

from grammargraph.operators.codecs import Codec, CopyListCodec, GrammarCodec, LzCodec, PlainCodec, VirtualNodeCodec


def grid(k: int = 10_000) -> dict[str, GrammarCodec]:
    """The 12 valid combinations of the four switches; gaps and reordering exclude each other."""
    out = {}
    for order, cdict, noptrs in product(("", "gaps", "reorder"), (False, True), (False, True)):
        name = "_".join(filter(None, (order, "cdict" if cdict else "", "noptrs" if noptrs else ""))) or "raw"
        out[name] = GrammarCodec(gaps=order == "gaps", reorder=order == "reorder", cdict=cdict, noptrs=noptrs, k=k)
    return out


def lz_grid(cap: int = 5_000) -> dict[str, LzCodec]:
    """The 8 combinations of gaps, bit vectors and a capped dictionary."""
    out = {}
    for gaps, noptrs, capped in product((False, True), repeat=3):
        name = "_".join(filter(None, ("lz", "gaps" if gaps else "", "noptrs" if noptrs else "", "capped" if capped else "")))
        out[name] = LzCodec(gaps, noptrs, cap if capped else None)
    return out


def evaluated(k: int = 10_000) -> dict[str, Codec]:
    """The eight variants whose size and access time are compared."""
    g, z = grid(k), lz_grid()
    return {n: g[n] for n in ("raw", "gaps", "gaps_noptrs", "gaps_cdict_noptrs", "reorder", "reorder_cdict")} | {n: z[n] for n in ("lz", "lz_gaps")}


def baselines(ids: int | None = None) -> dict[str, Codec]:
    return {"plain": PlainCodec(), "compact": PlainCodec(True, ids), "copylist": CopyListCodec(), "copylist_unlimited": CopyListCodec(max_chain=None), "vnodes": VirtualNodeCodec(), "vnodes_zeta": VirtualNodeCodec(zeta=3), "vnodes_wavelet": VirtualNodeCodec(coding="wavelet", noptrs=True)}
