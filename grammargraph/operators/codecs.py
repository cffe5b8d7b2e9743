"""Codecs of one piece: a run of consecutive nodes' lists in one packed form that is read without unpacking it all.

Each codec encodes lists into arrays, counts its bits by component, and decodes all lists or chosen ones.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import asdict, dataclass
from typing import Any

import numpy as np

from grammargraph.functions import bits as bt
from grammargraph.functions import flat as fl
from grammargraph.functions.flat import Flat
from grammargraph.operators import kernels, wavelet

Arrays = dict[str, np.ndarray]


def _once(arrays: Arrays, name: str, make: Callable[[], Any]) -> Any:
    """Directories and dictionaries of an opened blob are derived at its first read and stay with its arrays."""
    if name not in arrays:
        arrays[name] = make()
    return arrays[name]


class Starts:
    """Where each list begins in a sequence of c symbols: pointers (all or every q-th), or two bit vectors."""

    @staticmethod
    def encode(sizes: np.ndarray, form: str, every: int = 1) -> tuple[Arrays, dict[str, int]]:
        n, c = len(sizes), int(sizes.sum())
        if form == "bitmaps":
            filled = bt.BitVector.of(sizes > 0)
            begins = np.zeros(c, bool)
            begins[(np.cumsum(sizes) - sizes)[sizes > 0]] = True
            marks = bt.BitVector.of(begins)
            return filled.store("b1") | marks.store("b2"), {"starts": filled.bits() + marks.bits()}
        width = bt.log2_up(c + 1) or 1
        if every == 1:
            return {"pointers": bt.pack(np.concatenate(([0], np.cumsum(sizes))), width)}, {"starts": n * width}
        absolute = np.concatenate(([0], np.cumsum(sizes)))[::every]
        narrow = bt.width_of(int(sizes.max(initial=0)))
        return {"pointers": bt.pack(absolute, width), "sizes": bt.pack(sizes, narrow)}, {"starts": len(absolute[: -(-n // every)]) * width + n * narrow}

    @staticmethod
    def ranges(meta: dict, arrays: Arrays, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First symbol and number of symbols of the lists at the given places."""
        n, c, every = meta["n"], meta["c"], meta.get("every", 1)
        if "b1" in arrays:
            filled = _once(arrays, "_filled", lambda: bt.BitVector.stored(arrays, "b1", n))
            marks = _once(arrays, "_marks", lambda: bt.BitVector.stored(arrays, "b2", c))
            some = filled.get(at)
            rank = filled.rank(at)
            first = np.where(some, marks.select(rank), 0)
            return first, np.where(some, marks.select(rank + 1) - first, 0)
        width = bt.log2_up(c + 1) or 1
        if every == 1:
            first = bt.unpack(arrays["pointers"], width, at)
            return first, bt.unpack(arrays["pointers"], width, at + 1) - first
        narrow = meta["narrow"]
        first = bt.unpack(arrays["pointers"], width, at // every)
        for back in range(1, every):
            earlier = at - back >= at // every * every
            first = first + np.where(earlier, bt.unpack(arrays["sizes"], narrow, np.maximum(at - back, 0)), 0)
        return first, bt.unpack(arrays["sizes"], narrow, at)


def _spread(first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All places of the ranges, one after another, and the ranges' offsets among them."""
    offsets = np.concatenate(([0], np.cumsum(count)))
    return np.repeat(first - offsets[:-1], count) + np.arange(offsets[-1]), offsets


class Dictionary:
    """Rules as pairs, or as a forest in which a rule is written inside the first rule that uses it."""

    @staticmethod
    def encode(first: int, left: np.ndarray, right: np.ndarray, form: str, narrow: bool) -> tuple[Arrays, dict, dict[str, int], np.ndarray]:
        """Arrays, what is needed to read them, bits, and the new names of the rules 0, 1, ..."""
        rules = len(left)
        if form == "pairs":
            width = bt.width_of(first + rules) if narrow else 32
            return {"rules": bt.pack(np.stack((left, right), 1).ravel(), max(width, bt.width_of(first + rules)))}, {"form": form, "width": max(width, bt.width_of(first + rules)), "rules": rules}, {"dictionary": 2 * rules * width}, np.arange(rules)
        inside = np.full(rules, -1, np.int64)
        for user, (a, b) in enumerate(zip(left.tolist(), right.tolist())):
            for side in (a, b):
                if side >= first and inside[side - first] < 0:
                    inside[side - first] = user
        shape: list[bool] = []
        leaves: list[int] = []
        place = np.full(rules, -1, np.int64)
        for root in range(rules):
            if inside[root] >= 0:
                continue
            stack: list[tuple[int, int]] = [(first + root, -1)]
            while stack:
                symbol, user = stack.pop()
                rule = symbol - first
                if rule >= 0 and place[rule] < 0 and (user < 0 or inside[rule] == user):
                    place[rule] = len(shape)
                    shape.append(True)
                    stack += [(int(right[rule]), rule), (int(left[rule]), rule)]
                else:
                    shape.append(False)
                    leaves.append(symbol)
        named = np.array(leaves, np.int64)
        rule = named >= first
        named[rule] = first + place[named[rule] - first]
        vector = bt.BitVector.of(np.array(shape, bool))
        least = bt.width_of(int(named.max(initial=0)))
        width = least if narrow else max(32, least)
        arrays = vector.store("shape") | {"leaves": bt.pack(named, width)}
        return arrays, {"form": form, "width": width, "shape": len(shape), "leaves": len(leaves), "rules": rules}, {"dictionary": vector.bits() + len(leaves) * width}, place

    @staticmethod
    def pairs(meta: dict, arrays: Arrays) -> tuple[np.ndarray, np.ndarray]:
        """Both sides of every rule that is written as a pair."""
        both = bt.unpack(arrays["rules"], meta["width"], np.arange(2 * meta["rules"]))
        return both[0::2], both[1::2]

    @staticmethod
    def leaf_ranges(meta: dict, arrays: Arrays, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First leaf and number of leaves of the forest's trees at the shape places; only their own bits are read.

        A tree ends where its leaves first outnumber its rules; all trees are followed together, leaf by leaf.
        """
        shape = _once(arrays, "_shape", lambda: bt.BitVector.stored(arrays, "shape", meta["shape"]))
        first = place - shape.rank(place)
        leaves, at, open_, going = np.zeros(len(place), np.int64), place.copy(), np.ones(len(place), np.int64), np.arange(len(place))
        while len(going):
            rule = shape.get(at[going])
            leaves[going] += ~rule
            open_[going] += np.where(rule, 1, -1)
            at[going] += 1
            going = going[open_[going] > 0]
        return first, leaves

    @staticmethod
    def expand(meta: dict, arrays: Arrays, seqs: Flat, first: int) -> Flat:
        """Nonterminals from first on replaced until none is left. A rule of the forest is its tree's leaves, which may be rules again."""
        if meta["form"] == "pairs":
            left, right = _once(arrays, "_pairs", lambda: Dictionary.pairs(meta, arrays))
            return fl.expand(seqs, first, left, right)
        while (rule := seqs.values >= first).any():
            place, back = np.unique(seqs.values[rule] - first, return_inverse=True)
            start, count = Dictionary.leaf_ranges(meta, arrays, place)
            where, offsets = _spread(start[back], count[back])
            seqs = _grown(seqs, rule, Flat(bt.unpack(arrays["leaves"], meta["width"], where), offsets))
        return seqs


def _grown(seqs: Flat, marked: np.ndarray, inner: Flat) -> Flat:
    """seqs with the i-th marked value replaced by the i-th list of inner."""
    size = np.ones(len(seqs.values), np.int64)
    size[marked] = inner.sizes
    start = np.concatenate(([0], np.cumsum(size)))
    values = np.empty(start[-1], np.int64)
    values[start[:-1][~marked]] = seqs.values[~marked]
    places, _ = _spread(start[:-1][marked], inner.sizes)
    values[places] = inner.values
    return Flat(values, start[seqs.offsets])


@dataclass(frozen=True)
class GrammarCodec:
    """Pair grammar with its options: gaps or reordering, dictionary form, list starts, and how C is coded."""

    gaps: bool = False
    reorder: bool = False
    cdict: bool = False
    noptrs: bool = False
    k: int = 10_000
    kernel: str = "vector"
    dictionary: str = "forest"
    coding: str = "fixed"
    sample: int | None = 32
    every: int = 1
    min_uses: int = 2
    max_rules: int | None = None
    mem_ratio: float = 0.03
    load: float = 0.6
    cache: int = 0  # frequent nonterminals whose expansions an opened piece keeps

    def __post_init__(self) -> None:
        if self.gaps and self.reorder:
            raise ValueError("reordered lists cannot be read as gaps")

    def grammar(self, lists: Flat) -> kernels.Grammar:
        seqs = fl.gaps(lists) if self.gaps else lists
        if self.kernel == "serial":
            return kernels.serial_grammar(seqs, self.k, self.mem_ratio, self.load, self.min_uses, self.max_rules, reorder=self.reorder)
        return kernels.vector_grammar(seqs, 1 if self.kernel == "exact" else self.k, self.min_uses, self.max_rules, reorder=self.reorder)

    def encode(self, lists: Flat) -> tuple[dict, Arrays, dict[str, int]]:
        return self.lay_out(self.grammar(lists))

    def lay_out(self, grammar: kernels.Grammar) -> tuple[dict, Arrays, dict[str, int]]:
        arrays, rules, size, place = Dictionary.encode(grammar.first, grammar.left, grammar.right, self.dictionary, self.cdict)
        c = grammar.seqs.values.copy()
        rule = c >= grammar.first
        c[rule] = grammar.first + place[c[rule] - grammar.first]
        starts, start_bits = Starts.encode(grammar.seqs.sizes, "bitmaps" if self.noptrs else "pointers", self.every)
        meta: dict[str, Any] = {"n": len(grammar.seqs.sizes), "c": len(c), "first": grammar.first, "dictionary": rules, "gaps": self.gaps, "every": self.every, "narrow": bt.width_of(int(grammar.seqs.sizes.max(initial=0))), "passes": len(grammar.log)}
        if self.coding == "wavelet":
            tree = wavelet.build(c, self.sample)
            meta["wavelet"], coded = tree.meta, tree.arrays
            bits = {"sequence": tree.bits()}
        else:
            meta["width"] = bt.width_of(int(c.max(initial=0)))
            coded, bits = {"sequence": bt.pack(c, meta["width"])}, {"sequence": len(c) * meta["width"]}
        return meta, arrays | starts | coded, bits | size | start_bits

    def read(self, meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
        first, count = Starts.ranges(meta, arrays, at)
        places, offsets = _spread(first, count)
        if "wavelet" in meta:
            c = wavelet.Wavelet(meta["wavelet"], arrays).access(places)
        else:
            c = bt.unpack(arrays["sequence"], meta["width"], places)
        out = self._expanded(meta, arrays, Flat(c, offsets))
        return fl.ungaps(out) if meta["gaps"] else out

    def _expanded(self, meta: dict, arrays: Arrays, seqs: Flat) -> Flat:
        """With a cache, the nonterminals that C holds most often are replaced by their kept expansions first."""
        if self.cache and "width" in meta:
            names, kept = _once(arrays, "_kept", lambda: self._frequent(meta, arrays))
            at = np.minimum(np.searchsorted(names, seqs.values), max(len(names) - 1, 0))
            hit = names[at] == seqs.values if len(names) else np.zeros(len(seqs.values), bool)
            if hit.any():
                mine = at[hit]
                where, offsets = _spread(kept.offsets[mine], kept.sizes[mine])
                seqs = _grown(seqs, hit, Flat(kept.values[where], offsets))
        return Dictionary.expand(meta["dictionary"], arrays, seqs, meta["first"])

    def _frequent(self, meta: dict, arrays: Arrays) -> tuple[np.ndarray, Flat]:
        c = bt.unpack(arrays["sequence"], meta["width"], np.arange(meta["c"]))
        symbol, count = np.unique(c[c >= meta["first"]], return_counts=True)
        names = np.sort(symbol[np.lexsort((symbol, -count))[: self.cache]])
        return names, Dictionary.expand(meta["dictionary"], arrays, Flat(names, np.arange(len(names) + 1)), meta["first"])


def read_unordered(codec: GrammarCodec, meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
    """Lists of a wavelet-coded piece as multisets: each tree node is visited once per list. Not for gaps, which need the order."""
    if "wavelet" not in meta or codec.gaps:
        raise ValueError("list-at-once extraction needs a wavelet tree and no gaps")
    first, count = Starts.ranges(meta, arrays, at)
    tree = wavelet.Wavelet(meta["wavelet"], arrays)
    c = Flat.of([tree.extract_list(int(f), int(n)).tolist() if n else [] for f, n in zip(first, count)])
    return fl.sorted_lists(Dictionary.expand(meta["dictionary"], arrays, c, meta["first"]))


@dataclass(frozen=True)
class LzCodec:
    """List-bounded LZ78 phrases: parents and added symbols at their least widths."""

    gaps: bool = False
    noptrs: bool = False
    max_phrases: int | None = None

    def encode(self, lists: Flat) -> tuple[dict, Arrays, dict[str, int]]:
        got = kernels.lz78(fl.gaps(lists) if self.gaps else lists, True, self.max_phrases)
        p = len(got.parent)
        sizes = np.diff(got.starts)
        starts, bits = Starts.encode(sizes, "bitmaps" if self.noptrs else "pointers")
        wide, narrow = bt.log2_up(p + 1) or 1, bt.width_of(int(got.symbol.max(initial=0)))
        meta = {"n": len(sizes), "c": p, "gaps": self.gaps, "parent": wide, "symbol": narrow}
        return meta, starts | {"parent": bt.pack(got.parent, wide), "symbol": bt.pack(got.symbol, narrow)}, bits | {"phrases": p * (wide + narrow)}

    def read(self, meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
        first, count = Starts.ranges(meta, arrays, at)
        phrase, offsets = _spread(first, count)
        here, owner, steps = phrase + 1, np.arange(len(phrase)), []
        while len(here):  # one symbol of every phrase a round, last symbols first
            steps.append((owner, bt.unpack(arrays["symbol"], meta["symbol"], here - 1)))
            up = bt.unpack(arrays["parent"], meta["parent"], here - 1)
            owner, here = owner[up > 0], up[up > 0]
        length = np.zeros(len(phrase), np.int64)
        for owner, _ in steps:
            length[owner] += 1
        ends = np.cumsum(length)
        values = np.empty(ends[-1] if len(ends) else 0, np.int64)
        for back, (owner, symbols) in enumerate(steps):
            values[ends[owner] - 1 - back] = symbols
        out = Flat(values, np.concatenate(([0], ends))[offsets])
        return fl.ungaps(out) if meta["gaps"] else out


@dataclass(frozen=True)
class PlainCodec:
    """32-bit ids and one 32-bit pointer per node (wider where ids need it)."""

    compact: bool = False
    ids: int | None = None

    def encode(self, lists: Flat) -> tuple[dict, Arrays, dict[str, int]]:
        n, m = len(lists.sizes), len(lists.values)
        most = int(lists.values.max(initial=0))
        if self.compact:
            width, pointer = max(bt.log2_up(self.ids or 1), bt.width_of(most)), bt.log2_up(max(m, 1)) or 1
        else:
            width, pointer = max(32, bt.width_of(most)), 32
        meta = {"n": n, "c": m, "width": width, "every": 1}
        starts, _ = Starts.encode(lists.sizes, "pointers")
        return meta, starts | {"sequence": bt.pack(lists.values, width)}, {"sequence": m * width, "starts": n * pointer}

    def read(self, meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
        places, offsets = _spread(*Starts.ranges(meta, arrays, at))
        return Flat(bt.unpack(arrays["sequence"], meta["width"], places), offsets)


class _Writer:
    """Bits one by one, for the codes whose words do not line up."""

    def __init__(self) -> None:
        self.bits: list[str] = []
        self.length = 0

    def zeta(self, x: int, k: int) -> None:
        """x from 0 on."""
        x += 1
        h = (x.bit_length() - 1) // k
        low = 1 << (h * k)
        span, over = low * ((1 << k) - 1), x - low
        short = (1 << (h * k + k)) - span
        text = "0" * h + "1"
        wide = h * k + k
        if over < short:
            text += format(over, f"0{wide - 1}b") if wide > 1 else ""
        else:
            text += format(over + short, f"0{wide}b")
        self.bits.append(text)
        self.length += len(text)

    def array(self) -> np.ndarray:
        return np.packbits(np.frombuffer("".join(self.bits).encode(), np.uint8) - 48) if self.length else np.empty(0, np.uint8)


class _Reader:
    def __init__(self, data: np.ndarray, at: int) -> None:
        self.data, self.at = data, at

    def bit(self) -> int:
        b = int(self.data[self.at >> 3]) >> (7 - (self.at & 7)) & 1
        self.at += 1
        return b

    def zeta(self, k: int) -> int:
        h = 0
        while not self.bit():
            h += 1
        low = 1 << (h * k)
        short = (1 << (h * k + k)) - low * ((1 << k) - 1)
        wide, over = h * k + k, 0
        for _ in range(wide - 1):
            over = 2 * over + self.bit()
        if over >= short:
            over = 2 * over + self.bit() - short
        return low + over - 1


def _natural(x: int) -> int:
    return 2 * x if x >= 0 else -2 * x - 1


def _signed(x: int) -> int:
    return x // 2 if x % 2 == 0 else -(x + 1) // 2


@dataclass(frozen=True)
class CopyListCodec:
    """Baseline: a list copies blocks of a list before it; runs become intervals, the rest zeta-coded gaps.

    First targets are coded by their distance from the list's node id. cache lists stay decoded in an opened piece.
    """

    window: int = 7
    max_chain: int | None = 3
    zeta: int = 3
    least_run: int = 4
    cache: int = 0

    def _write(self, out: _Writer, node: int, row: list[int], ref: int, other: list[int]) -> None:
        z = self.zeta
        out.zeta(len(row), z)
        if not row:
            return
        out.zeta(ref, 1)
        extra = row
        if ref:
            mine, blocks, copying, run = set(row), [], True, 0
            for x in other:
                if (x in mine) == copying:
                    run += 1
                else:
                    blocks.append(run)
                    copying, run = not copying, 1
            if not copying:
                run = 0  # the tail that is not copied is understood
            else:
                blocks.append(run)
            out.zeta(len(blocks), 1)
            for i, b in enumerate(blocks):
                out.zeta(b - (i > 0), 1)
            extra = sorted(mine - set(other))
        runs, rest, i = [], [], 0
        while i < len(extra):
            j = i
            while j + 1 < len(extra) and extra[j + 1] == extra[j] + 1:
                j += 1
            if j - i + 1 >= self.least_run:
                runs.append((extra[i], j - i + 1))
            else:
                rest += extra[i : j + 1]
            i = j + 1
        out.zeta(len(runs), 1)
        last = None
        for start, n in runs:
            out.zeta(_natural(start - node) if last is None else start - last - 2, z)
            out.zeta(n - self.least_run, 1)
            last = start + n - 1
        last = None
        for x in rest:
            out.zeta(_natural(x - node) if last is None else x - last - 1, z)
            last = x

    def encode(self, lists: Flat, nodes: np.ndarray | None = None) -> tuple[dict, Arrays, dict[str, int]]:
        rows, out, starts, depth = lists.lists(), _Writer(), [0], []
        names = (np.arange(len(rows)) if nodes is None else nodes).tolist()
        for v, row in enumerate(rows):
            choices = []
            for ref in range(min(self.window, v) + 1):
                if ref and (not row or not rows[v - ref] or self.max_chain is not None and depth[v - ref] >= self.max_chain):
                    continue
                trial = _Writer()
                self._write(trial, names[v], row, ref, rows[v - ref] if ref else [])
                choices.append((trial.length, ref, trial))
            length, ref, chosen = min(choices, key=lambda c: c[:2])
            out.bits += chosen.bits
            out.length += length
            starts.append(out.length)
            depth.append(depth[v - ref] + 1 if ref else 0)
        pointer, bits = Starts.encode(np.diff(starts).astype(np.int64), "pointers")
        return {"n": len(rows), "c": out.length, "every": 1}, {"code": out.array()} | pointer, {"lists": out.length} | bits

    def read(self, meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
        names = _once(arrays, "_nodes", lambda: nodes_of(meta, arrays))
        kept: dict[int, list[int]] = _once(arrays, "_decoded", dict) if self.cache else {}

        def opened(v: int) -> tuple[_Reader, int, int]:
            """Where v's list goes on behind its head, its length, and how far back the list is that it copies from."""
            code = _Reader(arrays["code"], int(Starts.ranges(meta, arrays, np.array([v]))[0][0]))
            n = code.zeta(self.zeta)
            return code, n, code.zeta(1) if n else 0

        def decode(v: int, code: _Reader, n: int, ref: int) -> list[int]:
            z, row, node = self.zeta, [], int(names[v])
            if not n:
                return row
            if ref:
                other, copying, i = kept[v - ref], True, 0
                for b in range(code.zeta(1)):
                    size = code.zeta(1) + (b > 0)
                    if copying:
                        row += other[i : i + size]
                    i, copying = i + size, not copying
            last = None
            for _ in range(code.zeta(1)):
                start = node + _signed(code.zeta(z)) if last is None else last + 2 + code.zeta(z)
                size = code.zeta(1) + self.least_run
                row += range(start, start + size)
                last = start + size - 1
            last = None
            while len(row) < n:
                last = node + _signed(code.zeta(z)) if last is None else last + 1 + code.zeta(z)
                row.append(last)
            return sorted(row)

        out = []
        for v in at.tolist():
            chain = []
            while v not in kept:  # a chain of copies is followed to its far end and decoded from there
                chain.append((v, *opened(v)))
                if not chain[-1][3]:
                    break
                v -= chain[-1][3]
            for link in reversed(chain):
                kept[link[0]] = decode(*link)
            out.append(kept[chain[0][0] if chain else v])
            while self.cache and len(kept) > self.cache:
                kept.pop(next(iter(kept)))
        return Flat.of(out)


@dataclass(frozen=True)
class VirtualNodeCodec:
    """Baseline: groups of targets that many lists share become virtual nodes, round by round."""

    rounds: int = 3
    hashes: int = 2
    zeta: int | None = None
    seed: int = 1
    coding: str = "fixed"
    sample: int | None = 32
    noptrs: bool = False

    def mine(self, lists: Flat) -> tuple[list[list[int]], int]:
        """Rewritten lists with the virtual nodes' own lists behind them, and the first virtual id."""
        rows = [sorted(r) for r in lists.lists()]
        first = nxt = int(lists.values.max(initial=-1)) + 1
        made: list[list[int]] = []
        for turn in range(self.rounds):
            everyone = rows + made
            groups: dict[tuple, list[int]] = {}
            for i, row in enumerate(everyone):
                if len(row) > 1:
                    ids = np.array(row, np.uint64)
                    with np.errstate(over="ignore"):
                        key = tuple(int(((ids + np.uint64(self.seed + turn)) * np.uint64(0x9E3779B97F4A7C15 + 2 * j * 0xD6E8FEB86659FD93 & 0xFFFFFFFFFFFFFFFF) ^ (ids >> np.uint64(j))).min()) for j in range(self.hashes))
                    groups.setdefault(key, []).append(i)
            found = False
            for members in groups.values():
                if len(members) < 2:
                    continue
                for items, users in self._paths([everyone[i] for i in members], members):
                    users = [u for u in users if items <= set(everyone[u])]
                    if (len(items) - 1) * (len(users) - 1) - 1 <= 0:
                        continue
                    for u in users:
                        everyone[u] = sorted((set(everyone[u]) - items) | {nxt})
                    everyone.append(sorted(items))
                    nxt, found = nxt + 1, True
            rows, made = everyone[: len(rows)], everyone[len(rows) :]
            if not found:
                break
        return rows + made, first

    @staticmethod
    def _paths(rows: list[list[int]], members: list[int]) -> list[tuple[set[int], list[int]]]:
        """Paths of the trie of the rows' items by falling frequency, most gain first."""
        often: dict[int, int] = {}
        for row in rows:
            for x in row:
                often[x] = often.get(x, 0) + 1
        child: dict[tuple[int, int], int] = {}
        parent, item, depth, users = [-1], [-1], [0], [members]
        for row, member in zip(rows, members):
            at = 0
            for x in sorted((x for x in row if often[x] > 1), key=lambda x: (-often[x], x)):
                below = child.setdefault((at, x), len(parent))
                if below == len(parent):
                    parent.append(at)
                    item.append(x)
                    depth.append(depth[at] + 1)
                    users.append([])
                users[below].append(member)
                at = below

        def path(at: int) -> list[int]:
            out = []
            while at:
                out.append(item[at])
                at = parent[at]
            return out[::-1]

        ranked = [(-gain, path(i), users[i]) for i in range(1, len(parent)) if (gain := (depth[i] - 1) * (len(users[i]) - 1) - 1) > 0]
        return [(set(p), u) for _, p, u in sorted(ranked, key=lambda t: t[:2])]

    def encode(self, lists: Flat) -> tuple[dict, Arrays, dict[str, int]]:
        rows, first = self.mine(lists)
        seqs = Flat.of(rows)
        width = bt.width_of(int(seqs.values.max(initial=0)))
        starts, bits = Starts.encode(seqs.sizes, "bitmaps" if self.noptrs else "pointers")
        meta = {"n": len(rows), "real": len(lists.sizes), "c": len(seqs.values), "width": width, "first": first, "every": 1}
        if self.coding == "wavelet":
            tree = wavelet.build(seqs.values, self.sample)
            return meta | {"wavelet": tree.meta}, tree.arrays | starts, {"lists": tree.bits()} | bits
        if self.zeta:
            # a list is its length and its gaps; virtual ids come last in the rising rows, so gaps stay positive
            gaps, sizes = fl.gaps(seqs).values, seqs.sizes
            order = np.zeros(len(gaps) + len(sizes), np.int64)
            heads = seqs.offsets[:-1] + np.arange(len(sizes))
            order[heads] = sizes
            inner = np.ones(len(order), bool)
            inner[heads] = False
            order[inner] = gaps
            code, start = bt.zeta_pack(order, self.zeta)
            lengths = np.diff(np.append(start[heads], start[-1]))
            pointers, bits = Starts.encode(lengths, "pointers")
            return meta | {"c": int(start[-1]), "zeta": self.zeta}, {"code": np.append(code, np.zeros(9, np.uint8))} | pointers, {"lists": int(start[-1])} | bits
        return meta, {"sequence": bt.pack(seqs.values, width)} | starts, {"lists": len(seqs.values) * width} | bits

    def read(self, meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
        out = self._rows(meta, arrays, at)
        while (virtual := out.values >= meta["first"]).any():
            out = _grown(out, virtual, self._rows(meta, arrays, meta["real"] + out.values[virtual] - meta["first"]))
        return fl.sorted_lists(out)

    @staticmethod
    def _rows(meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
        if "zeta" in meta:
            return VirtualNodeCodec._zeta_rows(meta, arrays, at)
        places, offsets = _spread(*Starts.ranges(meta, arrays, at))
        if "wavelet" in meta:
            return Flat(wavelet.Wavelet(meta["wavelet"], arrays).access(places), offsets)
        return Flat(bt.unpack(arrays["sequence"], meta["width"], places), offsets)


    @staticmethod
    def _zeta_rows(meta: dict, arrays: Arrays, at: np.ndarray) -> Flat:
        """All lists are decoded together, one gap of each a round."""
        size, place = bt.zeta_unpack(arrays["code"], Starts.ranges(meta, arrays, at)[0], meta["zeta"])
        offsets = np.concatenate(([0], np.cumsum(size)))
        values, going, turn = np.empty(offsets[-1], np.int64), np.flatnonzero(size > 0), 0
        while len(going):
            values[offsets[going] + turn], place[going] = bt.zeta_unpack(arrays["code"], place[going], meta["zeta"])
            turn += 1
            going = going[size[going] > turn]
        return fl.ungaps(Flat(values, offsets))


Codec = GrammarCodec | LzCodec | PlainCodec | CopyListCodec | VirtualNodeCodec


def to_blob(codec: Codec, lists: Flat, nodes: np.ndarray | None = None) -> tuple[bytes, dict[str, int], dict]:
    """The packed lists of nodes, 0, 1, ... unless given. Ids with holes are packed and counted, too."""
    nodes = np.arange(len(lists.sizes)) if nodes is None else nodes
    meta, arrays, size = codec.encode(lists, nodes) if isinstance(codec, CopyListCodec) else codec.encode(lists)
    meta |= {"lists": len(nodes), "first_node": int(nodes[0]) if len(nodes) else 0}
    if (np.diff(nodes) != 1).any():
        meta["ids"] = bt.width_of(int(nodes[-1] - nodes[0]))
        arrays["ids"] = bt.pack(nodes - nodes[0], meta["ids"])
        size["ids"] = len(nodes) * meta["ids"]
    return bt.dump(meta, arrays), size, meta


def nodes_of(meta: dict, arrays: Arrays) -> np.ndarray:
    """The nodes of a piece's lists in order; a hub may have several lists."""
    at = np.arange(meta["lists"])
    return meta["first_node"] + (bt.unpack(arrays["ids"], meta["ids"], at) if "ids" in meta else at)


def describe(codec: Codec) -> dict:
    return {"kind": type(codec).__name__} | asdict(codec)


def integers_kept(meta: dict) -> dict[str, int]:
    """Integers that a grammar keeps: C and the rules as pairs, or C and the forest's leaves."""
    rules = meta["dictionary"]["rules"]
    return {"plain": meta["c"] + 2 * rules, "packed": meta["c"] + meta["dictionary"].get("leaves", 2 * rules)}


def entropy(counts: np.ndarray) -> float:
    """Total zero-order entropy in bits: sum of n log2(c / n)."""
    counts = counts[counts > 0].astype(float)
    return float((counts * np.log2(counts.sum() / counts)).sum()) if len(counts) else 0.0


def bounds(counts: np.ndarray) -> dict[str, float]:
    """Huffman's lower bound, and lower and upper bound of an order-preserving (Hu-Tucker) code."""
    h, sigma, c = entropy(counts), len(counts), float(counts.sum())
    return {"entropy": h, "huffman_lower": sigma * (math.log2(sigma) if sigma > 1 else 0) + h, "hutucker_lower": 2 * sigma + h, "hutucker_upper": 2 * sigma + h + 2 * c}
