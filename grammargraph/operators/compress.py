"""Pair grammar over all lists at once: every pass is count, choose, try, commit; only k pairs ever reach the driver."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.functions import flat as fl
from grammargraph.functions.flat import Flat
from grammargraph.operators import kernels
from grammargraph.operators.components import materialise
from grammargraph.operators.pieces import KERNEL_BYTES, TASK_BYTES
from grammargraph.operators.scratch import Passes


@dataclass
class Compressed:
    """cseq(node, syms) and rules(sym, left, right, pass, uses) of one grammar; gaps tells how lists are read back."""

    cseq: DataFrame
    rules: DataFrame
    first: int
    gaps: bool
    log: list[dict] = field(default_factory=list)
    #: (left, right, pass) of pairs that a run in one task planned but made no rules of
    dropped: DataFrame | None = None

    def log_frame(self) -> DataFrame:
        rows = [(x["pass"], x["planned"], x["done"], x["before"], x["after"], 100.0 * x["done"] / x["planned"], x["seconds"], x["bytes"]) for x in self.log]
        return self.cseq.sparkSession.createDataFrame(rows, "pass long, planned long, done long, before long, after long, percent double, seconds double, bytes long")


def _count_batches(batches):
    for batch in batches:
        a, b, n = fl.pair_counts(Flat.from_arrow(batch.column(0)))
        yield pa.RecordBatch.from_pydict({"a": a, "b": b, "n": n.astype(np.int64)})


def count_pairs(lists: DataFrame, syms: str = "syms") -> DataFrame:
    """(a, b, cnt) of neighbouring symbols, equal ones without overlap; summed per batch before the shuffle."""
    part = lists.select(syms).mapInArrow(_count_batches, "a long, b long, n long")
    return part.groupBy("a", "b").agg(F.sum("n").alias("cnt"))


#: Rows of a pass: lists with null counts, and a row of counted pairs without a list for every batch.
_PASS = "node long, syms array<bigint>, a array<bigint>, b array<bigint>, n array<bigint>"
_PASS_ARROW = pa.schema([("node", pa.int64()), *[(name, pa.list_(pa.int64())) for name in ("syms", "a", "b", "n")]])


def _with_counts(node: pa.Array, seqs: Flat) -> pa.RecordBatch:
    """The lists of a batch, and behind them one row that holds the counts of their pairs."""
    rows = len(seqs.offsets) - 1
    lists = pa.ListArray.from_arrays(pa.array(np.append(seqs.offsets, seqs.offsets[-1]), pa.int32()), pa.array(seqs.values, pa.int64()))
    none = np.arange(rows + 2) == rows + 1
    counts = [pa.ListArray.from_arrays(pa.array(np.where(none, len(x), 0), pa.int32()), pa.array(x, pa.int64()), mask=pa.array(np.arange(rows + 1) < rows)) for x in fl.pair_counts(seqs)]
    return pa.RecordBatch.from_arrays([pa.concat_arrays([node.cast(pa.int64()), pa.nulls(1, pa.int64())]), lists, *counts], schema=_PASS_ARROW)


def _first_pass(batches):
    for batch in batches:
        yield _with_counts(batch.column(0), Flat.from_arrow(batch.column(1)))


def _lists(written: DataFrame) -> DataFrame:
    return written.where("a is null").select("node", "syms")


def _counts(written: DataFrame) -> DataFrame:
    pairs = written.where("a is not null").select(F.explode(F.arrays_zip("a", "b", "n")).alias("p"))
    return pairs.groupBy("p.a", "p.b").agg(F.sum("p.n").alias("cnt"))


def top_k(counts: DataFrame, k: int, min_uses: int = 2) -> DataFrame:
    """The k most frequent pairs; ties by smaller a, then smaller b. Each task sends its own k best only."""
    return counts.where(F.col("cnt") >= min_uses).orderBy(F.desc("cnt"), "a", "b").limit(k)


def sketch_candidates(lists: DataFrame, k: int, syms: str = "syms", items: int = 0) -> DataFrame:
    """(a, b, cnt): exact counts of the pairs that a bounded heavy-hitter sketch proposes; two scans, k rows shuffled.

    For first passes over more different pairs than a shuffle should carry. A pair is sketched as text, both
    symbols in decimal. The sketch may miss pairs near the k-th place, never miscounts those it proposes.
    """
    size = items or max(1000, 10 * k)
    lines = lists.where(F.size(syms) >= 2).select(F.explode(F.arrays_zip(F.slice(syms, F.lit(1), F.size(syms) - 1).alias("a"), F.slice(syms, F.lit(2), F.size(syms) - 1).alias("b"))).alias("p"))
    coded = lines.selectExpr("concat(p.a, ' ', p.b) as pair")
    top = coded.agg(F.expr(f"approx_top_k(pair, {k}, {size})").alias("t")).select(F.explode("t").alias("t"))
    chosen = [tuple(map(int, r[0].split())) for r in top.select("t.item").collect() if r[0]]
    sent = lists.sparkSession.sparkContext.broadcast(np.array(chosen, np.int64).reshape(-1, 2))

    def recount(batches):
        left, right = sent.value.T
        for batch in batches:
            a, b, n = fl.pair_counts(Flat.from_arrow(batch.column(0)))
            keep = fl.pair_index(left, right, a, b) >= 0
            yield pa.RecordBatch.from_pydict({"a": a[keep], "b": b[keep], "n": n[keep].astype(np.int64)})

    return lists.select(syms).mapInArrow(recount, "a long, b long, n long").groupBy("a", "b").agg(F.sum("n").alias("cnt"))


def _uses(sent) -> Callable:
    def run(batches):
        left, right = sent.value
        for batch in batches:
            _, rule = fl.takes(Flat.from_arrow(batch.column(0)), left, right)
            r, n = np.unique(rule, return_counts=True)
            yield pa.RecordBatch.from_pydict({"r": r.astype(np.int64), "n": n.astype(np.int64)})

    return run


def _rewrite(sent, reorder: bool) -> Callable:
    def run(batches):
        left, right, name = sent.value
        for batch in batches:
            seqs = Flat.from_arrow(batch.column(1))
            at, rule = fl.takes(seqs, left, right)
            kept = name[rule] >= 0
            seqs = fl.replaced(seqs, at[kept], name[rule[kept]])
            if reorder:
                seqs = fl.sorted_lists(seqs)
            yield _with_counts(batch.column(0), seqs)

    return run


def compress(lists: DataFrame, k: int | str = 10_000, gaps: bool = False, reorder: bool = False, min_uses: int = 2, max_rules: int | None = None, max_passes: int | None = None, most_passes: int = 30, least_gain: float = 0.0, counter: str = "exact", ram_bits: int | None = None, store: str | None = None, task_symbols: int = TASK_BYTES // KERNEL_BYTES, measured: bool = False) -> Compressed:
    """Approximate multi-pass pair replacement over rows; with k = 1 it is the exact method.

    k = "auto" raises k so that about most_passes passes suffice. The run ends when no pair occurs min_uses
    times, at max_rules or max_passes, when the rules as pairs would take more than ram_bits, or when a pass
    shortens the text by less than least_gain of it. A pass reads the last one's table twice - a trial of the k
    pairs, then the rewriting, which also counts the next pairs - and the last one's table goes when the next
    is written, so a lost executor repeats one pass's task at most. store names a folder in which the passes
    and their rules are kept as they come; a later call with the same folder goes on from the last one.

    A text of up to task_symbols, which one task can hold, takes its passes there if none of the options needs
    them apart: the same rules and lists without a job a pass. Only the last pass then writes, unless the bytes of
    every pass are to be measured: its table, as a job of its own would leave it, is then written from the rules.
    """
    if gaps and reorder:
        raise ValueError("reordered lists cannot be read as gaps")
    from grammargraph.operators.lists import gap

    spark = lists.sparkSession
    passes = Passes(spark, store)
    text = lists.select(F.col("node").cast("long").alias("node"), (gap(F.col("syms")) if gaps else F.col("syms")).cast("array<bigint>").alias("syms"))
    if task_symbols and isinstance(k, int) and counter == "exact" and not (reorder or least_gain or ram_bits is not None or store):
        text = Passes(spark).keep(0, text)
        rows, size = text.agg(F.count("*"), F.sum(F.size("syms"))).first()
        if int(size or 0) <= task_symbols:
            made = _in_one_task(text, rows, gaps, k, min_uses, max_rules, max_passes)
            if not measured:
                return made
            if made.rules.count() <= SENT_RULES:
                return _with_bytes(text, made)
    start = text.mapInArrow(_first_pass, _PASS)
    rules: list[tuple[int, int, int, int, int]] = []
    log: list[dict] = []
    done = passes.last()
    if done is None:
        written = passes.keep(0, start)
        most, size = _lists(written).agg(F.max(F.array_max("syms")), F.sum(F.size("syms"))).first()
        first, size = (0 if most is None else int(most) + 1), int(size or 0)
        passes.save(0, {"first": first, "size": size, "rules": rules, "log": log})
    else:
        written, first, size, rules, log = passes.read(done[0], start), done[1]["first"], done[1]["size"], [tuple(r) for r in done[1]["rules"]], done[1]["log"]
    while (max_rules is None or len(rules) < max_rules) and (max_passes is None or len(log) < max_passes):
        began = time.perf_counter()
        counts = _counts(written) if counter == "exact" else sketch_candidates(_lists(written), k if isinstance(k, int) else 10_000)
        if k == "auto":
            counts = materialise(counts.where(F.col("cnt") >= min_uses))
            width = max(1000, -(-counts.count() // max(1, most_passes - len(log))))
        else:
            width = int(k)
        room = width if max_rules is None else min(width, max_rules - len(rules))
        if ram_bits is not None:
            room = min(room, rules_within(ram_bits, first + len(rules) + room) - len(rules))
        chosen = top_k(counts, room, min_uses).collect() if room > 0 else []
        if not chosen:
            break
        for part in (chosen, chosen[:1]):
            left, right = np.array([r["a"] for r in part], np.int64), np.array([r["b"] for r in part], np.int64)
            tried = _lists(written).select("syms").mapInArrow(_uses(spark.sparkContext.broadcast((left, right))), "r long, n long").groupBy("r").agg(F.sum("n").alias("n"))
            uses = {r["r"]: r["n"] for r in tried.where(F.col("n") >= min_uses).collect()}
            if uses:
                break
        if not uses:
            break
        name = np.full(len(part), -1, np.int64)
        for place, r in enumerate(sorted(uses)):
            name[r] = first + len(rules) + place
        turn = len(log) + 1
        written = passes.keep(turn, _lists(written).mapInArrow(_rewrite(spark.sparkContext.broadcast((left, right, name)), reorder), _PASS))
        rules += [(int(name[r]), int(left[r]), int(right[r]), turn, int(uses[r])) for r in sorted(uses)]
        before, size = size, size - sum(uses.values())
        log.append({"pass": turn, "planned": len(part), "done": len(uses), "before": before, "after": size, "seconds": time.perf_counter() - began, "bytes": passes.bytes(turn)})
        passes.save(turn, {"first": first, "size": size, "rules": rules, "log": log})
        passes.drop(turn - 1)
        if before - size < least_gain * before:
            break
    table = spark.createDataFrame(rules, "sym long, left long, right long, pass long, uses long")
    return Compressed(_lists(written), table, first, gaps, log)


_LIST, _RULE, _LOG, _FIRST, _DROPPED = range(5)
#: Rows of a run in one task: lists, rules (left, right, pass, uses; up to TOGETHER of them from symbol node on), passes
#: (planned, done, before, after), the first rule's symbol, and planned pairs that became no rule (left, right; node is the pass).
TOGETHER = 1_000
_RUN = "kind int, node long, syms array<bigint>, seconds double"


def _run(*how) -> Callable:
    def rows(kind: int, node: np.ndarray | pa.Array, syms: Flat, seconds: np.ndarray | None = None) -> pa.RecordBatch:
        n = len(node)
        return pa.RecordBatch.from_arrays([pa.array(np.full(n, kind, np.int32)), pa.array(node, pa.int64()), syms.to_arrow(), pa.nulls(n, pa.float64()) if seconds is None else pa.array(seconds, pa.float64())], names=["kind", "node", "syms", "seconds"])

    def table(*columns) -> Flat:
        return Flat(np.column_stack(columns).astype(np.int64).ravel(), np.arange(len(columns[0]) + 1) * len(columns))

    def run(batches):
        nodes, parts = [], []
        for batch in batches:
            nodes.append(batch.column(0))
            part = Flat.from_arrow(batch.column(1))
            if part.values.max(initial=0) < 1 << 31 and part.values.min(initial=0) >= -(1 << 31):
                part.values = part.values.astype(np.int32)  # half the room while the task runs
            parts.append(part)
        if not parts:
            return
        sizes = np.concatenate([x.sizes for x in parts])
        seqs = Flat(np.concatenate([x.values for x in parts]), np.concatenate(([0], np.cumsum(sizes))))
        del parts, part
        made = kernels.vector_grammar(seqs, *how)
        node, out = pa.concat_arrays(nodes), made.seqs
        for i in range(0, len(node), 10_000):
            ends = out.offsets[i : i + 10_001]
            yield rows(_LIST, node[i : i + 10_000], Flat(out.values[ends[0] : ends[-1]], ends - ends[0]))
        yield rows(_FIRST, np.array([made.first]), Flat.of([[]]))
        for i in range(0, len(made.left), 1_000 * TOGETHER):
            at = slice(i, i + 1_000 * TOGETHER)
            four = table(made.left[at], made.right[at], made.born[at], made.uses[at])
            ends = np.append(four.offsets[:-1:TOGETHER], four.offsets[-1])
            yield rows(_RULE, made.first + i + TOGETHER * np.arange(len(ends) - 1), Flat(four.values, ends))
        a, b, turn = made.dropped
        for i in range(0, len(a), 1_000_000):
            at = slice(i, i + 1_000_000)
            yield rows(_DROPPED, turn[at], table(a[at], b[at]))
        if made.log:
            columns = {c: np.array([x[c] for x in made.log]) for c in made.log[0]}
            yield rows(_LOG, columns["pass"], table(*[columns[c] for c in ("planned", "done", "before", "after")]), columns["seconds"])

    return run


def _apart(batches):
    for batch in batches:
        seqs = Flat.from_arrow(batch.column(1))
        four, number = seqs.values.reshape(-1, 4), seqs.sizes // 4
        sym = np.arange(len(four)) + np.repeat(batch.column(0).to_numpy() - np.cumsum(number) + number, number)
        yield pa.RecordBatch.from_pydict({"sym": sym} | {name: np.ascontiguousarray(x) for name, x in zip(("left", "right", "pass", "uses"), four.T)})


def _in_one_task(text: DataFrame, rows: int, gaps: bool, *how) -> Compressed:
    """All passes over text(node, syms) of so many rows in one task; its lists are written in as many files as tasks read them."""
    spark = text.sparkSession
    passes = Passes(spark)
    width = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    made = passes.keep(1, text.coalesce(1).mapInArrow(_run(*how), _RUN), -(-rows // width))
    item = lambda *names: [F.get("syms", F.lit(i)).alias(n) for i, n in enumerate(names)]
    log = [r.asDict() | {"bytes": 0} for r in made.where(F.col("kind") == _LOG).select(F.col("node").alias("pass"), *item("planned", "done", "before", "after"), "seconds").orderBy("pass").collect()]
    if log:
        log[-1]["bytes"] = passes.bytes(1)
    first = made.where(F.col("kind") == _FIRST).first()
    rules = made.where(F.col("kind") == _RULE).select("node", "syms").mapInArrow(_apart, "sym long, left long, right long, pass long, uses long")
    return Compressed(made.where(F.col("kind") == _LIST).select("node", "syms"), rules, first["node"] if first else 0, gaps, log, made.where(F.col("kind") == _DROPPED).select(*item("left", "right"), F.col("node").alias("pass")))


#: Symbols of the passes' tables that one job of _with_bytes writes, a pass's own aside.
WRITTEN_SYMBOLS = 50_000_000


def _replayed(sent, turns: range) -> Callable:
    def run(batches):
        for batch in batches:
            node, seqs = batch.column(0), Flat.from_arrow(batch.column(1))
            for turn in turns:
                left, right, name = sent.value[turn]
                at, rule = fl.takes(seqs, left, right)
                kept = name[rule] >= 0
                seqs = fl.replaced(seqs, at[kept], name[rule[kept]])
                table = _with_counts(node, seqs)
                yield table.append_column("pass", pa.array(np.full(table.num_rows, turn, np.int32)))

    return run


def _with_bytes(text: DataFrame, made: Compressed) -> Compressed:
    """made with the bytes of every pass's table of lists and counts in its log.

    Rules are known, and none crosses a list, so tasks take shares of the lists through all passes; a job writes as
    many passes as WRITTEN_SYMBOLS holds, one folder each, and the next one goes on from the last of them.
    """
    spark = text.sparkSession
    passes = Passes(spark)
    rules, dropped = (x.select("left", "right", "pass", y).toArrow() for x, y in ((made.rules, F.col("sym").alias("name")), (made.dropped, F.lit(-1).cast("long").alias("name"))))
    left, right, turn, name = (np.concatenate([x.column(c).to_numpy() for x in (rules, dropped)]) for c in ("left", "right", "pass", "name"))
    order = np.argsort(turn, kind="stable")
    ends = np.searchsorted(turn[order], np.arange(len(made.log) + 2))
    state, turns, log = text, range(0), [dict(x) for x in made.log]
    while log and turns.stop <= len(log):
        before, begin = turns, max(1, turns.stop)
        end, symbols = begin + 1, log[begin - 1]["after"]
        while end <= len(log) and symbols + log[end - 1]["after"] <= WRITTEN_SYMBOLS:
            symbols, end = symbols + log[end - 1]["after"], end + 1
        turns = range(begin, end)
        plan = {t: tuple(x[order[ends[t] : ends[t + 1]]] for x in (left, right, name)) for t in turns}
        last, sizes = passes.keep_each(turns, state.mapInArrow(_replayed(spark.sparkContext.broadcast(plan), turns), _PASS + ", pass int"))
        state = _lists(last)
        for t, size in zip(turns, sizes):
            log[t - 1]["bytes"] = size
        if before:
            passes.drop_each(before)
    if turns:
        passes.drop_each(turns)
    return Compressed(made.cseq, made.rules, made.first, made.gaps, log, made.dropped)


def rules_within(ram_bits: int, widest: int) -> int:
    """Rules whose pairs fit into so many bits at the width of the largest symbol."""
    return max(0, ram_bits // (2 * max(1, int(widest).bit_length())))


#: Rules that expand() sends to every task, 16 bytes each; more of them are joined level by level.
SENT_RULES = 16_000_000


def expand(c: Compressed) -> DataFrame:
    """(node, syms): all lists read back. Up to SENT_RULES rules are broadcast; with more of them, the same lists come from joins."""
    if c.rules.count() > SENT_RULES:
        return _lists_by_joins(c)
    rules = c.rules.select("sym", "left", "right").toArrow()
    sym, left, right = (rules.column(i).to_numpy() for i in range(3))
    order = np.argsort(sym)
    left, right = left[order], right[order]
    sent, first, gaps = c.cseq.sparkSession.sparkContext.broadcast((left, right)), c.first, c.gaps

    def run(batches):
        left, right = sent.value
        for batch in batches:
            out = fl.expand(Flat.from_arrow(batch.column(1)), first, left, right)
            yield pa.RecordBatch.from_arrays([batch.column(0), (fl.ungaps(out) if gaps else out).to_arrow()], names=["node", "syms"])

    return c.cseq.mapInArrow(run, "node long, syms array<bigint>")


def _lists_by_joins(c: Compressed) -> DataFrame:
    symbols = expand_by_joins(c)
    if c.gaps:
        symbols = symbols.selectExpr("node", "pos", "sum(sym) over (partition by node order by pos) as sym")
    lists = symbols.groupBy("node").agg(F.transform(F.sort_array(F.collect_list(F.struct("pos", "sym"))), lambda x: x["sym"]).alias("syms"))
    return c.cseq.select("node").join(lists, "node", "left").select("node", F.coalesce("syms", F.expr("cast(array() as array<bigint>)")).alias("syms"))


def expand_by_joins(c: Compressed) -> DataFrame:
    """(node, pos, sym) without a broadcast, for rule sets beyond memory: one join with the rules per level of nesting.

    Positions are dyadic paths made comparable as arrays; gaps, if any, are left as they are.
    """
    state = c.cseq.select("node", F.posexplode("syms").alias("p", "sym")).select("node", F.array("p").alias("path"), "sym")
    rules = c.rules.select("sym", "left", "right")
    while True:
        joined = materialise(state.join(rules, "sym", "left"))
        if joined.where("left is not null").isEmpty():
            break
        leaf = joined.where("left is null").select("node", "path", "sym")
        grown = joined.where("left is not null").select("node", "path", F.posexplode(F.array("left", "right")).alias("side", "sym"))
        state = leaf.union(grown.select("node", F.concat("path", F.array("side")).alias("path"), "sym"))
    return state.selectExpr("node", "row_number() over (partition by node order by path) - 1 as pos", "sym")


def replay(c: Compressed) -> DataFrame:
    """(pass, rules, symbols): the size of C had the run been stopped after each pass, from one run's rules."""
    rows = [(0, 0, c.log[0]["before"] if c.log else 0)]
    done = 0
    for x in c.log:
        done += x["done"]
        rows.append((x["pass"], done, x["after"]))
    return c.cseq.sparkSession.createDataFrame(rows, "pass long, rules long, symbols long")
