"""Mixing sources to target weights by entropy balancing, with DataFrame functions only.

Among all document rates that give each source its target of expected words, none above `most`, the balanced
ones are closest to taking every document once: they minimise the sum of size / tilt * (r log r - r + 1), the
divergence of the rates r in which a document's weight is its size over its tilt. With a constant tilt that is
the Kullback-Leibler divergence of the words. The dual has one multiplier per source; it is convex and is solved
by Newton steps over the table of distinct (source, size) classes. The rate of a document is its exponential
tilt, min(most, exp(multiplier * tilt)). Rates are rounded into copies by cumulated fractions, which start where
a source's words come nearest its target.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grammargraph.llm.common import WORD, cut, salted_lookup

WEIGHTS = (5.0, 2.0, 1.0)
MOST = 3.0
#: A document's tilt grows with this power of its size; 0 would tilt all of a source alike, 1 mostly its long ones.
TILT = 0.25
_STEPS = 200
_GROUP = 20_000
_SHIFTS = 64


def target_words(totals: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: float = MOST) -> DataFrame:
    """totals(source, total) with target: shares by weight (repeating by code point, null last), at most most x total.

    What a source cannot take is shared again by weight. The level L with sum(min(most * total, weight * L))
    = sum(total) is found in closed form: sources are saturated in the order of total / weight, so cumulated
    sums in that order tell how many are. The table has one row a source and is never collected.
    """
    turn = F.expr("row_number() over (order by source is null, cast(source as binary)) - 1")
    weighed = totals.withColumn("_w", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(turn, F.lit(len(weights))) + 1).cast("int"))).withColumn("_cap", F.lit(most) * F.col("total"))
    ordered = weighed.selectExpr(
        "*",
        "sum(total) over () as _all",
        "sum(_w) over () as _ws",
        "coalesce(sum(_cap) over (order by _cap / _w, source rows between unbounded preceding and 1 preceding), 0) as _full",
        "coalesce(sum(_w) over (order by _cap / _w, source rows between unbounded preceding and 1 preceding), 0) as _used",
    )
    level = ordered.withColumn("_level", (F.col("_all") - F.col("_full")) / (F.col("_ws") - F.col("_used")))
    # the first source, in that order, whose cap lies above the level that the others then share
    found = level.selectExpr("*", "min(case when _cap >= _w * _level then struct(_cap / _w, source, _level as l) end) over ().l as _l")
    return found.select("source", "total", F.least("_cap", F.col("_w") * F.coalesce("_l", F.lit(math.inf))).alias("target"))


def multipliers(classes: DataFrame, targets: DataFrame, most: float = MOST) -> DataFrame:
    """(source, multiplier) that balance classes(source, size, n, tilt) to targets; null means the bound itself.

    Safeguarded Newton: a step that leaves the bracket of known signs is replaced by the bracket's middle.
    """
    log_most = math.log(most)
    state = cut(targets.where("target > 0 and total > 0").selectExpr("source", "target", f"target >= {most} * total * (1 - 1e-12) as bound", "0D as x", "-1000D as lo", "1000D as hi", "false as done"))
    for _ in range(_STEPS):
        tried = classes.alias("c").join(state.where("not bound and not done").alias("s"), F.expr("c.source <=> s.source")).selectExpr(
            "s.source as source", "n * size as m", f"least(x * tilt, {log_most}) as u", f"x * tilt < {log_most} as inside", "tilt")
        moved = tried.groupBy("source").agg(F.expr("sum(m * exp(u))").alias("got"), F.expr("sum(if(inside, m * tilt * exp(u), 0D))").alias("slope"))
        joined = state.alias("s").join(moved.alias("g"), F.expr("s.source <=> g.source"), "left").selectExpr("s.*", "got", "slope")
        narrowed = joined.selectExpr("source", "target", "bound", "x", "if(got < target, x, lo) as lo", "if(got >= target, x, hi) as hi", "got", "slope", "done or bound or abs(got - target) <= 1e-9 * target as done")
        stepped = narrowed.withColumn("_x", F.expr("x + (target - got) / slope"))
        state = cut(stepped.selectExpr("source", "target", "bound", "case when done then x when slope > 0 and _x > lo and _x < hi then _x else (lo + hi) / 2 end as x", "lo", "hi", "done"))
        if state.where("not done").isEmpty():
            return state.selectExpr("source", "if(bound, null, x) as multiplier")
    raise RuntimeError(f"the multipliers did not settle in {_STEPS} steps")


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)).cast("long"), F.lit(0).cast("long"))


def _offsets(classes: DataFrame, targets: DataFrame) -> DataFrame:
    """(source, shift): where the cumulated fractions of each source start, of _SHIFTS places the one nearest its target."""
    shifts = [(k + 0.5) / _SHIFTS for k in range(_SHIFTS)]
    taken = "sum(size * (n * whole + floor(part_before + part * n + {0}D) - floor(part_before + {0}D)))"
    sums = classes.groupBy("source").agg(F.array(*[F.expr(taken.format(u)) for u in shifts]).alias("sums"))
    aimed = sums.join(targets.selectExpr("source as _s", "target"), F.expr("source <=> _s"))
    best = F.array_min(F.transform("sums", lambda x, i: F.struct(F.abs(x - F.col("target")).alias("miss"), i.alias("i"))))
    return aimed.select("source", ((best["i"] + 0.5) / _SHIFTS).alias("shift"))


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: float = MOST, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", tilt: float = TILT, carry: tuple[str, ...] = ()) -> DataFrame:
    """(id, size, source_size, target, copies, taken, *carry) per row; copies is a whole number from 0 to most.

    Sizes are words; a null text has none and is taken once. A null source is a source of its own. Rows that
    repeat an id are rounded like others of their size. Reruns agree: the rounding follows a hash of the id.
    """
    sized = cut(docs.select(F.col(id_col).alias("id"), F.col(source_col).cast("string").alias("source"), word_count(F.col(text_col)).alias("size"), *carry))
    classes = sized.groupBy("source", "size").agg(F.count("*").alias("n"))
    totals = classes.groupBy("source").agg(F.sum(F.col("n") * F.col("size")).alias("total"), F.sum("n").alias("docs"))
    targets = cut(target_words(totals.select("source", "total"), weights, most).join(totals.selectExpr("source as _s", "docs"), F.expr("source <=> _s")).drop("_s"))
    tilted = cut(classes.alias("c").join(targets.alias("t"), F.expr("c.source <=> t.source")).selectExpr("c.source", "size", "n", f"power(size * docs / greatest(total, 1), {tilt}) as tilt"))
    solved = multipliers(tilted.where("size > 0"), targets, most)
    rate = F.expr(f"case when size = 0 then 1D when multiplier is null then {most}D else least({most}D, exp(multiplier * tilt)) end")
    rated = tilted.alias("c").join(solved.alias("m"), F.expr("c.source <=> m.source"), "left").select("c.source", "size", "n", rate.alias("rate"))
    # fractions are cumulated over a source's classes in order of size, then over the rows of a class
    split = rated.selectExpr("source", "size", "n", "floor(rate + 1e-12) as whole", "greatest(rate - floor(rate + 1e-12), 0D) as part")
    before = split.selectExpr("*", "coalesce(sum(n * part) over (partition by source order by size rows between unbounded preceding and 1 preceding), 0D) as part_before")
    before = before.join(_offsets(before, targets).withColumnRenamed("source", "_o"), F.expr("source <=> _o")).drop("_o")
    groups = max(64, sized.count() // _GROUP)
    mixed = sized.withColumn("_mix", F.xxhash64(F.lit(11), "id")).withColumn("_group", F.pmod("_mix", F.lit(groups)))
    ranked = mixed.selectExpr("*", "row_number() over (partition by source, size, _group order by _mix, id) as _row")
    sums = mixed.groupBy("source", "size", "_group").agg(F.count("*").alias("_n")).selectExpr("source as _s", "size as _z", "_group as _g", "sum(_n) over (partition by source, size order by _group) - _n as _before")
    placed = ranked.join(sums, F.expr("source <=> _s and size = _z and _group = _g")).drop("_s", "_z", "_g")
    info = before.join(targets.selectExpr("source as _t", "total", "target"), F.expr("source <=> _t")).selectExpr("source as _s", "size as _z", "whole", "part", "part_before", "shift", "total", "target")
    key = info.withColumn("_k", F.xxhash64("_s", F.isnull("_s"), "_z"))
    found = salted_lookup(placed.withColumn("_k", F.xxhash64("source", F.isnull("source"), "size")), key, ["_k"], F.col("id")).where("source <=> _s and size = _z")
    upto = "floor(part_before + part * {} + shift)"
    copies = F.expr(f"cast(whole + {upto.format('(_row + _before)')} - {upto.format('(_row + _before - 1)')} as long)")
    out = found.withColumn("copies", F.least(copies, F.lit(int(most)).cast("long")))
    return out.select(F.col("id").alias(id_col), "size", F.col("total").cast("long").alias("source_size"), F.col("target").cast("double").alias("target"), "copies", (F.col("copies") * F.col("size")).alias("taken"), *carry)
