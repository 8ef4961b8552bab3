"""Mixing sources to target weights by entropy balancing.

Among document rates r between 0 and a cap that give every source its target, entropy balancing takes those closest
to 1 in relative entropy. Its dual is convex with one multiplier per source, and its solution tilts documents
exponentially: r = min(cap, exp(multiplier * size / scale)), where scale is the source's token-weighted mean size.
Newton steps on the dual need, per source, the words taken and their slope; each step is one aggregation over
(source, size) cells, kept inside a bracket that shrinks as in bisection. Cells sum exactly, in decimals, so that
reruns agree to the last bit. Rates become whole copies by systematic rounding along the sizes of a source: running
sums of the rates' fractions, in fixed point, over range partitions. At each size the copies so far differ from the
rates so far by less than one, so a source misses its target by less than its largest document. Then a few documents of
every size class, fixed in number, are rounded the other way to close what is left to about the smallest of them.

Null text has size 0 and takes nothing; null sources form one source, last; rows that repeat are documents of their
own; an empty table gives no rows. The number of sources is bounded by a parameter, and checked.
"""

from __future__ import annotations

import math
from decimal import Decimal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chronorank.llm.store import checked_rows, materialize, partitions

#: Fixed-point units of a rate, in the Newton sums and in the rounding.
UNIT = 1 << 30
FRACTION = 1 << 24
#: Documents of a size class, by source, that may be rounded the other way.
SPARE = 8
WORD = r"[^ \t\n\x0B\f\r]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.size(F.filter(F.split(text, r"[ \t\n\x0B\f\r]+"), lambda w: w != "")).cast("long"), F.lit(0)) * F.coalesce(text.isNotNull().cast("long"), F.lit(0))


def targets(sizes: list[int], weights: list[float], share: float, cap: float) -> list[float]:
    """Split ``share`` of all sizes by weight; a source stops at ``cap`` times its size and the others share the rest."""
    left, out = share * sum(sizes), [0.0] * len(sizes)
    open_ = list(range(len(sizes)))
    while open_:
        total = sum(weights[i] for i in open_)
        part = {i: left * weights[i] / total for i in open_}
        full = [i for i in open_ if part[i] > cap * sizes[i]]
        if not full:
            for i in open_:
                out[i] = part[i]
            break
        for i in full:
            out[i] = cap * sizes[i]
            left -= out[i]
        open_ = [i for i in open_ if i not in set(full)]
    return out


def _tilted(multiplier: str, cap: float) -> str:
    return f"least({cap}D, exp({multiplier} * size / scale))"


def solve(cells: DataFrame, goal: dict, size_of: dict, scale_of: dict, cap: float, tolerance=1e-7, max_steps=80) -> dict:
    """Multiplier of every source. ``cells``: (sid, size, n); the dictionaries hold one number per source.

    One aggregation a step for all sources; a source leaves once its words are within ``tolerance`` of its goal.
    """
    spark = cells.sparkSession
    found = {s: math.inf if goal[s] >= cap * size_of[s] else -math.inf for s in goal if goal[s] >= cap * size_of[s] or goal[s] <= 0}
    at = {s: (math.log(goal[s] / size_of[s]), None, None) for s in goal if s not in found}
    for _ in range(max_steps):
        if not at:
            return found
        now = spark.createDataFrame([(s, x[0], scale_of[s]) for s, x in at.items()], "sid long, m double, scale double")
        rate = f"cast(round({_tilted('m', cap)} * {UNIT}) as decimal(12, 0))"
        words = "cast(n * size as decimal(20, 0))"
        slope = f"cast(round(if({_tilted('m', cap)} < {cap}D, {_tilted('m', cap)}, 0D) * size / scale * {UNIT}) as decimal(18, 0))"
        sums = cells.join(F.broadcast(now), "sid").groupBy("sid").agg(F.expr(f"sum({words} * {rate})").alias("got"), F.expr(f"sum({words} * {slope})").alias("slope"))
        for r in sums.collect():  # one row per source
            m, low, high = at[r.sid]
            gap, slope_ = float(r.got / Decimal(UNIT)) - goal[r.sid], float(r.slope / Decimal(UNIT))
            if abs(gap) <= tolerance * goal[r.sid] + 0.5:
                found[r.sid] = m
                del at[r.sid]
                continue
            low, high = (m, high) if gap < 0 else (low, m)
            step = m - gap / slope_ if slope_ > 0 else math.nan
            if not ((low is None or step > low) and (high is None or step < high)):
                wide = 1.0 + abs(m)
                step = (low + high) / 2 if low is not None and high is not None else low + wide if high is None else high - wide
            at[r.sid] = (step, low, high)
    return found | {s: x[0] for s, x in at.items()}


def mix(docs: DataFrame, weights=(5.0, 2.0, 1.0), share=1.5, cap=2.0, *, id_col="doc_id", text_col="text", source_col="source", keep=(), max_sources=1_000_000) -> DataFrame:
    """Rows (doc_id, size, source_size, target, rate, copies, taken), and the columns named in ``keep``.

    ``weights`` repeat over the sources in code-point order. ``size`` counts the text's words.
    """
    spark = docs.sparkSession
    text = F.col(f"`{text_col}`").cast("string")
    kept = [F.col(f"`{c}`").alias(f"_k{i}") for i, c in enumerate(keep)]
    sized = materialize(docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"), word_count(text).alias("size"), *kept), "sized")
    cells = materialize(sized.groupBy("source", "size").agg(F.count("*").alias("n")), "cells")
    per = cells.groupBy("source").agg(F.sum(F.expr("n * size")).alias("total"), F.sum(F.expr("n * cast(size as double) * size")).alias("square"))
    sources = sorted(checked_rows(per, max_sources, "sources"), key=lambda r: (r.source is None, r.source))
    goal = dict(enumerate(targets([r.total for r in sources], [weights[i % len(weights)] for i in range(len(sources))], share, cap)))
    size_of = {i: r.total for i, r in enumerate(sources)}
    scale = {i: float(r.square) / r.total if r.total else 1.0 for i, r in enumerate(sources)}
    names = spark.createDataFrame([(i, r.source) for i, r in enumerate(sources)], "sid long, name string")
    named = cells.join(F.broadcast(names), F.expr("source <=> name")).select("sid", "size", "n")
    multiplier = solve(named, {i: g for i, g in goal.items() if size_of[i]}, size_of, scale, cap)
    facts = spark.createDataFrame(
        [(i, r.source, r.total, goal[i], multiplier.get(i, -math.inf), scale[i]) for i, r in enumerate(sources)],
        "sid long, name string, source_size long, target double, m double, scale double",
    )
    rate = f"case when size = 0 or m = -double('infinity') then 0D when m = double('infinity') then {cap}D else {_tilted('m', cap)} end"
    rated = sized.join(F.broadcast(facts), F.expr("source <=> name")).withColumn("rate", F.expr(rate))
    whole = rated.withColumn("base", F.floor("rate")).withColumn("part", F.expr(f"cast(round((rate - base) * {FRACTION}) as bigint)"))
    copied = _round(whole).withColumn("taken", F.expr("copies * size"))
    back = [F.col(f"_k{i}").alias(c) for i, c in enumerate(keep)]
    return copied.select("doc_id", "size", "source_size", "target", "rate", "copies", "taken", *back)


def _round(rated: DataFrame) -> DataFrame:
    """Add ``copies``: base, plus one wherever the running sum of parts over (source, size) passes a whole number; then a few
    documents of every size are rounded the other way, as ``settle`` finds, to meet the source's target."""
    order = ["size", F.xxhash64("doc_id", "sid"), "doc_id"]
    dealt = rated.repartitionByRange(partitions(rated.sparkSession), "sid", *order).withColumn("pid", F.spark_partition_id()).withColumn("rid", F.monotonically_increasing_id())
    dealt = materialize(dealt, "dealt")
    sums = dealt.groupBy("sid", "pid").agg(F.sum("part").alias("own"))
    before = sums.withColumn("before", F.sum("own").over(Window.partitionBy("sid").orderBy("pid")) - F.col("own")).drop("own")
    inside = dealt.withColumn("upto", F.sum("part").over(Window.partitionBy("sid", "pid").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)))
    half = FRACTION // 2
    passed = F.expr(f"(before + upto + {half}) div {FRACTION} - (before + upto - part + {half}) div {FRACTION}")
    first = materialize(inside.join(before, ["sid", "pid"]).withColumn("up", passed).drop("before", "upto"), "rounded")
    changed = settle(first, order)
    return first.join(changed, "rid", "left").withColumn("copies", F.expr("base + if(turn, 1 - up, up)")).drop("turn", "rid")


def settle(first: DataFrame, order) -> DataFrame:
    """(rid, turn): documents whose rounding is turned round.

    By source, size class (powers of two) and direction, the first ``SPARE`` documents that have a fraction are candidates, so
    a source has some hundreds at most. From the largest down, each whose turn brings the source nearer to its target is
    turned.
    """
    missing = first.groupBy("sid").agg((F.max("target") - F.sum(F.expr("(base + up) * size"))).alias("gap"))
    free = first.where("part > 0 and size > 0").withColumn("class", F.expr("cast(floor(log2(size)) as int)")).select("sid", "pid", "rid", "size", "doc_id", "class", "up")
    own = Window.partitionBy("sid", "class", "up", "pid").orderBy(*order, "rid")
    free = free.withColumn("i", F.row_number().over(own)).where(f"i <= {SPARE}")
    free = free.withColumn("i", F.row_number().over(Window.partitionBy("sid", "class", "up").orderBy(*order, "rid"))).where(f"i <= {SPARE}")
    lists = free.join(missing, "sid").groupBy("sid", "gap")
    picked = lists.agg(F.expr("reverse(sort_array(collect_list(struct(size, -up, -i, rid))))").alias("c"))
    nearer = """aggregate(transform(c, x -> struct(if(x.col2 = 0, x.size, -x.size) as d, x.rid as rid)), struct(gap as left, cast(array() as array<bigint>) as out),
        (a, x) -> if(abs(a.left - x.d) < abs(a.left), struct(a.left - x.d as left, concat(a.out, array(x.rid)) as out), a), a -> a.out)"""
    return picked.select(F.explode(F.expr(nearer)).alias("rid"), F.lit(True).alias("turn"))
