"""Baselines: every window from scratch, and one live graph that slides. The streaming one is a reconstruction.

``engine`` is ``task`` (a window's graph is ranked by the in-task kernel of the retrospective run, so that models differ
in what they read and reuse, not in the kernel) or ``relational``.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.operators.grid import WindowGrid
from chronorank.operators.kernel_block import RANKED, dealt, rank_dealt, rank_each, ranked_rows, unpacked
from chronorank.operators.kernel_rel import rank_lanes, unpack_lanes
from chronorank.operators.starts import warm_start
from chronorank.operators.temporal import window_graph
from chronorank.plans.blocks import Piece
from chronorank.sources.tables import pin, unpin


#: Tolerance to which the affected-set update settles at most.
SETTLED = 1e-6
#: Windows of the offline model that are under way at a time.
ABREAST = 8
#: Window number of rows that carry a start vector.
START = -1


def _one(edges: DataFrame, win: int) -> DataFrame:
    return edges.selectExpr("0 block", "src", "dst", f"{win} win_lo", f"{win} win_hi")


def _rank_one(edges: DataFrame, win: int, engine: str, start: DataFrame | None, kernel) -> DataFrame:
    """(win, v, rank, iterations) of one graph (src, dst), from the vector ``start`` (v, rank) as it is, or cold."""
    if engine == "relational":
        frame, its = rank_lanes(_one(edges, win), [(0, [win])], start=None if start is None else start.selectExpr("0 block", "v", "rank p0"), **kernel)
        return unpack_lanes(frame, [(0, [win])], its)
    rows = edges.selectExpr("0 chunk", "src", "dst", f"{win} win_lo", f"{win} win_hi")
    if start is None:
        return pin(rank_dealt(dealt(rows, 1), [Piece(0, win, win)], **kernel))
    # The start travels as edges of another kind: a vertex, and the bits of its rank.
    known = start.mapInArrow(_as_edges, "chunk int, src long, dst long, win_lo int, win_hi int")

    def run(batches):
        chunk, cols = unpacked(batches)
        if chunk is None:
            return
        src, dst, lo, hi = cols
        cols.clear()
        old = lo == START
        by = np.flatnonzero(old)[np.argsort(src[old])]
        names, ranks = src[by], dst[by].view(np.float64)
        cols += [x[~old] for x in (src, dst, lo, hi)]
        del src, dst, lo, hi, old, by
        for found in rank_each(*(cols.pop(0) for _ in range(4)), [win], known=(names, ranks), **kernel):
            yield from ranked_rows(*found)

    return pin(dealt(rows.union(known), 1).mapInArrow(run, RANKED))


def _as_edges(batches):
    for b in batches:
        v, bits = b.column("v"), pa.array(b.column("rank").to_numpy(zero_copy_only=False).view(np.int64))
        zero, mark = (pa.array(np.full(len(v), x, np.int32)) for x in (0, START))
        yield pa.RecordBatch.from_arrays([zero, v, bits, mark, mark], ["chunk", "src", "dst", "win_lo", "win_hi"])


def offline_rank(events: DataFrame, grid: WindowGrid, source=None, engine: str = "relational", **kernel) -> DataFrame:
    """Window by window: fetch its edges from the log, build the graph, start cold. ``source(t_lo, t_hi)`` may return a
    pruned slice of a partitioned store instead of the log. No window needs another one, so that with the engine ``task``,
    where each is ranked in one task, several are under way."""

    def part(w):
        lo, hi = grid.bounds(w)
        return _rank_one(window_graph(source(lo, hi) if source else events, lo, hi), w, engine, None, kernel)

    with ThreadPoolExecutor(ABREAST if engine == "task" else 1) as pool:
        parts = list(pool.map(part, range(grid.count)))
    out = None
    for x in parts:
        out = x if out is None else out.unionByName(x)
    return out


def streaming_rank(events: DataFrame, grid: WindowGrid, start: str = "eq4", update: str = "full", engine: str = "relational", log: list | None = None, **kernel) -> DataFrame:
    """One live graph: each slide inserts the new events, expires pairs whose last event has left, and ranks again from
    the last vector. ``start``: eq4, carry, renormalise or uniform. ``update='frontier'`` first settles the vertices
    that changed edges reach, as ``settle`` says, then certifies with full steps. ``log`` gets a dictionary a window:
    edges of the graph, edges touched by the frontier, its rounds, and full steps."""

    def slide(w, live):
        """The live pairs of a window, from those of the one before, and their ends."""
        lo, hi = grid.bounds(w)
        fresh = events.where((F.col("ts") <= hi) & (F.col("ts") >= lo) & (F.lit(True) if w == 0 else F.col("ts") > grid.bounds(w - 1)[1]))
        new = fresh.select("src", "dst", F.col("ts").alias("last"))
        both = (new if live is None else live.unionByName(new)).groupBy("src", "dst").agg(F.max("last").alias("last"))
        live = pin(both.where(F.col("last") >= lo))
        return live, None if w == 0 or start == "uniform" else pin(live.selectExpr("src v").union(live.selectExpr("dst")).distinct())

    live, last, out = None, None, None
    with ThreadPoolExecutor(1) as pool:
        ahead = pool.submit(slide, 0, None) if grid.count > 0 else None
        for w in range(grid.count):
            before, (live, ends) = live, ahead.result()
            # The next slide's events arrive while this window is ranked.
            ahead = pool.submit(slide, w + 1, live) if w + 1 < grid.count else None
            old = None if last is None or start == "uniform" else _begin(last, ends, start)
            work = {}
            if old is not None and update == "frontier":
                # Closer than this the certifying steps, which need no job each, are the cheaper way.
                old, work = settle(old, before, live, tol=max(kernel.get("tol") or 0.0, SETTLED), **{k: v for k, v in kernel.items() if k in ("alpha", "dangling")})
            part = _rank_one(live.select("src", "dst"), w, engine, old, kernel)
            if log is not None:
                steps = part.agg(F.max("iterations")).first()[0] or 0
                log.append({"win": w, "edges": live.count(), "touched": 0, "rounds": 0, **work, "full_steps": steps})
            unpin(before)
            if engine == "task":  # its ranks are stored, so that no later plan reads them
                unpin(ends)
            last = part.select("v", "rank")
            out = part if out is None else out.unionByName(part)
    return out


def _begin(last: DataFrame, v: DataFrame, start: str) -> DataFrame:
    """The last vector on the live vertices: as it is (newcomers get one over the vertices), scaled to one, or Eq 4's."""
    if start == "eq4":
        both = warm_start(v.withColumn("win", F.lit(1)), last.withColumn("win", F.lit(0)))
        return both.select("v", "rank")
    n = v.count() or 1
    x = v.join(last, "v", "left").select("v", F.coalesce("rank", F.lit(1 / n)).alias("rank"))
    if start == "renormalise":
        total = x.agg(F.sum("rank")).first()[0] or 1.0
        x = x.withColumn("rank", F.col("rank") / total)
    return x


def settle(old: DataFrame, before: DataFrame, live: DataFrame, alpha=0.15, tol=1e-6, dangling="drop", max_rounds: int = 60) -> tuple[DataFrame, dict]:
    """Update ``old`` (v, rank) where edges changed between ``before`` and ``live`` (src, dst).

    A changed edge alters what its source sends to all its targets, so those are affected first. Each round computes the
    affected vertices anew from their own in-edges; vertices whose rank moved by more than a vertex's share of the
    tolerance pass the change on to their targets, which are affected next. Vertices that no change reaches are never
    read as targets. With other than dropped dangling mass only the certifying steps spread it.
    """
    a, b = live.select("src", "dst"), before.select("src", "dst")
    changed = pin(a.exceptAll(b).union(b.exceptAll(a)))
    sources = changed.select("src").distinct()
    out = a.groupBy("src").agg(F.count("*").alias("d"))
    edges = pin(a.join(out, "src"))
    reach = pin(edges.join(sources, "src", "left_semi").select(F.col("dst").alias("v")).union(changed.select("dst").join(old.select(F.col("v").alias("dst")), "dst")).distinct())
    n = old.count() or 1
    share = (tol or 1e-6) / n
    x, touched, rounds = pin(old), 0, 0
    while rounds < max_rounds and not reach.isEmpty():
        into = pin(edges.join(reach.withColumnRenamed("v", "dst"), "dst", "left_semi"))
        touched, rounds = touched + into.count(), rounds + 1
        got = into.join(x.withColumnRenamed("v", "src"), "src").groupBy(F.col("dst").alias("v")).agg(F.sum(F.expr("rank / d")).alias("g"))
        anew = reach.join(got, "v", "left").select("v", (alpha / n + (1 - alpha) * F.coalesce("g", F.lit(0.0))).alias("new"))
        x, past = pin(x.join(anew, "v", "left").select("v", F.coalesce("new", "rank").alias("rank"), F.expr(f"abs(new - rank) > {share}D").alias("moved"))), x
        moved = x.where("moved").select(F.col("v").alias("src"))
        reach, gone = pin(edges.join(moved, "src", "left_semi").select(F.col("dst").alias("v")).distinct()), reach
        x = x.drop("moved")
        for t in (into, past, gone):
            unpin(t)
    for t in (changed, edges, reach):
        unpin(t)
    return x, {"touched": touched, "rounds": rounds}
