"""Window graphs and the temporal adjacency, as relations."""

from __future__ import annotations

from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronorank.operators.grid import WindowGrid, assign_windows


def normalize_events(df: DataFrame, src: str, dst: str, ts: str, *, directed=True, drop_loops=False, nulls="reject", t0: str | None = None) -> DataFrame:
    """Project any table to (src, dst, ts). ``t0`` turns timestamps into microseconds since then. Null rows are dropped,
    or stop the run (``reject``). ``directed=False`` adds every event's reverse."""
    time = F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'{t0}', {ts})") if t0 else F.col(ts).cast("long")
    e = df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), time.alias("ts"))
    if nulls == "drop":
        e = e.where("src is not null and dst is not null and ts is not null")
    else:
        stop = "raise_error('null in an event')"
        e = e.selectExpr(*[f"coalesce({c}, cast({stop} as bigint)) {c}" for c in ("src", "dst", "ts")])
    if drop_loops:
        e = e.where("src <> dst")
    if not directed:
        e = e.union(e.where("src <> dst").selectExpr("dst", "src", "ts"))
    return e


def window_graph(events: DataFrame, t_lo: int, t_hi: int, closed: str = "both") -> DataFrame:
    """Distinct edges with an event between the ends; the time filter reaches the scan."""
    upper = F.col("ts") <= t_hi if closed == "both" else F.col("ts") < t_hi
    return events.where((F.col("ts") >= t_lo) & upper).select("src", "dst").distinct()


def activity_runs(events: DataFrame, grid: WindowGrid) -> DataFrame:
    """Per pair, the maximal runs of windows in which the edge exists: (src, dst, win_lo, win_hi).

    Ranges of a pair's events merge where they touch: as much information as the times, without a row per window.
    """
    w = Window.partitionBy("src", "dst").orderBy("win_lo", "win_hi")
    r = assign_windows(events, grid).select("src", "dst", "win_lo", "win_hi").distinct()
    r = r.withColumn("reach", F.max("win_hi").over(w.rowsBetween(Window.unboundedPreceding, -1)))
    r = r.withColumn("run", F.sum(F.expr("cast(reach is null or win_lo > reach + 1 as int)")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return r.groupBy("src", "dst", "run").agg(F.min("win_lo").alias("win_lo"), F.max("win_hi").alias("win_hi")).drop("run")


def window_edges(runs: DataFrame) -> DataFrame:
    """(win, src, dst): a row per window and edge."""
    return runs.select(F.explode(F.expr("sequence(win_lo, win_hi)")).alias("win"), "src", "dst")


def edge_multiplicity(events: DataFrame, grid: WindowGrid) -> DataFrame:
    """(win, src, dst, n): events of a pair in a window."""
    return assign_windows(events, grid, explode=True).groupBy("win", "src", "dst").agg(F.count("*").alias("n"))


def _ends(edges: DataFrame, *keys: str) -> DataFrame:
    return edges.select(*keys, F.col("src").alias("v")).union(edges.select(*keys, F.col("dst").alias("v"))).distinct()


def window_vertices(edges: DataFrame, scope: str = "active", blocks: DataFrame | None = None, wins: DataFrame | None = None) -> DataFrame:
    """(win, v): ends of the window's edges; with scope ``block`` all vertices of its block, with ``global`` of the log.

    ``blocks`` maps win to block; ``wins`` lists the windows (default: those with edges).
    """
    if scope == "active":
        return _ends(edges, "win")
    wins = wins if wins is not None else edges.select("win").distinct()
    if scope == "global":
        # The windows are few: each vertex repeats itself for all of them, and nothing is joined.
        ids = [r.win for r in wins.orderBy("win").collect()]
        return _ends(edges).select(F.explode(F.array(*map(F.lit, ids))).alias("win"), "v") if ids else _ends(edges, "win")
    own = _ends(edges.join(F.broadcast(blocks), "win"), "block")
    return wins.join(F.broadcast(blocks), "win").join(own, "block").select("win", "v")


def out_degrees(runs: DataFrame) -> DataFrame:
    """(win, src, deg) over the set of edges."""
    return window_edges(runs).groupBy("win", "src").agg(F.count("*").alias("deg"))


def out_degree_steps(runs: DataFrame) -> DataFrame:
    """(src, win, deg) at the windows where a vertex's out-degree changes: a running sum of run starts and ends."""
    steps = runs.selectExpr("src", "win_lo win", "1 d").union(runs.selectExpr("src", "win_hi + 1", "-1")).groupBy("src", "win").agg(F.sum("d").alias("d")).where("d <> 0")
    return steps.withColumn("deg", F.sum("d").over(Window.partitionBy("src").orderBy("win").rowsBetween(Window.unboundedPreceding, 0))).drop("d")


def build_temporal_adjacency(events: DataFrame, orient: str = "out") -> DataFrame:
    """(src, dst, times): every pair's event times, ascending; ``in`` swaps the ends."""
    e = events if orient == "out" else events.selectExpr("dst src", "src dst", "ts")
    return e.groupBy("src", "dst").agg(F.sort_array(F.collect_list("ts")).alias("times"))


def pack_adjacency(adjacency: DataFrame, most: int = 1 << 20) -> DataFrame:
    """(src, part, col, time): a vertex's neighbours, by neighbour and then time, as two parallel arrays. A hub's history
    goes on in a further part, at the neighbour that passes a multiple of ``most`` times."""
    w = Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, -1)
    cut = adjacency.withColumn("part", F.coalesce(F.sum(F.size("times")).over(w), F.lit(0)).cast("long"))
    p = cut.withColumn("part", F.expr(f"cast(part div {most} as int)")).groupBy("src", "part").agg(F.sort_array(F.collect_list(F.struct("dst", "times"))).alias("a"))
    return p.select("src", "part", F.expr("flatten(transform(a, x -> array_repeat(x.dst, size(x.times))))").alias("col"), F.expr("flatten(a.times)").alias("time"))


def packed_blocks(adjacency: DataFrame) -> DataFrame:
    """(first_src, rows, col, time): the layout of three flat arrays for each part of an adjacency that is dealt out by
    source, packed in Arrow: ``rows`` holds source and first position of every vertex, in turn. A vertex whose pairs go on
    from the block before has no new row: what lies before a block's first row belongs to ``first_src``."""

    def run(batches):
        last = None
        for batch in batches:
            if batch.num_rows:
                src, dst = batch.column("src"), batch.column("dst")
                n = batch.column("times").value_lengths()
                first = [0, *accumulate(n.to_pylist())]
                at = [i for i, (a, b) in enumerate(zip([last, *src.to_pylist()], src.to_pylist(), strict=False)) if a != b]
                last = src[-1].as_py()
                rows = [x for i in at for x in (src[i].as_py(), first[i])]
                col = dst.take(pa.array([i for i, k in enumerate(n.to_pylist()) for _ in range(k)], pa.int64()))
                long = pa.list_(pa.int64())
                yield pa.RecordBatch.from_arrays([src.slice(0, 1), pa.array([rows], long), pa.array([col.to_pylist()], long), pa.array([batch.column("times").flatten().to_pylist()], long)], ["first_src", "rows", "col", "time"])

    dealt = adjacency.repartition("src").sortWithinPartitions("src", "dst").select("src", "dst", "times")
    return dealt.mapInArrow(run, "first_src long, rows array<long>, col array<long>, time array<long>")


def active_neighbors(adjacency: DataFrame, t_lo: int, t_hi: int) -> DataFrame:
    """(src, dst) of pairs with a time between the ends."""
    return adjacency.where(F.exists("times", lambda t: t.between(t_lo, t_hi))).select("src", "dst")
