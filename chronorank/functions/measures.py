"""Cost and agreement measures."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chronorank.operators.grid import WindowGrid
from chronorank.operators.temporal import window_edges, window_vertices
from chronorank.schemas import METRIC


def elapsed(run) -> tuple[float, DataFrame]:
    """Seconds that ``run()`` and the reading of its frame take."""
    began = time.perf_counter()
    out = run()
    out.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began, out


def metric_rows(spark: SparkSession, rows) -> DataFrame:
    return spark.createDataFrame(rows, METRIC)


def speedup(metrics: DataFrame, base: str, metric: str = "seconds") -> DataFrame:
    """(run_id, method, speedup): the base method's figure over each method's, in the same run. ``metric``: seconds, or a
    count that stands for work, such as edge visits."""
    s = metrics.where(F.col("metric") == metric)
    b = s.where(F.col("method") == base).select("run_id", F.col("value").alias("base"))
    return s.join(b, "run_id").select("run_id", "method", (F.col("base") / F.col("value")).alias("speedup"))


def regret(metrics: DataFrame, advised: str, metric: str = "seconds") -> DataFrame:
    """(run_id, best, regret): the best method of a run, and the advised one's figure over it."""
    s = metrics.where(F.col("metric") == metric)
    p = s.groupBy("run_id").agg(F.min(F.struct("value", "method")).alias("b"), F.max(F.when(F.col("method") == advised, F.col("value"))).alias("a"))
    return p.select("run_id", F.col("b.method").alias("best"), (F.col("a") / F.col("b.value")).alias("regret"))


def init_gain(metrics: DataFrame) -> DataFrame:
    """(run_id, metric, gain): full over warm start, in seconds and in iterations."""
    p = metrics.groupBy("run_id", "metric").agg(F.max(F.when(F.col("method") == "full", F.col("value"))).alias("f"), F.max(F.when(F.col("method") == "warm", F.col("value"))).alias("w"))
    return p.select("run_id", "metric", (F.col("f") / F.col("w")).alias("gain"))


def iterations_by_window(ranks: DataFrame) -> DataFrame:
    return ranks.groupBy("win").agg(F.max("iterations").alias("iterations"))


def edge_visits(ranks: DataFrame, blocks: DataFrame, plan) -> DataFrame:
    """(block, visits): iterations of its windows times its edges."""
    its = iterations_by_window(ranks).withColumn("block", plan.number(F.col("win"))).groupBy("block").agg(F.sum("iterations").alias("k"))
    return its.join(blocks.groupBy("block").agg(F.count("*").alias("e")), "block").select("block", (F.col("k") * F.col("e")).alias("visits"))


def block_memory(blocks: DataFrame, bytes_per_number: int = 8, row_end: int = 1) -> DataFrame:
    """(block, vertices, edges, bytes) of the packed form: a row pointer a vertex, plus ``row_end``, and two numbers an edge."""
    v = blocks.selectExpr("block", "src v").union(blocks.selectExpr("block", "dst")).distinct().groupBy("block").agg(F.count("*").alias("vertices"))
    e = blocks.groupBy("block").agg(F.count("*").alias("edges"))
    return v.join(e, "block").select("block", "vertices", "edges", (bytes_per_number * (F.col("vertices") + row_end + 2 * F.col("edges"))).alias("bytes"))


def replication(blocks: DataFrame, events: DataFrame) -> DataFrame:
    """(stored, events, factor)."""
    both = blocks.selectExpr("1 s", "0 e").union(events.selectExpr("0", "1"))
    return both.agg(F.sum("s").alias("stored"), F.sum("e").alias("events")).withColumn("factor", F.col("stored") / F.col("events"))


def traversal_overhead(blocks: DataFrame, runs: DataFrame, plan) -> DataFrame:
    """(win, block_edges, edges, overhead): edges walked for each edge of the window."""
    own = window_edges(runs).groupBy("win").agg(F.count("*").alias("edges")).withColumn("block", plan.number(F.col("win")))
    return own.join(blocks.groupBy("block").agg(F.count("*").alias("block_edges")), "block").select("win", "block_edges", "edges", (F.col("block_edges") / F.col("edges")).alias("overhead"))


def edge_histogram(events: DataFrame, bucket: int) -> DataFrame:
    """(bucket, n) by whole buckets of time."""
    return events.groupBy(F.expr(f"ts div {bucket}").alias("bucket")).agg(F.count("*").alias("n"))


def window_imbalance(runs: DataFrame) -> DataFrame:
    """(windows, mean, most, imbalance, top2): spread of edges over windows, and the share of the two largest."""
    n = window_edges(runs).groupBy("win").agg(F.count("*").alias("e"))
    n = n.withColumn("r", F.row_number().over(Window.orderBy(F.desc("e"), "win")))  # one row a window
    return n.agg(F.count("*").alias("windows"), F.avg("e").alias("mean"), F.max("e").alias("most"), (F.max("e") / F.avg("e")).alias("imbalance"), (F.sum(F.when(F.col("r") <= 2, F.col("e"))) / F.sum("e")).alias("top2"))


def degree_skew(runs: DataFrame, side: str = "src") -> DataFrame:
    """(win, vertices, mean, most, skew, p90) of out- (src) or in-degrees (dst)."""
    d = window_edges(runs).groupBy("win", side).agg(F.count("*").alias("d"))
    return d.groupBy("win").agg(F.count("*").alias("vertices"), F.avg("d").alias("mean"), F.max("d").alias("most"), (F.max("d") / F.avg("d")).alias("skew"), F.percentile("d", 0.9).alias("p90"))


def window_overlap(runs: DataFrame) -> DataFrame:
    """(win, shared_v, jaccard_v, shared_e, jaccard_e) of each window with the one before."""
    out = None
    for name, x, key in (("v", window_vertices(window_edges(runs)), ["v"]), ("e", window_edges(runs), ["src", "dst"])):
        n = x.groupBy("win").agg(F.count("*").alias("n"))
        both = x.join(x.withColumn("win", F.col("win") + 1), ["win", *key]).groupBy("win").agg(F.count("*").alias("s"))
        j = both.join(n, "win").join(n.select((F.col("win") + 1).alias("win"), F.col("n").alias("m")), "win")
        j = j.select("win", F.col("s").alias(f"shared_{name}"), (F.col("s") / (F.col("n") + F.col("m") - F.col("s"))).alias(f"jaccard_{name}"))
        out = j if out is None else out.join(j, "win", "full")
    return out


def agreement(a: DataFrame, b: DataFrame, k: int = 10) -> DataFrame:
    """(win, max_diff, l1, one_sided, top): largest and summed difference, vertices of one side only, shared share of the top k."""
    x = a.select("win", "v", F.col("rank").alias("p")).join(b.select("win", "v", F.col("rank").alias("q")), ["win", "v"], "full")
    w = Window.partitionBy("win")
    x = x.withColumn("i", F.row_number().over(w.orderBy(F.desc_nulls_last("p"), "v"))).withColumn("j", F.row_number().over(w.orderBy(F.desc_nulls_last("q"), "v")))
    gap = F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("q", F.lit(0.0)))
    return x.groupBy("win").agg(F.max(gap).alias("max_diff"), F.sum(gap).alias("l1"), F.sum(F.expr("cast(p is null or q is null as bigint)")).alias("one_sided"), (F.sum(F.expr(f"cast(i <= {k} and j <= {k} as bigint)")) / F.least(F.lit(k), F.count("*"))).alias("top"))


def discordant(q) -> int:
    """Pairs i < j with q[i] > q[j], by merging halves that are sorted already: level by level, without recursion."""
    q = np.unique(q, return_inverse=True)[1].astype(np.int64)
    n, width, total = len(q), 1, 0
    big = n + 1
    while width < n:
        half = np.arange(n) // width
        run, right = half // 2, half % 2 == 1
        # Runs follow each other in value, so one search finds how many of a run's left half are at most each right value.
        key = q + run * big
        left = key[~right]
        at = np.searchsorted(left, key[right], side="right")
        ends = np.searchsorted(run[~right], run[right], side="right")
        total += int((ends - at).sum())
        q = q[np.lexsort((q, run))]
        width *= 2
    return total


def _tau(p, q) -> float:
    """Concordant less discordant pairs, over all pairs; ties count as neither."""
    n = len(p)
    if n < 2:
        return 1.0
    order = np.lexsort((q, p))
    pairs = lambda *x: int((c * (c - 1) // 2).sum()) if (c := np.unique(np.stack(x), axis=1, return_counts=True)[1]).size else 0
    every = n * (n - 1) // 2
    return (every - pairs(p) - pairs(q) + pairs(p, q) - 2 * discordant(np.asarray(q)[order])) / every


def kendall_tau(a: DataFrame, b: DataFrame) -> DataFrame:
    """(win, tau) of two rankings' common vertices, one window a group, in n log n steps."""

    def tau(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"win": [pdf.win.iloc[0]], "tau": [float(_tau(pdf.p.to_numpy(), pdf.q.to_numpy()))]})

    x = a.select("win", "v", F.col("rank").alias("p")).join(b.select("win", "v", F.col("rank").alias("q")), ["win", "v"])
    return x.groupBy("win").applyInPandas(tau, "win int, tau double")


def parallel_slack(grid: WindowGrid, slots: int) -> float:
    """Windows a slot: below one, window level leaves slots idle."""
    return grid.count / slots


def residuals(ranks: DataFrame, runs: DataFrame, alpha: float = 0.15) -> DataFrame:
    """(win, residual): summed change that one more step, with dropped dangling mass, would bring, whatever made the ranks."""
    edges = window_edges(runs)
    sent = edges.join(edges.groupBy("win", "src").agg(F.count("*").alias("d")), ["win", "src"]).join(ranks.select("win", F.col("v").alias("src"), "rank"), ["win", "src"])
    got = sent.groupBy("win", F.col("dst").alias("v")).agg(F.sum(F.expr("rank / d")).alias("g"))
    n = ranks.groupBy("win").agg(F.count("*").alias("n"))  # one row a window
    x = ranks.join(got, ["win", "v"], "left").join(F.broadcast(n), "win")
    return x.groupBy("win").agg(F.sum(F.abs(F.col("rank") - (alpha / F.col("n") + (1 - alpha) * F.coalesce("g", F.lit(0.0))))).alias("residual"))


def rank_mass(ranks: DataFrame) -> DataFrame:
    return ranks.groupBy("win").agg(F.sum("rank").alias("mass"), F.count("*").alias("vertices"))


def run_metrics(spark: SparkSession) -> dict[str, float]:
    """What the session has done so far, as its status store sees it: stages, tasks and failures; shuffled and spilled
    bytes, and the largest executor's peak of execution memory."""
    sc = spark.sparkContext
    stages = spark._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
    out = dict.fromkeys(("stages", "tasks", "failed", "shuffle_read", "shuffle_written", "spilled", "peak_memory"), 0)
    it = stages.iterator()
    while it.hasNext():
        s = it.next()
        out["stages"] += 1
        out["tasks"] += s.numCompleteTasks()
        out["failed"] += s.numFailedTasks()
        out["shuffle_read"] += s.shuffleReadBytes()
        out["shuffle_written"] += s.shuffleWriteBytes()
        out["spilled"] += s.diskBytesSpilled()
        out["peak_memory"] = max(out["peak_memory"], s.peakExecutionMemory())
    return out
