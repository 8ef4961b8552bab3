"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from chronorank import queries as core
from chronorank.operators.grid import WindowGrid
from chronorank.operators.temporal import activity_runs
from chronorank.plans.baselines import offline_rank, streaming_rank
from chronorank.plans.blocks import histogram
from chronorank.plans.levels import RunConfig, rank_windows, suggest_config
from chronorank.sources.relations import DAY, HOUR, RELATIONS
from chronorank.sources.tables import pin

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
#: Dangling mass is kept: Eq 4 scales a start to a total of one, which ranks that leak mass are far from.
TOL = {"tol": 1e-6, "max_iter": 100, "dangling": "uniform"}
#: 33 windows a log, to its end: relation, window, slide, dangling rule.
MODELS = (("burst", 4 * DAY, 19 * HOUR + HOUR // 2, "uniform"), ("growth", 10 * DAY, 15 * HOUR, "uniform"), ("review", 98 * DAY, 75 * DAY, "uniform"))
LAST = 32


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    iterations: dict[str, int] = {}

    def timed(name, make):
        began = time.perf_counter()
        df = make()
        if "iterations" in df.columns:
            df = pin(df)
            iterations[name] = int(df.groupBy("win").agg({"iterations": "max"}).agg({"max(iterations)": "sum"}).first()[0])
        else:
            df.write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)

    logs = {rel: pin(RELATIONS[rel](spark, SF).repartition(8)) for rel in ("handover", "growth", "burst", "review", "succession")}
    short = WindowGrid(0, DAY, DAY, 1)  # warm-up of every path
    for run in (rank_windows, offline_rank, streaming_rank):
        run(logs["burst"], short, **({} if run is rank_windows else {"engine": "task"}), **TOL).count()
    # The models on the same windows and the same in-task kernel. Untuned: six blocks, one chain of windows each.
    for rel, delta, slide, dangling in MODELS:
        e, g, k = logs[rel], WindowGrid(0, delta, slide, LAST), {**TOL, "dangling": dangling}
        timed(f"offline_{rel}", lambda e=e, g=g, k=k: offline_rank(e, g, engine="task", **k))
        timed(f"streaming_{rel}", lambda e=e, g=g, k=k: streaming_rank(e, g, engine="task", **k))
        timed(f"untuned_{rel}", lambda e=e, g=g, k=k: rank_windows(e, g, RunConfig(blocks=6, partitioner="static", slots=6), **k))
        timed(f"retrospective_{rel}", lambda e=e, g=g, k=k: rank_windows(e, g, suggest_config(e, g, 8), **k))
    # The models on the relational kernel, where every step is a job: four windows.
    e, g = logs["burst"], WindowGrid(0, 4 * DAY, 8 * DAY, 3)
    timed("offline_relational", lambda: offline_rank(e, g, tol=1e-3, dangling="uniform"))
    timed("streaming_relational", lambda: streaming_rank(e, g, tol=1e-3, dangling="uniform"))
    timed("nested_relational", lambda: rank_windows(e, g, RunConfig(level="nested", blocks=2, lanes=2), tol=1e-3, dangling="uniform"))
    # 267 windows: partitioner, lanes, start, advice.
    e, g = logs["growth"], WindowGrid(0, 10 * DAY, 108 * 60_000_000, 266)
    runs, seen = pin(activity_runs(e, g)), histogram(e, g)
    for part in ("auto", "simple", "static"):
        for k in (1, 16):
            timed(f"growth267_{part}_lanes{k}", lambda part=part, k=k: rank_windows(e, g, RunConfig(blocks=6, partitioner=part, grain=4, lanes=k), runs=runs, seen=seen, **TOL))
    for start in ("full", "warm"):
        timed(f"growth267_{start}", lambda start=start: rank_windows(e, g, RunConfig(blocks=8, partitioner="static", start=start), runs=runs, seen=seen, **TOL))
    timed("growth267_suggested", lambda: rank_windows(e, g, suggest_config(e, g, 8, seen), runs=runs, seen=seen, **TOL))
    # Warm against full start over window length.
    for days in (15, 90, 360):
        e, g = logs["succession"], WindowGrid(0, days * DAY, 10 * DAY, (2499 - days) // 10)
        runs, seen = pin(activity_runs(e, g)), histogram(e, g)
        for start in ("full", "warm"):
            timed(f"succession_{days}d_{start}", lambda e=e, g=g, r=runs, s=seen, start=start: rank_windows(e, g, RunConfig(blocks=8, partitioner="static", start=start), runs=r, seen=s, **TOL))
    # Many windows over a long span.
    timed("succession1205_window", lambda: rank_windows(logs["succession"], WindowGrid(0, 90 * DAY, 2 * DAY, 1204), RunConfig(blocks=32, lanes=4), **TOL))
    # Nested level, relational.
    timed("handover_nested", lambda: rank_windows(logs["handover"], WindowGrid(0, 10 * DAY, 12 * HOUR, 39), RunConfig(level="nested", blocks=5, lanes=8), tol=None, max_iter=8))
    for q in ("activity_runs_succession", "block_memory", "edge_histogram_month", "topk_per_window"):
        timed(q, lambda q=q: core.Q[q](spark, SF))
    try:
        from chronorank.llm import queries as llm
    except ImportError:
        llm = None
    for q, f in (llm.queries() if llm else {}).items():
        timed(q, lambda f=f: f(spark, SF))
    ratio = lambda a, b: {r[0]: round(seconds[f"{a}_{r[0]}"] / seconds[f"{b}_{r[0]}"], 2) for r in MODELS}
    out = {"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF.rsplit("sf", 1)[-1], "iterations": iterations}
    out |= {"streaming_over_retrospective": ratio("streaming", "retrospective"), "streaming_over_untuned": ratio("streaming", "untuned"), "offline_over_retrospective": ratio("offline", "retrospective")}
    out["full_over_warm"] = {f"succession_{d}d": round(seconds[f"succession_{d}d_full"] / seconds[f"succession_{d}d_warm"], 2) for d in (15, 90, 360)}
    sys.stdout.write(json.dumps(out) + "\n")
    spark.stop()


if __name__ == "__main__":
    main()
