"""Experiment workloads X1 to X11 on the given tables; each returns metric rows (run_id, method, params, metric, value).

Grids cover their logs whole. Seconds depend on the machine; iterations, pieces, cold starts and edges don't, and the
registered queries report only those.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronorank.functions import measures as ms
from chronorank.operators.grid import WindowGrid, grid_from_events
from chronorank.operators.temporal import activity_runs
from chronorank.plans import blocks as bp
from chronorank.plans.baselines import offline_rank, streaming_rank
from chronorank.plans.levels import RunConfig, rank_windows, suggest_config
from chronorank.sources.relations import DAY, HOUR, RELATIONS
from chronorank.sources.tables import pin, unpin

TOL = {"tol": 1e-6, "max_iter": 100}


def _log(spark, sf_dir, rel) -> DataFrame:
    return pin(RELATIONS[rel](spark, sf_dir))


def _grid(events, delta, slide) -> WindowGrid:
    return grid_from_events(events, delta, slide, t0=0)


def _timed(run_id, method, params, rank, keep: dict | None = None) -> list[tuple]:
    """Seconds, and iterations summed over windows, of one ranking; ``keep`` gets the ranks. Without it they aren't stored:
    Spark reads all of them once, for the iterations of each window."""
    if keep is not None:
        seconds, keep[method] = ms.elapsed(lambda: pin(rank()))
        by = ms.iterations_by_window(keep[method])
    else:
        seconds, by = ms.elapsed(lambda: pin(ms.iterations_by_window(rank())))
    k = by.agg(F.sum("iterations")).first()[0] or 0
    p = {a: str(b) for a, b in params.items()}
    return [(run_id, method, p, "seconds", float(seconds)), (run_id, method, p, "iterations", float(k))]


def _params(rel, g, c: RunConfig | None = None):
    return {"relation": rel, "delta": g.delta, "slide": g.slide, "windows": g.count, **(asdict(c) if c else {})}


def _pieces(run_id, method, p, seen, g: WindowGrid, c: RunConfig) -> list[tuple]:
    """How a run's windows are dealt out at window level: pieces, cold starts, and the heaviest piece over the mean."""
    weights = seen.alive
    pieces = bp.chunks(bp.plan_blocks(g, c.blocks, c.strategy, weights), c.partitioner, c.slots, c.grain, weights, c.lanes)
    work = [sum(weights[x.first : x.last + 1]) for x in pieces]
    p = {a: str(b) for a, b in p.items()}
    figures = (("pieces", len(pieces)), ("cold", sum(x.lanes for x in pieces)), ("imbalance", round(max(work) * len(work) / max(1, sum(work)), 9)))
    return [(run_id, method, p, k, float(v)) for k, v in figures]


def run_x1(spark: SparkSession, sf_dir: str, relations=("handover", "growth", "burst", "spiky"), bucket=DAY) -> DataFrame:
    """Distribution of events over time: max and mean per bucket, and their ratio."""
    rows = []
    for rel in relations:
        r = ms.edge_histogram(RELATIONS[rel](spark, sf_dir), bucket).agg(F.count("*").alias("b"), F.max("n").alias("m"), F.avg("n").alias("a")).first()
        rows += [("x1", rel, {"bucket": str(bucket)}, k, float(v)) for k, v in (("buckets", r.b), ("max", r.m), ("mean", r.a), ("max_over_mean", r.m / r.a))]
    return ms.metric_rows(spark, rows)


#: Kinds of log of the three-model comparison: relation, window lengths and slides, dangling rule, direction. Long spans
#: slide by more than the published day, since both baselines pay a job per window. Dangling mass is kept where there is
#: any: Eq 4 scales a start to a total of one, which ranks that leak mass are far from.
X2 = {
    "mail": ("burst", ((2 * DAY, 2 * DAY), (4 * DAY, 2 * DAY)), "uniform", True),
    "videos": ("succession", ((360 * DAY, 180 * DAY),), "uniform", True),
    "ratings": ("review", ((360 * DAY, 180 * DAY),), "uniform", True),
    "ratings_both_ways": ("review", ((360 * DAY, 180 * DAY),), "drop", False),
    "talk": ("growth", ((10 * DAY, 2 * DAY), (15 * DAY, 4 * DAY)), "uniform", True),
}


def three_models(spark, sf_dir, run_id, rel, delta, slide, dangling="drop", directed=True, engine="task", tol=None) -> list[tuple]:
    """Offline, streaming, untuned and advised retrospective runs. With the engine ``task`` all four rank a window by the
    in-task kernel, untuned as one chain of windows a block; with ``relational`` all run relational steps."""
    e = _log(spark, sf_dir, rel)
    if not directed:
        e = pin(e.union(e.where("src <> dst").selectExpr("dst", "src", "ts")))
    g = _grid(e, delta, slide)
    p, k, held = {**_params(rel, g), "engine": engine, "dangling": dangling}, {**(tol or TOL), "dangling": dangling}, {}
    bare = RunConfig(blocks=6, partitioner="static", slots=6) if engine == "task" else RunConfig.bare()
    out = _timed(run_id, "offline", p, lambda: offline_rank(e, g, engine=engine, **k), held)
    out += _timed(run_id, "streaming", p, lambda: streaming_rank(e, g, engine=engine, **k), held)
    out += _timed(run_id, "untuned", p, lambda: rank_windows(e, g, bare, **k), held)

    def advised():
        c = suggest_config(e, g, 8)
        return rank_windows(e, g, RunConfig(**{**asdict(c), "level": "window" if engine == "task" else "nested"}), **k)

    out += _timed(run_id, "advised", p, advised, held)
    for m in ("streaming", "untuned", "advised"):
        gap = ms.agreement(held["offline"], held[m]).agg(F.max("max_diff")).first()[0] or 0.0
        out.append((run_id, m, {a: str(b) for a, b in p.items()}, "max_diff", float(gap < 10 * k["tol"] / 0.15)))
    return out


def run_x2(spark, sf_dir, cases=tuple(X2), engine="task") -> DataFrame:
    """Offline, streaming, untuned and advised retrospective runs on four kinds of log; ``max_diff`` is 1 where ranks
    agree with the offline ones within what the tolerance allows."""
    rows = []
    for name in cases:
        rel, grids, dangling, directed = X2[name]
        for delta, slide in grids:
            rows += three_models(spark, sf_dir, f"x2-{name}-{delta // DAY}d-{slide // HOUR}h", rel, delta, slide, dangling, directed, engine)
    return ms.metric_rows(spark, rows)


X3 = (
    ("handover", 2 * DAY, 12 * HOUR), ("handover", 4 * DAY, 12 * HOUR), ("handover", 10 * DAY, 12 * HOUR), ("handover", 15 * DAY, 12 * HOUR),
    ("succession", 15 * DAY, 10 * DAY), ("succession", 90 * DAY, 10 * DAY), ("succession", 180 * DAY, 10 * DAY), ("succession", 730 * DAY, 10 * DAY),
    ("topic", 4 * DAY, 2 * DAY), ("review", 90 * DAY, 30 * DAY),
)


def run_x3(spark, sf_dir, cases=X3, tols=(1e-3, 1e-6), dangling="uniform", timed=True) -> DataFrame:
    """Warm against full start over window length and tolerance; one chain of windows. Where no clock is read the chains
    of a case run beside each other, since one has fewer tasks than there are slots."""
    rows, logs = [], {}
    for rel, delta, slide in cases:
        e = logs.setdefault(rel, _log(spark, sf_dir, rel) if rel not in logs else None)
        g = _grid(e, delta, slide)
        runs, seen = pin(activity_runs(e, g)), bp.histogram(e, g)

        def chain(x, rel=rel, delta=delta, e=e, g=g, runs=runs, seen=seen):
            tol, start = x
            c = RunConfig(partitioner="static", slots=1, start=start, blocks=4)
            return _timed(f"x3-{rel}-{delta // HOUR}h-{tol:g}", start, {**_params(rel, g, c), "tol": tol}, lambda: rank_windows(e, g, c, runs=runs, seen=seen, tol=tol, max_iter=200, dangling=dangling))

        pairs = [(tol, start) for tol in tols for start in ("full", "warm")]
        with ThreadPoolExecutor(1 if timed else len(pairs)) as pool:
            for found in pool.map(chain, pairs):
                rows += found if timed else [x for x in found if x[3] != "seconds"]
        unpin(runs)
    return ms.metric_rows(spark, rows)


def run_x4(spark, sf_dir, grains=(1, 2, 4, 8, 16, 32, 64, 128, 256), lanes=(1, 16), partitioners=("auto", "simple", "static"), levels=("window",), rel="growth", slide=108 * 60_000_000, windows=None) -> DataFrame:
    """Partitioner, grain, kernel and level on the 256 windows and more that reach the log's end. At the other two levels the
    grain counts vertices of a part. ``windows`` shortens the grid for the relational levels."""
    e = _log(spark, sf_dir, rel)
    g = _grid(e, 10 * DAY, slide)
    g = WindowGrid(0, 10 * DAY, slide * -(-g.count // windows), windows - 1) if windows and windows < g.count else g
    runs, seen = pin(activity_runs(e, g)), bp.histogram(e, g)
    rows = []
    for level in levels:
        for part in partitioners:
            for grain in grains:
                for k in lanes:
                    c = RunConfig(level=level, blocks=6 if lanes != (1,) else 1, partitioner=part, grain=grain, lanes=k)
                    name = f"{level}-{part}-{grain}-{k}"
                    rows += _timed("x4", name, _params(rel, g, c), lambda c=c: rank_windows(e, g, c, runs=runs, seen=seen, **TOL))
                    if level == "window":
                        rows += _pieces("x4", name, _params(rel, g, c), seen, g, c)
    return ms.metric_rows(spark, rows)


def run_x5(spark, sf_dir, ys=(1, 2, 4, 6, 8, 16, 32, 64), rel="growth", slide=12 * HOUR, grid=None, timed=True) -> DataFrame:
    """Number of blocks: time, edges stored, edges visited, memory."""
    e = _log(spark, sf_dir, rel)
    g = grid or _grid(e, 10 * DAY, slide)
    runs, rows = pin(activity_runs(e, g)), []
    for y in ys:
        plan = bp.plan_blocks(g, y)
        stored = bp.block_events(e, g, plan)
        p = {"blocks": str(plan.blocks), "windows": str(g.count)}
        if timed:
            rows += _timed("x5", f"y{y}", p, lambda plan=plan: rank_windows(e, g, RunConfig(partitioner="static", slots=plan.blocks), plan=plan, runs=runs, **TOL))
        per = stored.groupBy("block").agg(F.count("*").alias("e")).collect()  # one row a block
        visits = sum(r.e * len(plan.windows(r.block)) for r in per)
        size = ms.block_memory(stored).agg(F.sum("bytes")).first()[0]
        rows += [("x5", f"y{y}", p, "stored", float(sum(r.e for r in per))), ("x5", f"y{y}", p, "visits_per_sweep", float(visits)), ("x5", f"y{y}", p, "bytes", float(size))]
    return ms.metric_rows(spark, rows)


def _levels(spark, sf_dir, run_id, rel, delta, slide, lanes, levels=("window", "kernel", "nested"), **kernel) -> DataFrame:
    e = _log(spark, sf_dir, rel)
    g = _grid(e, delta, slide)
    seen, rows = bp.histogram(e, g), []
    for level in levels:
        c = RunConfig(level=level, blocks=1 if g.count < 8 else 6, lanes=lanes, grain=1, partitioner="auto")
        rows += _timed(run_id, level, _params(rel, g, c), lambda c=c: rank_windows(e, g, c, seen=seen, **{**TOL, **kernel}))
        if level == "window":
            rows += _pieces(run_id, level, _params(rel, g, c), seen, g, c)
            rows.append((run_id, level, {}, "slack", ms.parallel_slack(g, c.slots)))
    return ms.metric_rows(spark, rows)


def run_x6(spark, sf_dir, lanes=16, **kernel) -> DataFrame:
    """Few windows at every level: 7 of them for 16 lanes, so that each has a lane to itself."""
    return _levels(spark, sf_dir, "x6", "growth", 15 * DAY, 60 * HOUR, lanes, **kernel)


def run_x7(spark, sf_dir, rel="handover", delta=2 * DAY, slide=HOUR, levels=("window", "nested"), **kernel) -> DataFrame:
    """Many windows."""
    return _levels(spark, sf_dir, "x7", rel, delta, slide, 16, levels, **kernel)


#: Configurations that the best is chosen from: the sweep of X4 at window level.
SWEEP = tuple(RunConfig(blocks=y, lanes=k, partitioner=p, grain=n) for y in (1, 8) for k in (1, 16) for p in ("auto", "simple", "static") for n in (2, 64))


def run_x8(spark, sf_dir, rel="growth", delta=10 * DAY, slide=DAY, configs=SWEEP, engine="task", windows=None) -> DataFrame:
    """Every configuration of the sweep, and streaming; ``measures.speedup`` tells the best. ``windows`` ends the grid early."""
    e = _log(spark, sf_dir, rel)
    g = _grid(e, delta, slide)
    g = WindowGrid(0, delta, slide, windows - 1) if windows else g
    runs, seen = pin(activity_runs(e, g)), bp.histogram(e, g)
    rows = _timed("x8", "streaming", _params(rel, g), lambda: streaming_rank(e, g, engine=engine, **TOL))
    for c in configs:
        name = f"{c.level}-{c.partitioner}-{c.lanes}" + ("" if c.blocks == 1 and c.grain == 1 else f"-y{c.blocks}-g{c.grain}")
        rows += _timed("x8", name, _params(rel, g, c), lambda c=c: rank_windows(e, g, c, runs=runs, seen=seen, **TOL))
    return ms.metric_rows(spark, rows)


def run_x9(spark, sf_dir, cases=((10 * DAY, 12 * HOUR), (10 * DAY, DAY), (15 * DAY, DAY), (15 * DAY, 2 * DAY)), rel="growth", configs=SWEEP[::3], levels=("window",)) -> DataFrame:
    """The suggested configuration against the best of the sweep; ``measures.regret`` gives the ratio."""
    e, rows = _log(spark, sf_dir, rel), []
    for delta, slide in cases:
        g, run_id = _grid(e, delta, slide), f"x9-{delta // DAY}d-{slide // HOUR}h"
        runs, seen = pin(activity_runs(e, g)), bp.histogram(e, g)
        c = suggest_config(e, g, 8, seen)
        rows += _timed(run_id, "suggested", _params(rel, g, c), lambda c=c, g=g, r=runs, s=seen: rank_windows(e, g, c if c.level in levels else RunConfig(**{**asdict(c), "level": levels[0]}), runs=r, seen=s, **TOL))
        for c in configs:
            rows += _timed(run_id, f"y{c.blocks}-{c.partitioner}-{c.lanes}-g{c.grain}", _params(rel, g, c), lambda c=c, g=g, r=runs, s=seen: rank_windows(e, g, c, runs=r, seen=s, **TOL))
    return ms.metric_rows(spark, rows)


def run_x10(spark, sf_dir, lanes=(1, 4, 8, 16), rel="growth", slide=6 * HOUR, timed=True) -> DataFrame:
    """Lane count: time and iterations."""
    e = _log(spark, sf_dir, rel)
    g = _grid(e, 10 * DAY, slide)
    runs, seen, rows = pin(activity_runs(e, g)), bp.histogram(e, g), []
    for k in lanes:
        c = RunConfig(lanes=k, partitioner="static", slots=1)
        found = _timed("x10", f"lanes{k}", _params(rel, g, c), lambda c=c: rank_windows(e, g, c, runs=runs, seen=seen, **TOL))
        rows += [x for x in found if timed or x[3] != "seconds"] + _pieces("x10", f"lanes{k}", _params(rel, g, c), seen, g, c)
    return ms.metric_rows(spark, rows)


#: Stand-ins of the seven logs: relation, window lengths in days, slides in hours.
GRIDS = {
    "citations": [("succession", (10, 15, 90, 180, 730, 1460), (12, 24, 48))],
    "answers": [("growth", (10, 15), (12, 24)), ("succession", (90, 180, 730), (24,))],
    "questions": [("succession", (90, 180), (24,))],
    "videos": [("succession", (60, 90), (24,))],
    "ratings": [("review", (60, 90), (24,))],
    "mail": [("burst", (2, 4), (12, 48))],
    "talk": [("growth", (10, 15), (12, 24, 48, 96)), ("succession", (90, 180), (24,))],
}


def grid_for(name: str) -> list[tuple[str, int, int]]:
    """(relation, delta, slide) of every setting of a log's stand-in."""
    return [(rel, d * DAY, s * HOUR) for rel, ds, ss in GRIDS[name] for d in ds for s in ss]


def run_x11(spark, sf_dir, logs=tuple(GRIDS)) -> DataFrame:
    """Every setting of every log, all windows, with the suggested configuration at the level it suggests."""
    rows = []
    for name in logs:
        for rel, delta, slide in grid_for(name):
            e = _log(spark, sf_dir, rel)
            g = _grid(e, delta, slide)
            seen = bp.histogram(e, g)
            c = suggest_config(e, g, 8, seen)
            rows += _timed(f"x11-{name}", f"{rel}-{delta // DAY}d-{slide // HOUR}h", _params(rel, g, c), lambda c=c, g=g, e=e, s=seen: rank_windows(e, g, c, seen=s, **TOL))
    return ms.metric_rows(spark, rows)


def frontier_work(spark, sf_dir, rel="handover", delta=10 * DAY, slide=2 * DAY) -> DataFrame:
    """(win, edges, changed share of work): edges that the affected-set update touches, and full steps with and without it."""
    e = _log(spark, sf_dir, rel)
    g = _grid(e, delta, slide)
    plain, own = [], []
    streaming_rank(e, g, engine="task", log=plain, **TOL)
    streaming_rank(e, g, engine="task", update="frontier", log=own, **TOL)
    rows = [(a["win"], a["edges"], a["touched"], a["rounds"], a["full_steps"], b["full_steps"]) for a, b in zip(own, plain, strict=True)]
    return spark.createDataFrame(rows, "win int, edges long, touched long, rounds int, full_steps int, plain_steps int")
