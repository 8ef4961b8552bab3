"""The published behaviour, in counts that no clock changes: which setting wins, and how counts move with parameters."""

from chronorank import workloads as wl
from chronorank.functions import measures as ms
from chronorank.plans.levels import RunConfig
from chronorank.sources.relations import DAY, HOUR


def table(df):
    return {(r.run_id, r.method, r.metric): r.value for r in df.collect()}


def test_warm_starts_save_more_on_longer_windows(spark, sf):
    """Gain in iterations by window length, on the relation whose slow mode persists."""
    cases = tuple(("topic", d * DAY, 2 * DAY) for d in (4, 8, 16))
    x = wl.run_x3(spark, sf, cases=cases, tols=(1e-6,), dangling="uniform", timed=False)
    gain = {r.run_id: r.gain for r in ms.init_gain(x).collect()}
    by = [gain[f"x3-topic-{24 * d}h-1e-06"] for d in (4, 8, 16)]
    assert all(g > 1 for g in by) and by[-1] >= by[0]


def test_grain_trades_cold_starts_for_pieces(spark, sf):
    x = table(wl.run_x4(spark, sf, grains=(1, 16, 256), lanes=(1, 16), partitioners=("auto", "simple", "static")))
    of = lambda p, g, k, m: x["x4", f"window-{p}-{g}-{k}", m]
    cold = [of("simple", g, 1, "cold") for g in (1, 16, 256)]
    assert cold[0] > cold[1] > cold[2] and of("simple", 1, 1, "iterations") >= of("simple", 256, 1, "iterations")
    assert of("simple", 256, 1, "pieces") == 6  # one a block: starved
    # The log grows, so equal pieces are not equal work, and only the partitioner that weighs them evens it out.
    assert of("static", 1, 1, "imbalance") > of("auto", 1, 1, "imbalance")
    for p in ("auto", "simple", "static"):
        assert of(p, 1, 16, "cold") <= 6 * 16


def test_few_windows_starve_window_level(spark, sf):
    x = table(wl.run_x6(spark, sf, levels=("window",)))
    assert x["x6", "window", "slack"] < 1 and x["x6", "window", "pieces"] <= 7


def test_models_agree_and_warm_chains_need_no_more_steps(spark, sf):
    x = table(wl.run_x2(spark, sf, ("talk",)))
    for run in {k[0] for k in x}:
        assert all(x[run, m, "max_diff"] == 1 for m in ("streaming", "untuned", "advised"))
        assert x[run, "untuned", "iterations"] <= x[run, "offline", "iterations"]


def test_best_and_advised(spark, sf):
    sweep = (RunConfig(lanes=1, partitioner="static", slots=1), RunConfig(blocks=4, lanes=4))
    best = wl.run_x8(spark, sf, slide=5 * DAY, configs=sweep)
    s = {r.method: r.speedup for r in ms.speedup(best, "streaming").collect()}
    assert max(v for k, v in s.items() if k != "streaming") > 3
    r = ms.regret(wl.run_x9(spark, sf, cases=((10 * DAY, 12 * HOUR),), configs=sweep), "suggested", "iterations").first()
    assert 1 <= r.regret < 1.1


def test_lanes_cost_cold_starts(spark, sf):
    x = table(wl.run_x10(spark, sf, lanes=(1, 8, 16), timed=False))
    assert [x["x10", f"lanes{k}", "cold"] for k in (1, 8, 16)] == [1, 8, 16]
    assert x["x10", "lanes1", "iterations"] <= x["x10", "lanes16", "iterations"]


def test_every_published_setting_has_a_grid():
    grids = {name: wl.grid_for(name) for name in wl.GRIDS}
    assert len(grids) == 7 and all(d > 0 and s > 0 for g in grids.values() for _, d, s in g)
    assert {d // DAY for _, d, _ in grids["citations"]} == {10, 15, 90, 180, 730, 1460}
    assert {s // HOUR for _, _, s in grids["talk"]} == {12, 24, 48, 96}


def test_affected_set_work_is_counted(spark, sf):
    rows = wl.frontier_work(spark, sf, rel="topic", delta=10 * DAY, slide=10 * DAY).collect()
    assert [r.win for r in rows] == list(range(len(rows))) and all(r.full_steps <= r.plain_steps + 1 for r in rows[1:])


def test_schedule_and_explicit_windows_follow_the_log(spark, sf):
    """Both queries read lineitem: windows and counts are those of its rows, and Spark scans it."""
    from chronorank import queries as q
    from chronorank.sources.relations import succession

    log = [(r.src, r.dst, r.ts) for r in succession(spark, sf).collect()]
    lanes, explicit = q.Q["lane_schedule"](spark, sf), q.Q["example_windows"](spark, sf)
    assert all("lineitem.parquet" in "".join(x.inputFiles()) for x in (lanes, explicit))
    want = {w: sum(a <= t <= b for _, _, t in log) for w in range(80) for a, b in [q.E80.bounds(w)]}
    assert {(r.batch, r.lane, r.win, r.events) for r in lanes.collect()} == {(w % 10, w // 10, w, n) for w, n in want.items() if n}
    edges = [{(s, d) for s, d, t in log if a <= t <= b} for a, b in q.EXPLICIT]
    assert {(r.win, r.edges, r.vertices) for r in explicit.collect()} == {(i, len(e), len({v for p in e for v in p})) for i, e in enumerate(edges)}


def test_counted_ranks_are_not_stored(spark, sf, monkeypatch):
    """An experiment that reports counts stores a row a window, not the ranks."""
    stored, plain = [], wl.pin
    monkeypatch.setattr(wl, "pin", lambda df: stored.append(df.columns) or plain(df))
    x = {(r.method, r.metric): r.value for r in wl.run_x3(spark, sf, cases=(("topic", 16 * DAY, 8 * DAY),), tols=(1e-3,), timed=False).collect()}
    assert x["full", "iterations"] >= x["warm", "iterations"] > 0 and not [c for c in stored if "rank" in c]
