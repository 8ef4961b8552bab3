from chronorank import workloads as wl
from chronorank.functions import measures as ms
from chronorank.plans.levels import RunConfig


def table(df):
    return {(r.method, r.metric): r.value for r in df.collect()}


def test_distribution(spark, sf):
    x = table(wl.run_x1(spark, sf))
    assert x["burst", "max_over_mean"] > 2 > x["handover", "max_over_mean"] and x["growth", "buckets"] == 30


def test_blocks_trade_traversal_for_memory(spark, sf):
    x = table(wl.run_x5(spark, sf, ys=(1, 4, 16)))
    assert x["y1", "visits_per_sweep"] > x["y4", "visits_per_sweep"] > x["y16", "visits_per_sweep"]
    assert x["y1", "bytes"] < x["y4", "bytes"] < x["y16", "bytes"]


def test_warm_start_saves_iterations(spark, sf):
    from chronorank.sources.relations import DAY

    x = wl.run_x3(spark, sf, cases=(("topic", 4 * DAY, 2 * DAY),), tols=(1e-6,), dangling="uniform")
    assert ms.init_gain(x).where("metric = 'iterations'").first().gain > 1  # 1.2 at this scale


def test_lanes_and_levels(spark, sf):
    x = table(wl.run_x10(spark, sf, lanes=(1, 8)))
    assert x["lanes1", "iterations"] <= x["lanes8", "iterations"]  # every lane begins cold
    y = table(wl.run_x4(spark, sf, grains=(4, 64), lanes=(1,), partitioners=("simple",), windows=64))
    assert {m for m, _ in y} == {"window-simple-4-1", "window-simple-64-1"}  # at this scale the grain moves iterations by one


def test_models_and_best(spark, sf):
    from chronorank.sources.relations import DAY

    x = wl.run_x8(spark, sf, windows=2, configs=[RunConfig(lanes=2)])
    assert {r.method for r in ms.speedup(x, "streaming").collect()} == {"streaming", "window-auto-2"}
    assert all(r.speedup > 1 for r in ms.speedup(x, "streaming").where("method <> 'streaming'").collect())
    assert wl.grid_for("mail")[0] == ("burst", 2 * DAY, DAY // 2)
