from chronorank.functions import measures as ms
from chronorank.operators.grid import WindowGrid
from chronorank.plans.levels import RunConfig, rank_windows
from chronorank.sources import tables as tb
from chronorank.sources.relations import DAY, handover
from chronorank.streaming import live


def test_live_ranks_equal_retrospective(spark, sf, tmp_path):
    g = WindowGrid(0, 10 * DAY, 10 * DAY, 1)
    e = handover(spark, sf)
    for i in range(3):
        part = e.where(f"ts div {10 * DAY} = {i}").coalesce(1)
        part.write.mode("append").parquet(str(tmp_path / "log"))
    r = live.live_rank(live.replay(spark, str(tmp_path / "log")), g, str(tmp_path / "ranks"), str(tmp_path / "cp"), tol=1e-9)
    assert r.next == 2 and r.late == 0
    got = spark.read.parquet(str(tmp_path / "ranks"))
    want = rank_windows(e, g, RunConfig(start="full"), tol=1e-9, max_iter=200)
    assert all(x.max_diff < 1e-7 and x.one_sided == 0 for x in ms.agreement(want, got).collect())


def _drain(spark, df, name):
    q = df.writeStream.format("memory").queryName(name).outputMode("complete" if name == "counts" else "append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).collect()


def test_live_counts_close_both_ends(spark, tmp_path):
    rows = [(1, 2, t) for t in (0, 10, 11, 20)]
    tb.inline_events(spark, rows).coalesce(1).write.parquet(str(tmp_path / "log"))
    s = live.as_timestamps(live.replay(spark, str(tmp_path / "log")))
    got = {r.t_lo: r.n for r in _drain(spark, live.live_counts(s, 10, 10), "counts") if r.t_lo >= 0}
    assert got[0] == 2 and got[10] == 3 and got[20] == 1


def test_sessions_and_duplicates(spark, tmp_path):
    rows = [(1, 2, 1000), (1, 2, 1005), (1, 2, 1005), (1, 2, 1040), (9, 9, 100_000_000)]  # a first event at 0 would be late
    tb.inline_events(spark, rows).coalesce(1).write.parquet(str(tmp_path / "log"))
    s = live.as_timestamps(live.replay(spark, str(tmp_path / "log")))
    assert sorted((r.src, r.t_lo, r.n) for r in _drain(spark, live.live_sessions(s, 10), "sessions")) == [(1, 1000, 3), (1, 1040, 1)]
    assert len(_drain(spark, live.deduplicated(s), "deduplicated")) == 4


def test_stores(spark, tmp_path):
    e = tb.inline_events(spark, [(1, 2, t) for t in range(0, 100, 7)])
    tb.write_event_store(e, str(tmp_path / "store"), 10)
    cut = tb.read_event_slice(spark, str(tmp_path / "store"), 10, 14, 35)
    assert sorted(r.ts for r in cut.collect()) == [14, 21, 28, 35]
    assert "PartitionFilters: [isnotnull(bucket" in cut._jdf.queryExecution().executedPlan().toString()
    (tmp_path / "edges.txt").write_text("# log\n1\t2\t3\n4\t5\t6\n")
    assert [tuple(r) for r in tb.read_edge_list(spark, str(tmp_path / "edges.txt")).collect()] == [(1, 2, 3), (4, 5, 6)]
    ranks = spark.createDataFrame([(0, 1, 0.5, 3), (1, 1, 0.6, 3)], "win int, v long, rank double, iterations int")
    for _ in range(2):
        tb.write_ranks(ranks, str(tmp_path / "ranks"))
    assert spark.read.parquet(str(tmp_path / "ranks")).count() == 2
