"""What keeps plans small: placement, cold starts, exchanges, hubs, memory, recovery."""

import numpy as np
import pytest

from chronorank.functions import measures as ms
from chronorank.operators import kernel_block as kb
from chronorank.operators import kernel_rel as kr
from chronorank.operators import temporal as tp
from chronorank.operators.grid import WindowGrid
from chronorank.operators.kernel_block import degree_block, exact_ranks, rank_block, rank_chunks
from chronorank.plans import blocks as bp
from chronorank.plans.baselines import offline_rank, settle, streaming_rank
from chronorank.plans.levels import RunConfig, parts_of, rank_windows, suggest_config
from chronorank.sources import tables as tb
from chronorank.sources.relations import DAY, HOUR, handover
from chronorank.streaming import live

GRID = WindowGrid(0, 10 * DAY, 12 * HOUR, 40)


@pytest.mark.parametrize("lanes", [1, 4, 10])
@pytest.mark.parametrize("part", ["auto", "simple", "static"])
def test_cold_starts_are_at_most_the_lanes_of_a_block(lanes, part):
    weights = [100 + 7 * w for w in range(GRID.count)]
    for y in (1, 3, 6):
        plan = bp.plan_blocks(GRID, y)
        pieces = bp.chunks(plan, part, 8, 2, weights, lanes)
        assert sorted(w for _, a, b in pieces for w in range(a, b + 1)) == list(range(GRID.count))
        if lanes > 1:
            for b in range(plan.blocks):
                assert sum(p.lanes for p in pieces if p.block == b) <= lanes


def test_a_piece_is_a_partition_and_the_heaviest_come_first(spark, sf):
    e = handover(spark, sf)
    seen = bp.histogram(e, GRID)
    plan = bp.plan_blocks(GRID, 6)
    pieces = bp.chunks(plan, "auto", 8, 2, seen.alive)
    work = [sum(seen.alive[p.first : p.last + 1]) for p in pieces]
    assert work == sorted(work, reverse=True)
    blocks = bp.materialize_blocks(tp.activity_runs(e, GRID), plan)
    where = {}

    def noting(src, dst, lo, hi, windows, **_):
        from pyspark import TaskContext

        return [(w, np.array([TaskContext.get().partitionId()]), np.array([1.0]), 1) for w in windows]

    for r in rank_chunks(blocks, pieces, noting).collect():
        where.setdefault(r.v, set()).add(r.win)
    assert where == {i: set(range(p.first, p.last + 1)) for i, p in enumerate(pieces)}


def test_advice_keeps_warm_starts():
    class Log:
        alive = [50] * 267

    c = suggest_config(None, WindowGrid(0, 10 * DAY, 108 * 60_000_000, 266), 8, Log)
    pieces = bp.chunks(bp.plan_blocks(WindowGrid(0, 1, 1, 266), c.blocks), c.partitioner, c.slots, c.grain, Log.alive, c.lanes)
    assert c.level == "window" and sum(p.lanes for p in pieces) <= c.blocks * c.lanes <= 267 / 8


def test_memory_bounds_pieces():
    h = bp.Histogram(tuple([1000] * 41), tuple([1000] * 41))
    span = h.spans()
    limit = 2_000_000
    fits = lambda a, z, k: bp.piece_bytes(span(a, z), z - a + 1, k) <= limit
    for lanes in (1, 8):
        pieces = bp.chunks(bp.plan_blocks(GRID, 1), "static", 1, 1, h.alive, lanes, fits)
        assert sorted(w for _, a, b in pieces for w in range(a, b + 1)) == list(range(41)) and len(pieces) > 1
        assert all(fits(p.first, p.last, p.lanes) or p.first == p.last for p in pieces)
    worst = lambda y: max(span(w[0], w[-1]) for w in map(bp.plan_blocks(GRID, y).windows, range(y)))
    for budget in (100_000, 500_000, 3_000_000):
        y = bp.blocks_for_memory(h, GRID, budget)
        assert y == GRID.count or 64 * worst(y) <= budget
        assert y == 1 or 64 * worst(y - 1) > budget


def _one_step(spark, sf, **options):
    runs = tp.activity_runs(handover(spark, sf), GRID)
    blocks = tb.pin(bp.materialize_blocks(runs, bp.plan_blocks(GRID, 2)))
    lanes = [(0, [0, 5]), (1, [21, 30])]
    light, hubbed, state, _, used = kr._prepare(blocks, lanes, range(2), 4, "drop", "active", None, options.get("hub_edges", kr.HUB_EDGES))
    return blocks, lanes, light, hubbed, state


def test_a_step_has_one_exchange(spark, sf):
    with kr._parts(spark, 4):
        _, _, light, hubbed, state = _one_step(spark, sf)
        state = tb.pin_buckets(state, 4, "block", "v")
        light.count()
        x = kr.contributions(state, light, hubbed, range(2))
        x.collect()
        plan = x._jdf.queryExecution().executedPlan().toString().split("InMemoryRelation")[0].split("Initial Plan")[0]
        assert plan.count("Exchange hashpartitioning") + plan.count("Exchange rangepartitioning") == 1
        tb.drop_buckets(state)


def test_hubs_change_nothing(spark, sf):
    e, g = handover(spark, sf), WindowGrid(0, 10 * DAY, 10 * DAY, 1)
    c = RunConfig(level="nested", blocks=1, lanes=2)
    a = rank_windows(e, g, c, tol=None, max_iter=3)
    for dangling in ("drop", "uniform"):
        a, b = (rank_windows(e, g, c, tol=None, max_iter=3, dangling=dangling, hub_edges=n) for n in (10**6, 1))
        assert all(r.max_diff < 1e-12 and r.one_sided == 0 for r in ms.agreement(a, b).collect())


def test_parts_follow_grain_and_partitioner(spark):
    blocks = spark.createDataFrame([(0, v, v + 1, 0, 0) for v in range(100)], "block int, src long, dst long, win_lo int, win_hi int")
    of = lambda p, g: parts_of(blocks, RunConfig(level="nested", partitioner=p, grain=g, slots=4))
    assert of("static", 1) == 4 and of("simple", 1) == 32 and of("simple", 1000) == 1 and of("auto", 1) == 12 and 1 <= of("auto", 50) <= 3


def test_settings_that_cannot_hold_are_refused():
    for bad in ({"level": "window", "carry_across_blocks": True}, {"level": "nested", "carry_across_blocks": True}, {"partitioner": "best"}, {"visit": "sideways"}):
        with pytest.raises(ValueError):
            RunConfig(**bad)


def test_push_pull_and_backward_agree():
    rng = np.random.default_rng(1)
    src, dst, lo = rng.integers(0, 30, 200), rng.integers(0, 30, 200), rng.integers(0, 9, 200)
    rows = {(a, b): c for a, b, c in zip(src.tolist(), dst.tolist(), lo.tolist(), strict=True)}
    src, dst, lo = (np.array(x) for x in zip(*((a, b, c) for (a, b), c in rows.items()), strict=True))
    runs = [{w: dict(zip(v.tolist(), r.tolist(), strict=True)) for w, v, r, _ in rank_block(src, dst, lo, lo + 2, range(10), lanes=3, tol=1e-13, max_iter=500, **k)} for k in ({}, {"orient": "push"}, {"visit": "backward"})]
    for other in runs[1:]:
        assert all(abs(runs[0][w][v] - other[w][v]) < 1e-11 for w in runs[0] for v in runs[0][w])
    assert all(abs(sum(x) - 1) < 1e-12 for w, v, x, _ in degree_block(src, dst, lo, lo + 2, range(10), lanes=2) if len(v))


def test_affected_set_touches_only_what_changed(spark):
    # Two halves that no edge connects: only the first changes.
    old = [(a, (a + 1) % 20) for a in range(20)] + [(100 + a, 100 + (a + 1) % 20) for a in range(20)]
    new = [x for x in old if x != (3, 4)] + [(3, 9)]
    before, after = (spark.createDataFrame(x, "src long, dst long") for x in (old, new))
    start = spark.createDataFrame([(v, 1 / 40) for v in [*range(20), *range(100, 120)]], "v long, rank double")
    x, work = settle(start, before, after, tol=0.02)
    got = {r.v: r["rank"] for r in x.collect()}
    assert all(got[v] == 1 / 40 for v in range(100, 120)) and 0 < work["touched"] < 20 * work["rounds"]
    vs, want = exact_ranks(*zip(*new, strict=True))
    assert all(abs(got[a] - b) < 2e-3 for a, b in zip(vs, want, strict=True))  # vertex 4 has lost its only in-edge


def test_engines_of_the_baselines_agree(spark, sf):
    e, g, log = handover(spark, sf), WindowGrid(0, 10 * DAY, 10 * DAY, 1), []
    a = offline_rank(e, g, engine="task", tol=1e-9, max_iter=200)
    for b in (streaming_rank(e, g, engine="task", tol=1e-9, max_iter=200), streaming_rank(e, g, engine="task", update="frontier", log=log, tol=1e-9, max_iter=200)):
        assert all(x.max_diff < 1e-7 and x.one_sided == 0 for x in ms.agreement(a, b).collect())
    assert [x["win"] for x in log] == [0, 1] and log[1]["touched"] > 0


def test_tables_of_steps_go(spark, sf):
    import os

    e = handover(spark, sf)
    blocks = tb.pin(bp.materialize_blocks(tp.activity_runs(e, GRID), bp.plan_blocks(GRID, 1)))
    top = f"{tb.shared_dir(spark)}/pinned".removeprefix("file://")
    before = set(os.listdir(top))
    kr.rank_lanes(blocks, [(0, [0])], tol=1e-4)
    assert len(set(os.listdir(top)) - before) == 1 and not [t for t in spark.catalog.listTables() if t.name.startswith("pinned_")]
    blocks.unpersist()


def test_live_ranker_goes_on_after_a_restart(spark, sf, tmp_path):
    g = WindowGrid(0, 10 * DAY, 5 * DAY, 3)
    e = handover(spark, sf)
    for i in range(6):
        e.where(f"ts div {5 * DAY} = {i}").coalesce(1).write.mode("append").parquet(str(tmp_path / f"part{i}"))
    log = tmp_path / "log"
    run = lambda end: live.live_rank(live.replay(spark, str(log)), g, str(tmp_path / "ranks"), str(tmp_path / "cp"), finish=end, tol=1e-9, max_iter=200)
    import shutil

    log.mkdir()
    seen = []
    for i in range(6):
        for f in (tmp_path / f"part{i}").glob("*.parquet"):
            shutil.copy(f, log / f"{i}-{f.name}")
        if i in (2, 3, 5):
            seen.append(run(i == 5).next)  # each time a new ranker, from the state under the checkpoint
    assert 0 < seen[0] < seen[1] < seen[2] == 4
    got, want = spark.read.parquet(str(tmp_path / "ranks")), rank_windows(e, g, RunConfig(start="full"), tol=1e-9, max_iter=200)
    assert all(x.max_diff < 1e-7 and x.one_sided == 0 for x in ms.agreement(want, got).collect())


def test_a_repeated_epoch_begins_before_itself(spark, tmp_path):
    g = WindowGrid(0, 10, 10, 1)
    batch = tb.inline_events(spark, [(1, 2, 1), (2, 1, 5), (1, 3, 25)])
    ranker = live.LiveRanker(spark, g, str(tmp_path / "ranks"), str(tmp_path / "state"), tol=1e-9)
    ranker(tb.inline_events(spark, [(5, 6, 0)]), 0)
    ranker(batch, 1)
    ranker(batch, 1)
    assert ranker.next == 2 and ranker.live.count() == 4 and ranker.late == 0  # one and three events, none twice
    assert {r.v for r in spark.read.parquet(str(tmp_path / "ranks")).where("win = 0").collect()} == {1, 2, 5, 6}


def test_stores_of_blocks(spark, sf, tmp_path):
    b = bp.materialize_blocks(tp.activity_runs(handover(spark, sf), GRID), bp.plan_blocks(GRID, 4))
    tb.write_blocks(b, str(tmp_path / "b"))
    two = tb.read_blocks(spark, str(tmp_path / "b"), [1, 3])
    assert two.count() == b.where("block in (1, 3)").count()
    assert "PartitionFilters: [block" in two._jdf.queryExecution().executedPlan().toString()
    for fmt in ("json", "orc", "csv"):
        handover(spark, sf).write.format(fmt).save(str(tmp_path / fmt))
        assert tb.read_events(spark, str(tmp_path / fmt), fmt).count() == handover(spark, sf).count()


def test_joins_of_streams(spark, tmp_path):
    o = [(1, 10, 500_000), (2, 20, 5_000_000)]  # a first event at 0 would be late
    x = [(1, 7, 1_000_000), (1, 8, 90_000_000), (2, 9, 6_000_000)]
    for name, rows, spec in (("o", o, "key long, v long, us long"), ("x", x, "key long, u long, us long")):
        spark.createDataFrame(rows, spec).coalesce(1).write.parquet(str(tmp_path / name))
    read = lambda name, spec: spark.readStream.schema(spec).parquet(str(tmp_path / name))
    from pyspark.sql import functions as F

    orders = read("o", "key long, v long, us long").select("key", "v", F.timestamp_micros("us").alias("at"))
    lines = read("x", "key long, u long, us long").select("key", "u", F.timestamp_micros("us").alias("at2"))
    facts = spark.createDataFrame([(1, "a")], "key long, name string")
    for name, df in (("trades", live.shipped(orders, lines, 10_000_000)), ("named", live.enriched(orders, facts, "key"))):
        df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    assert sorted(map(tuple, spark.table("trades").collect())) == [(10, 7, 1_000_000), (20, 9, 6_000_000)]
    assert {r.key: r.name for r in spark.table("named").collect()} == {1: "a", 2: None}


def test_run_metrics(spark, sf):
    handover(spark, sf).groupBy("src").count().collect()
    m = ms.run_metrics(spark)
    assert m["tasks"] > 0 and m["shuffle_written"] > 0 and ms.parallel_slack(WindowGrid(0, 1, 1, 5), 48) == 0.125


@pytest.mark.parametrize("lanes", [1, 4])
def test_a_step_walks_only_edges_that_are_alive(monkeypatch, lanes):
    """Edges and vertices of the piece's other windows cost a window nothing but the choice of its own."""
    from chronorank.operators import kernel_block as kb

    rng = np.random.default_rng(5)
    src, dst, lo = rng.integers(0, 4000, 3000), rng.integers(0, 4000, 3000), rng.integers(0, 40, 3000)
    walked, plain = [], kb._Edges.spread

    def noting(self, sends, mask, at):
        walked.append((len(self.d), len(self.vs), int(mask.any(axis=1).sum())))
        return plain(self, sends, mask, at)

    monkeypatch.setattr(kb._Edges, "spread", noting)
    got = rank_block(src, dst, lo, lo, range(40), lanes=lanes, tol=1e-9)
    assert walked and all(edges == alive and vertices <= 2 * alive for edges, vertices, alive in walked)
    for w, v, r, _ in got:
        vs, want = exact_ranks(src[lo == w].tolist(), dst[lo == w].tolist())
        assert v.tolist() == vs and np.allclose(r, want, atol=1e-7)


def test_edges_travel_packed(spark):
    """A piece's task reads a few rows of many edges each, whatever the number of edges; none is lost."""
    rows = spark.range(0, 40_000, 1, 4).selectExpr("cast(id % 3 as int) chunk", "id src", "-id dst", "cast(id % 5 as int) win_lo", "cast(id % 5 + 1 as int) win_hi")
    packed, names = kb.dealt(rows, 3), rows.columns
    assert packed.rdd.getNumPartitions() == 3 and packed.count() == 3 * 4

    def back(batches):
        import pyarrow as pa

        chunk, cols = kb.unpacked(batches)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(cols[0]), chunk, np.int32)), *map(pa.array, cols)], names)

    assert sorted(map(tuple, packed.mapInArrow(back, rows.schema).collect())) == sorted(map(tuple, rows.collect()))


def test_lanes_that_share_little_hold_one_window_at_a_time():
    """Ranks leave the kernel as soon as they are known, and halves of the windows choose from fewer and fewer edges."""
    rng = np.random.default_rng(6)
    src, dst, lo = rng.integers(0, 900, 6000), rng.integers(0, 900, 6000), rng.integers(0, 64, 6000)
    passed, window = [], kb._Edges.window

    def noting(self, w, every):
        passed.append(len(self.s))
        return window(self, w, every)

    with pytest.MonkeyPatch.context() as m:
        m.setattr(kb._Edges, "window", noting)
        found = kb.rank_each(src, dst, lo, lo, range(64), lanes=4)
        next(found)
        assert len(passed) == 1
        rest = list(found)
    assert len(rest) == 63 and max(passed) < 6000 / 16


def test_ids_are_numbered_alike_near_and_far():
    rng = np.random.default_rng(7)
    for scale in (1, 10**12):
        src, dst = scale * rng.integers(-50, 50, 300), scale * rng.integers(-50, 50, 300)
        vs, s, d = kb._numbered(src, dst)
        assert vs.tolist() == sorted({*src.tolist(), *dst.tolist()}) and (vs[s] == src).all() and (vs[d] == dst).all()
    assert kb._order(np.array([2, 0, 2, 1], np.int32)).tolist() == [1, 3, 0, 2]


def test_offline_windows_run_abreast_and_slides_come_ahead(spark, sf, monkeypatch):
    from threading import Barrier

    from chronorank.plans import baselines as bl

    e, g, meet, plain = tb.pin(handover(spark, sf)), WindowGrid(0, 10 * DAY, 10 * DAY, 1), Barrier(2, timeout=60), bl._rank_one
    want = offline_rank(e, g, engine="task", tol=1e-9, max_iter=200)

    def both(*a):
        meet.wait()  # breaks where windows wait for each other
        return plain(*a)

    monkeypatch.setattr(bl, "_rank_one", both)
    got = offline_rank(e, g, engine="task", tol=1e-9, max_iter=200)
    assert all(x.max_diff < 1e-12 and x.one_sided == 0 for x in ms.agreement(want, got).collect())
