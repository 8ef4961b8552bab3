import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from chronorank.functions import measures as ms
from chronorank.functions import udfs
from chronorank.operators import temporal as tp
from chronorank.operators.grid import WindowGrid, assign_windows, grid_from_events, grid_from_pairs
from chronorank.operators.kernel_block import exact_ranks, rank_block
from chronorank.operators.kernel_rel import pagerank
from chronorank.operators.starts import uniform_start, warm_start
from chronorank.plans import blocks as bp
from chronorank.plans.baselines import offline_rank, streaming_rank
from chronorank.plans.levels import RunConfig, rank_windows, suggest_config
from chronorank.sources.relations import DAY, EXAMPLE, EXAMPLE_WINDOWS, handover
from chronorank.sources.tables import inline_events

GOLDEN = {  # fixed values: ranks of the worked example, six digits
    (0, "drop"): {1: 0.025000, 2: 0.046250, 3: 0.044656, 4: 0.044656, 5: 0.062958, 6: 0.116472},
    (0, "uniform"): {1: 0.073531, 2: 0.136033, 3: 0.131345, 4: 0.131345, 5: 0.185174, 6: 0.342572},
    (1, "drop"): {2: 0.025000, 3: 0.032083, 4: 0.032083, 5: 0.025000, 6: 0.049260, 7: 0.098215},
    (1, "uniform"): {2: 0.095550, 3: 0.122623, 4: 0.122623, 5: 0.095550, 6: 0.188274, 7: 0.375379},
    (2, "drop"): {1: 0.021429, 2: 0.030536, 3: 0.037025, 4: 0.027917, 5: 0.059388, 6: 0.046669, 7: 0.116556},
    (2, "uniform"): {1: 0.063115, 2: 0.089938, 3: 0.109050, 4: 0.082226, 5: 0.174919, 6: 0.137455, 7: 0.343296},
}
EQ4 = {1: {2: 0.122358, 3: 0.118141, 4: 0.118141, 5: 0.166559, 6: 0.308134, 7: 0.166667}, 2: {1: 0.142857, 2: 0.081900, 3: 0.105105, 4: 0.105105, 5: 0.081900, 6: 0.161378, 7: 0.321754}}
CALENDAR = grid_from_pairs(EXAMPLE_WINDOWS)


def brute_ranges(ts, grid):
    return [i for i in range(grid.count) if grid.bounds(i)[0] <= ts <= grid.bounds(i)[1]]


def members(df):
    return {(r.win, r.v): r["rank"] for r in df.collect()}


@pytest.fixture(scope="module")
def example(spark):
    return inline_events(spark, EXAMPLE)


def test_example_windows(example):
    runs = tp.activity_runs(example, CALENDAR)
    edges = {w: {(r.src, r.dst) for r in tp.window_edges(runs).where(f"win = {w}").collect()} for w in range(3)}
    assert [len(edges[w]) for w in range(3)] == [6, 8, 11]
    for w, (a, b) in enumerate(EXAMPLE_WINDOWS):
        assert edges[w] == {(s, d) for s, d, t in EXAMPLE if a <= t <= b}
    assert {r.v for r in tp.window_vertices(tp.window_edges(runs)).where("win = 0").collect()} == {1, 2, 3, 4, 5, 6}


@pytest.mark.parametrize("dangling", ["drop", "uniform"])
@pytest.mark.parametrize("config", [RunConfig(), RunConfig(level="nested", lanes=3), RunConfig(level="kernel", blocks=2)])
def test_golden_ranks(example, dangling, config):
    got = members(rank_windows(example, CALENDAR, config, tol=1e-12, max_iter=300, dangling=dangling))
    for w in range(3):
        for v, r in GOLDEN[w, dangling].items():
            assert abs(got[w, v] - r) < 1e-6
    assert len(got) == 19


def test_golden_warm_vectors(spark, example):
    ranks = rank_windows(example, CALENDAR, RunConfig(start="full"), tol=1e-12, max_iter=300)
    start = members(warm_start(tp.window_vertices(tp.window_edges(tp.activity_runs(example, CALENDAR))), ranks).where("win > 0"))
    for w, want in EQ4.items():
        assert all(abs(start[w, v] - r) < 1e-6 for v, r in want.items())
        assert abs(sum(r for (x, _), r in start.items() if x == w) - 1) < 1e-12


@pytest.mark.parametrize("dangling", ["drop", "uniform", "self"])
def test_kernels_equal_the_linear_system(spark, dangling):
    rng = np.random.default_rng(4)
    pairs = sorted({(int(a), int(b)) for a, b in rng.integers(0, 25, (60, 2))})
    vs, want = exact_ranks(*zip(*pairs, strict=True), dangling=dangling)
    src, dst = (np.array(x) for x in zip(*pairs, strict=True))
    _, v, r, _ = rank_block(src, dst, np.zeros(len(src)), np.zeros(len(src)), [0], tol=1e-13, max_iter=500, dangling=dangling)[0]
    assert v.tolist() == vs and np.allclose(r, want, atol=1e-11)
    got = {x.v: x["rank"] for x in pagerank(spark.createDataFrame(pairs, "src long, dst long"), tol=1e-9, max_iter=200, dangling=dangling).collect()}
    assert all(abs(got[a] - b) < 1e-7 for a, b in zip(vs, want, strict=True))
    if dangling == "uniform":
        assert abs(sum(want) - 1) < 1e-12


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 6), st.integers(0, 6), st.integers(0, 40)), min_size=1, max_size=40), st.integers(0, 15), st.integers(1, 12), st.integers(1, 6), st.sampled_from(["drop", "uniform"]))
def test_lanes_change_nothing(events, delta, slide, lanes, dangling):
    g = WindowGrid(0, delta, slide, 40 // slide)
    rows = [(s, d, w) for s, d, t in events for w in brute_ranges(t, g)]
    if not rows:
        return
    src, dst, win = (np.array(x) for x in zip(*rows, strict=True))
    one = rank_block(src, dst, win, win, range(g.count), tol=1e-12, max_iter=500, dangling=dangling)
    many = rank_block(src, dst, win, win, range(g.count), lanes=lanes, tol=1e-12, max_iter=500, dangling=dangling)
    a, b = ({(w, v): x for w, vs, r, _ in out for v, x in zip(vs.tolist(), r.tolist(), strict=True)} for out in (one, many))
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-9 for k in a)
    assert sorted(w for w, *_ in many) == list(range(g.count))


@pytest.mark.parametrize("grid", [WindowGrid(0, 10, 3, 9), WindowGrid(5, 4, 4, 6), WindowGrid(0, 3, 7, 5), WindowGrid(0, 0, 1, 30), WindowGrid(2, 50, 1, 0), CALENDAR])
def test_assignment_equals_range_join(spark, grid):
    e = inline_events(spark, [(1, 2, t) for t in range(-3, 60)])
    got = {}
    for r in assign_windows(e, grid, explode=True).collect():
        got.setdefault(r.ts, []).append(r.win)
    assert {t: sorted(w) for t, w in got.items()} == {t: w for t in range(-3, 60) if (w := brute_ranges(t, grid))}


def test_runs_are_maximal_and_lossless(spark, sf):
    e, g = handover(spark, sf), WindowGrid(0, 4 * DAY, DAY, 20)
    runs = tp.activity_runs(e, g)
    brute = {(w, r.src, r.dst) for r in e.collect() for w in brute_ranges(r.ts, g)}
    assert {(r.win, r.src, r.dst) for r in tp.window_edges(runs).collect()} == brute
    by = {}
    for r in runs.collect():
        by.setdefault((r.src, r.dst), []).append((r.win_lo, r.win_hi))
    assert all(b[0] > a[1] + 1 for v in by.values() for a, b in zip(sorted(v), sorted(v)[1:], strict=False))
    deg = {(r.win, r.src): r.deg for r in tp.out_degrees(runs).collect()}
    steps = {}
    for r in tp.out_degree_steps(runs).collect():
        steps.setdefault(r.src, []).append((r.win, r.deg))
    for (w, v), d in deg.items():
        assert max(x for x in steps[v] if x[0] <= w)[1] == d


@pytest.mark.parametrize("y", [1, 2, 3, 7, 21, 50])
def test_blocks(spark, sf, y):
    e, g = handover(spark, sf), WindowGrid(0, 4 * DAY, DAY, 20)
    plan, runs = bp.plan_blocks(g, y), tp.activity_runs(e, g)
    assert [w for b in range(plan.blocks) for w in plan.windows(b)] == list(range(g.count))
    got = bp.materialize_blocks(runs, plan).collect()
    assert {(w, r.src, r.dst) for r in got for w in range(r.win_lo, r.win_hi + 1)} == {(r.win, r.src, r.dst) for r in tp.window_edges(runs).collect()}
    assert all(plan.windows(r.block)[0] <= r.win_lo <= r.win_hi <= plan.windows(r.block)[-1] for r in got)
    stored = bp.block_events(e, g, plan).count()
    inside = assign_windows(e, g).count()
    assert stored >= inside and (y > 1 or stored == inside)
    for part in ("auto", "simple", "static"):
        pieces = bp.chunks(plan, part, 8, 3)
        assert sorted(w for _, a, b in pieces for w in range(a, b + 1)) == list(range(g.count))


@pytest.mark.parametrize("n, k", [(80, 8), (7, 3), (3, 8), (1, 1), (10, 4)])
def test_lane_schedule(n, k):
    for order in ("region", "consecutive"):
        s = bp.lane_schedule(range(n), k, order)
        assert sorted(w for b in s for w in b if w is not None) == list(range(n))
    region = bp.lane_schedule(range(n), k)
    assert all(b[j] == a[j] + 1 for a, b in zip(region, region[1:], strict=False) for j in range(len(a)) if b[j] is not None)
    if (n, k) == (80, 8):
        assert region[0] == [0, 10, 20, 30, 40, 50, 60, 70] and region[1][0] == 1


@pytest.mark.parametrize(
    "config",
    [RunConfig(blocks=2, lanes=2), RunConfig(partitioner="simple", grain=2), RunConfig(partitioner="static", slots=3, blocks=3), RunConfig(level="nested", blocks=2, lanes=2), RunConfig(level="kernel", blocks=2), RunConfig(lanes=4, lane_order="consecutive"), RunConfig(strategy="edges", blocks=3)],
)
def test_every_setting_gives_the_same_ranks(spark, sf, config):
    e, g = handover(spark, sf), WindowGrid(0, 10 * DAY, 5 * DAY, 3)
    a = rank_windows(e, g, RunConfig(start="full"), tol=1e-10, max_iter=300)
    r = ms.agreement(a, rank_windows(e, g, config, tol=1e-10, max_iter=300)).collect()
    assert len(r) == 4 and all(x.max_diff < 1e-8 and x.one_sided == 0 and x.top == 1 for x in r)


def test_baselines_agree(spark, sf):
    e, g = handover(spark, sf), WindowGrid(0, 10 * DAY, 10 * DAY, 1)
    a = rank_windows(e, g, RunConfig(start="full"), tol=1e-9, max_iter=300)
    for b in (offline_rank(e, g, tol=1e-9), streaming_rank(e, g, tol=1e-9), streaming_rank(e, g, start="carry", update="frontier", tol=1e-9)):
        assert all(x.max_diff < 1e-7 and x.one_sided == 0 for x in ms.agreement(a, b).collect())


def test_edge_cases(spark):
    g = WindowGrid(0, 10, 20, 2)
    one = lambda rows, grid=g, **k: members(rank_windows(inline_events(spark, rows), grid, RunConfig(), **k))
    assert one([(1, 2, 10), (1, 2, 11), (3, 4, 15)]).keys() == {(0, 1), (0, 2)}  # closed end; the gap belongs to none
    assert {w for w, _ in one([(1, 2, 10)], WindowGrid(0, 10, 10, 2))} == {0, 1}  # a shared end belongs to two
    assert one([(1, 1, 0)], dangling="uniform", tol=1e-12)[0, 1] == pytest.approx(1.0)
    a, b = (one([(1, 2, 0)], tol=1e-14)[0, v] for v in (1, 2))
    assert a == pytest.approx(0.075) and b == pytest.approx(0.075 + 0.85 * 0.075)
    assert one([(1, 2, 0), (1, 2, 3), (1, 2, 5), (1, 3, 1)]) == one([(1, 3, 1), (1, 2, 5)])  # repeats count once
    assert grid_from_events(inline_events(spark, []), 10, 5).count == 0 and one([], WindowGrid(0, 1, 1, -1)) == {}


def test_identical_windows_stop_at_once(spark):
    e = inline_events(spark, [(a, b, t) for t in (0, 10) for a, b in ((1, 2), (2, 3), (3, 1), (1, 3))])
    r = rank_windows(e, WindowGrid(0, 5, 10, 1), RunConfig(partitioner="static", slots=1), tol=1e-9, max_iter=500, dangling="uniform")
    its = {x.win: x.iterations for x in ms.iterations_by_window(r).collect()}
    assert its[1] == 1 < its[0]


def test_disjoint_windows_start_cold(spark):
    v = spark.createDataFrame([(1, 5), (1, 6)], "win int, v long")
    old = spark.createDataFrame([(0, 1, 0.9)], "win int, v long, rank double")
    assert members(warm_start(v, old)) == members(uniform_start(v))


def test_nulls(spark):
    df = spark.createDataFrame([(1, 2, 3), (None, 2, 3), (1, 1, None), (4, 4, 1)], "a long, b long, c long")
    assert tp.normalize_events(df, "a", "b", "c", nulls="drop", drop_loops=True, directed=False).count() == 2
    with pytest.raises(Exception, match="null in an event"):
        tp.normalize_events(df, "a", "b", "c").collect()


def test_plans_push_down_and_avoid_loops(spark, sf, tmp_path):
    handover(spark, sf).write.parquet(str(tmp_path / "e"))
    e = spark.read.parquet(str(tmp_path / "e"))
    plan = lambda d: d._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(ts,5)" in plan(tp.window_graph(e, 5, 10))
    assert not any(x in plan(tp.activity_runs(e, WindowGrid(0, DAY, DAY, 9))) for x in ("NestedLoop", "Cartesian"))


def test_advisor(spark, sf):
    e = handover(spark, sf)
    assert suggest_config(e, WindowGrid(0, 20 * DAY, DAY, 0), 8).level == "kernel"
    assert suggest_config(e, WindowGrid(0, DAY, DAY // 4, 99), 8).level == "window"
    c = suggest_config(e, WindowGrid(0, 4 * DAY, DAY, 15), 8)
    assert c.level == "nested" and c.partitioner == "auto" and c.grain < 4


def test_sql_functions(spark):
    udfs.register(spark)
    g = WindowGrid(0, 10, 3, 9)
    for t in (0, 5, 13, 40):
        got = [r.win for r in spark.sql(f"select win from window_range({t}, 0, 10, 3, 9)").collect()]
        assert got == brute_ranges(t, g)
    assert spark.sql("select lane_mask(a, b) m from values (0, 2), (3, 3) t(a, b)").collect() == [(7,), (8,)]
    assert spark.sql("select gini(x) g from values (1.0D), (1.0D) t(x)").first().g == pytest.approx(0.0)


def test_cogrouped_start(spark):
    blocks = spark.createDataFrame([(0, 1, 2, 0, 0), (0, 2, 1, 0, 0)], "block int, src long, dst long, win_lo int, win_hi int")
    old = spark.createDataFrame([(0, 1, 0.5), (0, 2, 0.5)], "block int, v long, rank double")
    got = udfs.rank_with_previous(blocks, old, tol=1e-9).collect()
    assert {r.v: r["rank"] for r in got} == {1: 0.5, 2: 0.5} and {r.iterations for r in got} == {1}


def test_packed_blocks_count_a_vertex_once_over_batches(spark):
    """A vertex whose pairs fill several Arrow batches has one row, and its further pairs come before the next rows."""
    log = inline_events(spark, [(v, u, t) for v in range(3) for u in range(10, 17) for t in range(v + 1)])
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, "3")
    try:
        blocks = tp.packed_blocks(tp.build_temporal_adjacency(log).coalesce(1)).collect()
    finally:
        spark.conf.set(name, before)
    heads = [b.rows[i] for b in blocks for i in range(0, len(b.rows), 2)]
    assert sorted(heads) == [0, 1, 2] and len(blocks) > 3
    read = []
    for b in blocks:
        owners = dict(zip(b.rows[1::2], b.rows[::2], strict=True))
        v = b.first_src
        for i, (u, t) in enumerate(zip(b.col, b.time, strict=True)):
            v = owners.get(i, v)
            read.append((v, u, t))
    assert sorted(read) == sorted((r.src, r.dst, r.ts) for r in log.collect())
