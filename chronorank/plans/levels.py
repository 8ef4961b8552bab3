"""Ranking every window of a grid, at the chosen level of parallelism."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.operators.grid import WindowGrid
from chronorank.operators.kernel_block import WindowKernel, rank_chunks, rank_each
from chronorank.operators.kernel_rel import rank_lanes, unpack_lanes
from chronorank.operators.temporal import activity_runs
from chronorank.plans.blocks import BlockPlan, Histogram, Piece, blocks_for_memory, chunks, histogram, lane_schedule, materialize_blocks, piece_bytes, plan_blocks
from chronorank.sources.tables import pin, unpin


@dataclass(frozen=True)
class RunConfig:
    """Settings of a run: level is window, kernel or nested; partitioner auto, simple or static.

    ``grain`` counts windows of a piece at window level, and vertices of a part at the other two. ``visit``: forward or
    backward. ``memory`` bounds the bytes of a task at window level: blocks and pieces are made small enough.
    """

    level: str = "window"
    blocks: int = 1
    strategy: str = "uniform"
    partitioner: str = "auto"
    grain: int = 1
    lanes: int = 1
    lane_order: str = "region"
    visit: str = "forward"
    start: str = "warm"
    slots: int = 8
    carry_across_blocks: bool = False
    memory: int = 2 << 30

    def __post_init__(self):
        if self.level not in ("window", "kernel", "nested") or self.partitioner not in ("auto", "simple", "static") or self.visit not in ("forward", "backward"):
            raise ValueError(f"unknown setting in {self}")
        if self.carry_across_blocks and (self.level != "kernel" or self.visit != "forward"):
            raise ValueError("ranks are carried across blocks only at kernel level and forward: elsewhere blocks run side by side")

    @classmethod
    def bare(cls) -> RunConfig:
        """The untuned settings: kernel level, static, six blocks, warm, one lane."""
        return cls(level="kernel", blocks=6, partitioner="static", lanes=1, start="warm")


def rank_windows(events: DataFrame, grid: WindowGrid, config: RunConfig | None = None, *, plan: BlockPlan | None = None, runs: DataFrame | None = None, seen: Histogram | None = None, analysis: WindowKernel = rank_each, **kernel) -> DataFrame:
    """(win, v, rank, iterations) of every window. ``kernel``: alpha, tol, max_iter, norm, dangling, scope, orient.

    window: pieces of contiguous windows, one task each, warm inside a piece. kernel: windows one at a time, in order,
    each spread over vertices. nested: the next window of every lane of every block together, spread over vertices.
    ``analysis`` is the in-task kernel of window level. ``seen``: the log's histogram, if known.
    """
    c = config or RunConfig()
    if grid.count <= 0:
        return events.sparkSession.createDataFrame([], "win int, v long, rank double, iterations int")
    if c.level == "window" or plan is None and c.strategy == "edges":
        seen = seen or histogram(events, grid)
    runs = runs if runs is not None else activity_runs(events, grid)
    if c.level == "window":
        weights, span = seen.alive, seen.spans()
        y = c.blocks if plan else max(c.blocks, blocks_for_memory(seen, grid, c.memory, c.lanes))
        plan = plan or plan_blocks(grid, y, c.strategy, weights)
        fits = lambda a, z, k: piece_bytes(span(a, z), z - a + 1, k) <= c.memory
        pieces = chunks(plan, c.partitioner, c.slots, c.grain, weights, 1 if c.lane_order == "consecutive" else c.lanes, fits)
        if c.lane_order == "consecutive":
            pieces = [Piece(*p, c.lanes) for p in pieces]
        return rank_chunks(materialize_blocks(runs, plan), pieces, analysis, lane_order=c.lane_order, visit=c.visit, start=c.start, **kernel)
    plan = plan or plan_blocks(grid, c.blocks, c.strategy, seen.alive if seen else None)
    blocks = pin(materialize_blocks(runs, plan))
    kernel = {"parts": parts_of(blocks, c), **kernel}
    out = (_in_order if c.level == "kernel" else _nested)(blocks, plan, c, kernel)
    unpin(blocks)
    return out


def parts_of(blocks: DataFrame, c: RunConfig) -> int:
    """Parts of a step's edges and vertices: ``static`` one a slot; ``simple`` as many as the grain allows; ``auto`` three a
    slot, so that free slots take over, but none smaller than the grain. Vertices are counted by their range of hashes."""
    if c.partitioner == "static":
        return c.slots
    vertices = blocks.select(F.explode(F.array("src", "dst")).alias("v")).agg(F.approx_count_distinct("v")).first()[0]
    most = max(1, -(-vertices // max(1, c.grain)))
    # A grain of a single vertex asks for no finer parts than Spark's tasks are worth.
    return min(most, 8 * c.slots) if c.partitioner == "simple" else min(most, 3 * c.slots)


def _gather(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _in_order(blocks: DataFrame, plan: BlockPlan, c: RunConfig, kernel) -> DataFrame:
    out, frame = [], None
    for b in list(range(plan.blocks))[:: 1 if c.visit == "forward" else -1]:
        edges = blocks.where(F.col("block") == b)
        frame = frame if c.carry_across_blocks and frame is not None else None
        for batch in lane_schedule(plan.windows(b), c.lanes, c.lane_order, c.visit):
            start = frame.withColumn("block", F.lit(b)) if frame is not None and c.lane_order == "region" and c.start == "warm" else None
            frame, its = rank_lanes(edges, [(b, batch)], start=start, **kernel)
            out.append(unpack_lanes(frame, [(b, batch)], its))
    return _gather(out)


def _nested(blocks: DataFrame, plan: BlockPlan, c: RunConfig, kernel) -> DataFrame:
    out, frame = [], None
    schedules = {b: lane_schedule(plan.windows(b), c.lanes, c.lane_order, c.visit) for b in range(plan.blocks)}
    k = max(len(s[0]) for s in schedules.values())
    for r in range(max(map(len, schedules.values()))):
        lanes = [(b, [*s[r], *[None] * (k - len(s[r]))]) for b, s in schedules.items() if r < len(s)]
        start = frame if c.lane_order == "region" and c.start == "warm" else None
        frame, its = rank_lanes(blocks, lanes, start=start, **kernel)
        out.append(unpack_lanes(frame, lanes, its))
    return _gather(out)


#: Edges of a window that one task ranks at ease.
TASK_EDGES = 1_000_000


def suggest_config(events: DataFrame, grid: WindowGrid, slots: int, seen: Histogram | None = None) -> RunConfig:
    """Settings by rule: always lanes, auto chunks and a small grain; kernel level when very few windows or a couple of
    dominant ones carry the work, window level when windows are many and small, nested otherwise. There is a block a
    slot, whose lanes stay together in one task, and a lane has eight windows at least to warm itself on, or all."""
    w = (seen or histogram(events, grid)).alive
    total, top = sum(w) or 1, sum(sorted(w)[-2:])
    blocks = max(1, min(slots, grid.count // 4))
    base = RunConfig(blocks=blocks, lanes=max(1, min(16, grid.count // (8 * blocks))), grain=2, slots=slots, partitioner="auto")
    if grid.count <= 2 or (grid.count > 4 and top > 0.5 * total):
        return replace(base, level="kernel")
    if grid.count >= 4 * slots and max(w) < TASK_EDGES:
        return replace(base, level="window")
    return replace(base, level="nested")
