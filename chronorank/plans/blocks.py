"""Multi-window blocks, chunks of windows, and the schedule of lanes."""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Callable
from dataclasses import dataclass
from itertools import accumulate, groupby
from operator import itemgetter

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronorank.operators.grid import WindowGrid, assign_windows
from chronorank.sources.tables import pin


@dataclass(frozen=True)
class BlockPlan:
    """Contiguous blocks of windows: block b holds windows starts[b] .. starts[b + 1] - 1."""

    starts: tuple[int, ...]
    count: int

    @property
    def blocks(self) -> int:
        return len(self.starts)

    def windows(self, block: int) -> range:
        return range(self.starts[block], self.starts[block + 1] if block + 1 < self.blocks else self.count)

    def number(self, win) -> F.Column:
        """Block of a window column; a few borders are compared one by one, which Spark compiles."""
        if self.blocks <= 32:
            return (sum(((win >= s).cast("int") for s in self.starts), F.lit(0)) - 1).cast("int")
        return (F.size(F.filter(F.array(*map(F.lit, self.starts)), lambda s: s <= win)) - 1).cast("int")


@dataclass(frozen=True)
class Histogram:
    """Events by the first and by the last window they are alive in: all that planning needs, O(windows) numbers."""

    firsts: tuple[int, ...]
    lasts: tuple[int, ...]

    @property
    def alive(self) -> list[int]:
        """Events alive in each window."""
        gone = [0, *accumulate(self.lasts)]
        return [f - g for f, g in zip(accumulate(self.firsts), gone, strict=False)]

    def spans(self) -> Callable[[int, int], int]:
        """How many events are alive in some window from one number to another."""
        come, gone = list(accumulate(self.firsts)), [0, *accumulate(self.lasts)]
        return lambda first, last: come[last] - gone[first]


def histogram(events: DataFrame, grid: WindowGrid) -> Histogram:
    r = assign_windows(events, grid)
    ends = r.selectExpr("win_lo w", "1 f", "0 l").union(r.selectExpr("win_hi", "0", "1"))
    by = {x.w: x for x in ends.groupBy("w").agg(F.sum("f").alias("f"), F.sum("l").alias("l")).collect()}
    pick = lambda k: tuple(by[w][k] if w in by else 0 for w in range(grid.count))
    return Histogram(pick("f"), pick("l"))


def edges_per_window(events: DataFrame, grid: WindowGrid) -> list[int]:
    """Events alive in each window."""
    return histogram(events, grid).alive


def plan_blocks(grid: WindowGrid, blocks: int, strategy: str = "uniform", weights: list[int] | None = None) -> BlockPlan:
    """``uniform``: equally many windows a block; ``edges``: a block ends with the window in which the running weight
    passes its share of the whole, so that blocks carry about equally many edges."""
    n = grid.count
    y = max(1, min(blocks, n))
    if strategy == "uniform" or not weights or not sum(weights):
        starts = [-(-b * n // y) for b in range(y)]
    else:
        total = sum(weights)
        upto = [x * y for x in accumulate(weights)]
        starts = sorted({0} | {w + 1 for b in range(1, y) if (w := bisect_left(upto, total * b)) + 1 < n})
    return BlockPlan(tuple(starts), n)


def materialize_blocks(runs: DataFrame, plan: BlockPlan) -> DataFrame:
    """(block, src, dst, win_lo, win_hi): runs clipped to each block they reach; a run over a border appears in both."""
    starts = ", ".join(map(str, plan.starts))
    ends = ", ".join(str(plan.windows(b)[-1]) for b in range(plan.blocks))
    spread = runs.withColumn("block", F.explode(F.sequence(plan.number(F.col("win_lo")), plan.number(F.col("win_hi")))))
    return spread.selectExpr("block", "src", "dst", f"greatest(win_lo, array({starts})[block]) win_lo", f"least(win_hi, array({ends})[block]) win_hi")


def block_events(events: DataFrame, grid: WindowGrid, plan: BlockPlan) -> DataFrame:
    """(block, src, dst, ts): events replicated to the blocks they are alive in."""
    r = assign_windows(events, grid)
    return r.withColumn("block", F.explode(F.sequence(plan.number(F.col("win_lo")), plan.number(F.col("win_hi"))))).select("block", "src", "dst", "ts")


def block_vertices(blocks: DataFrame) -> DataFrame:
    """(block, v, local): a dense number per vertex and block, by order of vertex.

    Vertices are dealt out by range; each part numbers its own, and one row a part and block tells how many come before.
    """
    v = blocks.selectExpr("block", "src v").union(blocks.selectExpr("block", "dst")).distinct()
    parts = int(v.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = pin(v.repartitionByRange(parts, "block", "v").withColumn("part", F.spark_partition_id()))
    sums = dealt.groupBy("block", "part").agg(F.count("*").alias("n"))
    before = sums.select("block", "part", (F.sum("n").over(Window.partitionBy("block").orderBy("part")) - F.col("n")).alias("before"))
    inside = dealt.withColumn("i", F.row_number().over(Window.partitionBy("block", "part").orderBy("v")))
    return inside.join(F.broadcast(before), ["block", "part"]).select("block", "v", F.expr("cast(before + i - 1 as int)").alias("local"))  # at most blocks + parts rows


def piece_bytes(events: int, windows: int, lanes: int) -> int:
    """Memory of ranking a piece in one task: its edges as rows and as arrays, one batch's masks, and two ranks a lane and
    vertex. Vertices are bounded by twice the events."""
    k = max(1, min(lanes, windows))
    return events * (48 + k) + 16 * k * 2 * events


def blocks_for_memory(seen: Histogram, grid: WindowGrid, bytes_per_task: int, lanes: int = 1) -> int:
    """Fewest blocks whose largest fits: 8 bytes for each vertex and twice each event, and two ranks a lane and vertex.

    Prefix sums give a block's events at once; the search doubles and then bisects.
    """
    span = seen.spans()

    def fits(y: int) -> bool:
        plan = plan_blocks(grid, y)
        worst = max(span(w[0], w[-1]) for w in map(plan.windows, range(plan.blocks)))
        return 8 * (2 * worst + 2 * worst) + 16 * lanes * 2 * worst <= bytes_per_task

    if grid.count <= 1 or fits(1):
        return 1
    low, high = 1, 2
    while high < grid.count and not fits(high):
        low, high = high, 2 * high
    high = min(high, grid.count)
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (low, mid) if fits(mid) else (mid, high)
    return high


def regions(windows, lanes: int) -> list[list[int]]:
    """A block's windows cut into one contiguous part a lane."""
    ws = list(windows)
    k = max(1, min(lanes, len(ws)))
    cuts = [-(-j * len(ws) // k) for j in range(k + 1)]
    return [ws[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]


class Piece(tuple):
    """(block, first window, last window): contiguous windows that one task ranks, with so many ``lanes``."""

    def __new__(cls, block: int, first: int, last: int, lanes: int = 1):
        self = super().__new__(cls, (block, first, last))
        self.lanes = lanes
        return self

    block, first, last = (property(itemgetter(i)) for i in range(3))

    def __getnewargs__(self):
        return (*self, self.lanes)


def chunks(plan: BlockPlan, partitioner: str, slots: int, grain: int = 1, weights: list[int] | None = None, lanes: int = 1, limit=None) -> list[Piece]:
    """Pieces of work that never cross a block.

    With one lane a piece may begin at any multiple of ``grain`` windows. With more, lanes are the block's regions, and
    a piece takes whole ones, so that a block has no more cold starts than lanes. ``static``: equal pieces, one a slot,
    never moved. ``simple``: pieces as small as the grain allows. ``auto``: pieces of about equal work, three a slot,
    heaviest first; Spark hands out the next when a slot is free. ``limit(first, last, lanes)`` says whether a piece
    fits a task; one that doesn't is cut again, at the cost of a cold start.
    """
    out = []
    weights = weights or [1] * plan.count
    share = max(1.0, sum(weights) / (3 * slots))
    for b in range(plan.blocks):
        ws = plan.windows(b)
        parts = regions(ws, lanes) if lanes > 1 else [list(ws[i : i + max(1, grain)]) for i in range(0, len(ws), max(1, grain))]
        step = max(1, -(-grain // max(1, len(parts[0])))) if lanes > 1 else 1
        units = [sum(parts[i : i + step], []) for i in range(0, len(parts), step)]
        if partitioner == "simple":
            group = list(range(len(units)))
        elif partitioner == "static":
            n = max(1, min(len(units), round(slots / plan.blocks)))
            group = [i * n // len(units) for i in range(len(units))]
        else:
            before = [0, *accumulate(sum(weights[w] for w in u) for u in units)]
            group = [int(x // share) for x in before[:-1]]
        for _, own in groupby(range(len(units)), key=group.__getitem__):
            own = list(own)
            mine = sum((units[i] for i in own), [])
            k = sum(1 for p in parts if p[0] >= mine[0] and p[-1] <= mine[-1]) if lanes > 1 else 1
            out += _fitting(b, mine, k, limit)
    if partitioner == "auto":
        out.sort(key=lambda c: (-sum(weights[c.first : c.last + 1]), c.first))
    return out


def _fitting(block: int, ws: list[int], lanes: int, limit) -> list[Piece]:
    if limit is None or len(ws) == 1 or limit(ws[0], ws[-1], lanes):
        return [Piece(block, ws[0], ws[-1], lanes)]
    if lanes > 1:
        parts = regions(ws, lanes)
        a = parts[: (lanes + 1) // 2]
        cut = sum(map(len, a))
        return _fitting(block, ws[:cut], len(a), limit) + _fitting(block, ws[cut:], lanes - len(a), limit)
    half = (len(ws) + 1) // 2
    return _fitting(block, ws[:half], 1, limit) + _fitting(block, ws[half:], 1, limit)


def lane_schedule(windows, lanes: int, order: str = "region", visit: str = "forward") -> list[list[int | None]]:
    """Batches of windows, one per lane. ``region`` gives each lane a contiguous part and takes its next window in every
    batch, so that a lane warms itself; ``consecutive`` takes neighbours together, which leaves none warm. ``visit`` is
    forward, or backward: then every lane goes from its last window to its first, and warms from the window after."""
    ws = list(windows)[:: 1 if visit == "forward" else -1]
    if order == "consecutive":
        k = max(1, min(lanes, len(ws)))
        return [[*ws[i : i + k], *[None] * (k - len(ws[i : i + k]))] for i in range(0, len(ws), k)]
    parts = regions(ws, lanes)
    return [[p[r] if r < len(p) else None for p in parts] for r in range(max(map(len, parts), default=0))]
