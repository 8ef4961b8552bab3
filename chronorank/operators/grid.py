"""Sliding windows: the grid, and which windows an event is alive in, by integer arithmetic."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronorank.schemas import GRID


@dataclass(frozen=True)
class WindowGrid:
    """Windows [t0 + i*slide, t0 + i*slide + delta], both ends inside, for i = 0..last; or explicit ``pairs``."""

    t0: int
    delta: int
    slide: int
    last: int
    pairs: tuple[tuple[int, int], ...] = field(default=())

    def __post_init__(self):
        if not self.pairs and (self.slide <= 0 or self.delta < 0):
            raise ValueError("slide must be positive and delta not negative")

    @property
    def count(self) -> int:
        return self.last + 1

    def bounds(self, win: int) -> tuple[int, int]:
        return self.pairs[win] if self.pairs else (self.t0 + win * self.slide, self.t0 + win * self.slide + self.delta)

    def frame(self, spark: SparkSession) -> DataFrame:
        if self.pairs:
            return spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(self.pairs)], GRID)
        lo = F.col("id") * self.slide + self.t0
        return spark.range(self.count).select(F.col("id").cast("int").alias("win"), lo.alias("t_lo"), (lo + self.delta).alias("t_hi"))


def grid_from_events(events: DataFrame, delta: int, slide: int, t0: int | None = None, tail: str = "complete") -> WindowGrid:
    """t0 defaults to the first event. ``complete`` ends with the last window that the log covers, ``partial`` with the last
    that holds an event's time. One aggregate of two numbers reaches the driver."""
    low, high = events.agg(F.min("ts"), F.max("ts")).first()
    if low is None:
        return WindowGrid(t0 or 0, delta, slide, -1)
    start = low if t0 is None else t0
    room = high - start - (delta if tail == "complete" else 0)
    return WindowGrid(start, delta, slide, max(0, room // slide))


def grid_from_pairs(pairs) -> WindowGrid:
    """Explicit windows, as calendar months need; starts and ends must both ascend."""
    pairs = tuple(map(tuple, pairs))
    if list(pairs) != sorted(pairs) or [b for _, b in pairs] != sorted(b for _, b in pairs):
        raise ValueError("windows must ascend")
    return WindowGrid(pairs[0][0], 0, 1, len(pairs) - 1, pairs)


def assign_windows(events: DataFrame, grid: WindowGrid, explode: bool = False) -> DataFrame:
    """Add win_lo and win_hi, the first and last window an event is alive in; events alive in none leave.

    ``explode`` gives a row per event and window instead; that costs delta/slide rows an event.
    """
    if grid.pairs:
        starts, ends = (F.array(*[F.lit(p[k]).cast("long") for p in grid.pairs]) for k in (0, 1))
        lo = F.size(F.filter(ends, lambda e: e < F.col("ts")))
        hi = F.size(F.filter(starts, lambda s: s <= F.col("ts"))) - 1
    else:
        r = f"(ts - {grid.t0}L)"
        lo = F.expr(f"case when {r} <= {grid.delta}L then 0L else ({r} - {grid.delta}L + {grid.slide - 1}L) div {grid.slide}L end")
        hi = F.expr(f"case when {r} < 0 then -1L else least({grid.last}L, {r} div {grid.slide}L) end")
    out = events.withColumn("win_lo", lo.cast("int")).withColumn("win_hi", hi.cast("int")).where("win_lo <= win_hi")
    if explode:
        return out.withColumn("win", F.explode(F.expr("sequence(win_lo, win_hi)"))).drop("win_lo", "win_hi")
    return out
