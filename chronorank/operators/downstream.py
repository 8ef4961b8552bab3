"""What users ask of the ranks: tops, changes, series, roll-ups."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _placed(ranks: DataFrame) -> DataFrame:
    return ranks.withColumn("place", F.row_number().over(Window.partitionBy("win").orderBy(F.desc("rank"), "v")))


def top_k_per_window(ranks: DataFrame, k: int) -> DataFrame:
    return _placed(ranks).where(F.col("place") <= k).select("win", "v", "rank", "place")


def rank_change(ranks: DataFrame) -> DataFrame:
    """(win, v, delta, position_delta) against the window before; only vertices of both."""
    p = _placed(ranks).select("win", "v", "rank", "place")
    o = p.select((F.col("win") + 1).alias("win"), "v", F.col("rank").alias("r0"), F.col("place").alias("p0"))
    return p.join(o, ["win", "v"]).select("win", "v", (F.col("rank") - F.col("r0")).alias("delta"), (F.col("p0") - F.col("place")).alias("position_delta"))


def rank_series(ranks: DataFrame, windows: list[int]) -> DataFrame:
    """A row per vertex, a column per window."""
    return ranks.groupBy("v").pivot("win", windows).agg(F.first("rank"))


def rank_rollup(ranks: DataFrame, members: DataFrame, by: list[str]) -> DataFrame:
    """Mass by the rollup of ``by`` columns of ``members`` (v, ...) and window."""
    return ranks.join(members, "v").rollup("win", *by).agg(F.sum("rank").alias("mass"), F.count("*").alias("n"))


def entering_leaving_topk(ranks: DataFrame, k: int) -> DataFrame:
    """(win, v, move): who enters or leaves the top against the window before."""
    t = top_k_per_window(ranks, k).select("win", "v")
    last = t.agg(F.max("win")).first()[0] or 0
    old = t.withColumn("win", F.col("win") + 1)
    enter = t.where("win > 0").join(old, ["win", "v"], "left_anti").withColumn("move", F.lit("enters"))
    leave = old.where(F.col("win") <= last).join(t, ["win", "v"], "left_anti").withColumn("move", F.lit("leaves"))
    return enter.union(leave)


def volatility(ranks: DataFrame) -> DataFrame:
    """(v, windows, mean, spread)."""
    return ranks.groupBy("v").agg(F.count("*").alias("windows"), F.avg("rank").alias("mean"), F.coalesce(F.stddev_pop("rank"), F.lit(0.0)).alias("spread"))
