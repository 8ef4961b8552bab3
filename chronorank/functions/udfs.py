"""Python functions for SQL users; the engine's own plans stay in built-in expressions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructField, StructType


@udtf(returnType=StructType([StructField("win", IntegerType())]))
class WindowRange:
    """window_range(ts, t0, delta, slide, last): the windows that a time lies in."""

    def eval(self, ts: int, t0: int, delta: int, slide: int, last: int):
        if ts is None or ts < t0:
            return
        r = ts - t0
        for win in range(max(0, -(-(r - delta) // slide)), min(last, r // slide) + 1):
            yield (win,)


@pandas_udf(LongType())
def lane_mask(win_lo: pd.Series, win_hi: pd.Series) -> pd.Series:
    """Bits of the windows win_lo..win_hi, for up to 62 windows."""
    return (np.int64(1) << (win_hi + 1)) - (np.int64(1) << win_lo)


@pandas_udf(DoubleType())
def gini(values: pd.Series) -> float:
    """Inequality of a column in a group."""
    x = np.sort(values.to_numpy(dtype=float))
    n = len(x)
    return float(((2 * np.arange(1, n + 1) - n - 1) * x).sum() / (n * x.sum())) if n and x.sum() else 0.0


def register(spark: SparkSession) -> None:
    spark.udtf.register("window_range", WindowRange)
    spark.udf.register("lane_mask", lane_mask)
    spark.udf.register("gini", gini)


def rank_with_previous(blocks: DataFrame, previous: DataFrame, **options) -> DataFrame:
    """(win, v, rank, iterations) of each block's windows, warm from ``previous`` (block, v, rank): blocks meet their
    start vectors in a cogroup."""
    from chronorank.operators.kernel_block import rank_block

    def solve(edges: pd.DataFrame, old: pd.DataFrame) -> pd.DataFrame:
        if not len(edges):
            return pd.DataFrame({"win": [], "v": [], "rank": [], "iterations": []})
        wins = range(int(edges.win_lo.min()), int(edges.win_hi.max()) + 1)
        known = dict(zip(old.v, old["rank"], strict=True))
        found = rank_block(edges.src.to_numpy(), edges.dst.to_numpy(), edges.win_lo.to_numpy(), edges.win_hi.to_numpy(), wins, known=known, **options)
        return pd.concat([pd.DataFrame({"win": w, "v": v, "rank": r, "iterations": i}) for w, v, r, i in found])

    return blocks.groupBy("block").cogroup(previous.groupBy("block")).applyInPandas(solve, "win int, v long, rank double, iterations int")
