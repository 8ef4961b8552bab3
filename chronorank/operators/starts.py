"""Start vectors: uniform, and scaled from the window before."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def uniform_start(vertices: DataFrame) -> DataFrame:
    """(win, v, rank): one over the window's vertices."""
    return vertices.withColumn("rank", 1.0 / F.count("*").over(Window.partitionBy("win")))


def warm_start(vertices: DataFrame, previous: DataFrame, by: str = "eq4") -> DataFrame:
    """(win, v, rank) from the ranks of window win - 1 in ``previous``.

    Vertices of both windows keep their proportions and share the part of the total that is their share of the vertices;
    newcomers get one over the vertices. ``carry`` keeps old values as they are; ``renormalise`` scales all to 1.
    """
    old = previous.select((F.col("win") + 1).alias("win"), "v", F.col("rank").alias("old"))
    x = vertices.join(old, ["win", "v"], "left")
    if by == "eq4":
        facts = x.groupBy("win").agg(F.count("*").alias("n"), F.count("old").alias("both"), F.sum("old").alias("total"))
        rank = F.when(F.col("old").isNotNull(), F.col("both") / F.col("n") * F.col("old") / F.col("total")).otherwise(1.0 / F.col("n"))
        return x.join(F.broadcast(facts), "win").withColumn("rank", rank).drop("old", "n", "both", "total")  # one row a window
    w = Window.partitionBy("win")
    n = F.count("*").over(w)
    x = x.withColumn("rank", F.coalesce("old", 1.0 / n)).drop("old")
    return x if by == "carry" else x.withColumn("rank", F.col("rank") / F.sum("rank").over(w))
