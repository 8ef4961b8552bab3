"""Distributed union-find: components of an undirected graph held as an edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.llm.store import drop, materialize


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Rows (node, root) for every end of ``edges`` (a, b); root is the component's smallest node.

    Each round hangs the larger label of every edge under the smaller one (a map-side combined minimum per
    label) and then halves the depth of the trees by pointer jumping, as union-find with path halving does.
    Edges inside one tree leave. No component meets in one task; only counts reach the driver. No edges: no rows.
    """
    edges = materialize(edges.where("a <> b").selectExpr("least(a, b) lo", "greatest(a, b) hi").distinct(), "edges")
    parents = materialize(edges.selectExpr("lo node").union(edges.selectExpr("hi node")).distinct().selectExpr("node", "node root"), "parents")
    live = edges
    for _ in range(max_rounds):
        if live.isEmpty():
            return parents
        hooks = live.groupBy(F.col("hi").alias("tree")).agg(F.min("lo").alias("under"))
        hooks = materialize(_shortcut(materialize(hooks, "hooks")), "hooks")
        moved = materialize(
            parents.join(hooks, parents.root == hooks.tree, "left").select("node", F.coalesce("under", "root").alias("root")), "parents"
        )
        lo, hi = hooks.selectExpr("tree t1", "under u1"), hooks.selectExpr("tree t2", "under u2")
        ends = live.join(lo, live.lo == lo.t1, "left").join(hi, live.hi == hi.t2, "left")
        ends = ends.selectExpr("coalesce(u1, lo) x", "coalesce(u2, hi) y").where("x <> y")
        rest = materialize(ends.selectExpr("least(x, y) lo", "greatest(x, y) hi").distinct(), "edges")
        drop(live)
        drop(parents)
        live, parents = rest, moved
    raise RuntimeError("components did not settle")


def _shortcut(hooks: DataFrame) -> DataFrame:
    """Follow tree -> under until it reaches a root; depth halves each time."""
    while True:
        above = hooks.selectExpr("tree t", "under top")
        jumped = hooks.join(above, hooks.under == above.t, "left").select("tree", F.coalesce("top", "under").alias("under"), F.col("top").isNotNull().alias("moved"))
        jumped = materialize(jumped, "hooks")
        if jumped.where("moved").isEmpty():
            return jumped.drop("moved")
        hooks = jumped.drop("moved")
