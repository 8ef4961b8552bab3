"""PageRank as relational steps: one row per vertex, one column per lane, one exchange of contributions a step.

Edges are dealt out by (block, src) once, with each lane's weight (one over the source's degree, or zero), and stay
there, persisted: a lost part is computed again. Each vertex has a row to itself among them, which carries its own
state to the next step. A step joins the state to these rows in place and adds up by target, after partial sums: that
exchange is the only one, and its result lies as the next step needs it. Where a step has to be looked at (residuals,
dangling mass, hubs) its state becomes a bucketed table, which keeps the layout; the one before is dropped.

Sources with more edges than a part's fair share would overload their part: their edges lie apart and meet the hubs'
few state rows by broadcast. There are at most as many hubs as parts.
"""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from chronorank.sources.tables import drop_buckets, pin, pin_buckets, unpin

#: Steps after which a table cuts the lineage, if nothing else asks for one.
PIN_STEPS = 8
#: Edges below which no source is a hub.
HUB_EDGES = 1_000_000


@contextmanager
def _parts(spark, n: int):
    """Exchanges of aggregations deal out to ``n`` parts, as the tables do."""
    name = "spark.sql.shuffle.partitions"
    before = spark.conf.get(name)
    spark.conf.set(name, str(n))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def rank_lanes(edges: DataFrame, lanes: list[tuple[int, list[int | None]]], *, parts: int | None = None, **options):
    """Rank, for every block, the windows of its lanes together.

    ``edges``: (block, src, dst, win_lo, win_hi). ``lanes``: (block, [window or None per lane]). Options: alpha, tol, max_iter,
    norm, dangling, scope; ``start``: the frame that an earlier call returned, for a warm start; ``check_every`` steps
    between residuals; ``freeze`` blocks and lanes that have converged; ``hub_edges``. Returns (frame, iterations): the
    frame, a pinned table, has block, v and, per lane j, p{j} (null where the vertex is not in the window); iterations
    maps (block, lane) to steps. ``tol=None`` takes ``max_iter`` steps. ``parts``: number of parts of edges and state. Only a
    residual per block and lane reaches the driver. Contributions are pushed from sources; pulling by targets is the
    in-task kernel's.
    """
    spark = edges.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    with _parts(spark, parts):
        return _rank(edges, lanes, parts, **options)


def _rank(edges, lanes, parts, *, alpha=0.15, tol=1e-6, max_iter=100, norm="l1", dangling="drop", scope="active", start=None, how="warm", check_every=1, freeze=True, hub_edges=HUB_EDGES, orient="push"):
    if orient != "push":
        raise ValueError("the relational kernel pushes; use the in-task kernel to pull")
    spark = edges.sparkSession
    J = range(len(lanes[0][1]))
    light, hubbed, state, counts, used = _prepare(edges, lanes, J, parts, dangling, scope, start if how == "warm" else None, hub_edges)
    n = spark.createDataFrame([(b, *[r[f"n{j}"] for j in J]) for b, r in counts.items()], "block int, " + ", ".join(f"n{j} long" for j in J))
    n = F.broadcast(n)  # one row a block
    look = tol is not None or dangling == "uniform" or hubbed is not None
    table, done = None, {}
    live = {(b, j) for b, ws in lanes for j, x in enumerate(ws) if x is not None and b in counts}
    for it in range(1, max_iter + 1):
        if not live:
            break
        x = contributions(state, light, hubbed, J).join(n, "block")
        loose = [F.lit(0.0)] * len(J)
        if dangling == "uniform":
            mass = state.groupBy("block").agg(*[F.expr(f"coalesce(sum(case when z & {1 << j} <> 0 then p{j} end), 0D)").alias(f"m{j}") for j in J])
            x = x.join(F.broadcast(mass), "block")
            loose = [F.col(f"m{j}") / F.col(f"n{j}") for j in J]
        new = [F.when(F.col(f"o{j}").isNotNull(), alpha / F.col(f"n{j}") + (1 - alpha) * (F.coalesce(f"g{j}", F.lit(0.0)) + loose[j])) for j in J]
        if freeze and done:
            stop = {j: [b for b, i in done if i == j] for j in J}
            new = [F.when(F.col("block").isin(stop[j]), F.col(f"o{j}")).otherwise(c) if stop[j] else c for j, c in enumerate(new)]
        x = x.select("block", "v", "z", *[f"o{j}" for j in J], *[c.alias(f"p{j}") for j, c in enumerate(new)])
        if look or it % PIN_STEPS == 0:
            x, past = pin_buckets(x, parts, "block", "v"), table
            drop_buckets(past)
            table = x
        state = x.drop(*[f"o{j}" for j in J])
        if tol is not None and (it % check_every == 0 or it == max_iter):
            gap = {"l1": "sum(abs(p{0} - o{0}))", "l2": "sqrt(sum((p{0} - o{0}) * (p{0} - o{0})))", "linf": "max(abs(p{0} - o{0}))"}[norm]
            for r in x.groupBy("block").agg(*[F.expr(gap.format(j)).alias(f"r{j}") for j in J]).collect():
                for j in J:
                    if (r.block, j) in live and (r[f"r{j}"] is None or r[f"r{j}"] <= tol):
                        live.discard((r.block, j))
                        done[r.block, j] = it
    frame = pin(state.select("block", "v", *[f"p{j}" for j in J]))
    for f in used:
        f.unpersist()
    drop_buckets(table)
    unpin(hubbed)
    return frame, {**{key: max_iter for key in live}, **done}


def _held(df: DataFrame) -> DataFrame:
    return df.persist(StorageLevel.MEMORY_AND_DISK)


def _prepare(edges, lanes, J, parts, dangling, scope, start, hub_edges):
    """The rows of a step, the hubs' edges, the first state, the numbers of vertices, and what was persisted for them."""
    spark = edges.sparkSession
    plan = spark.createDataFrame([(b, *ws) for b, ws in lanes], "block int, " + ", ".join(f"w{j} int" for j in J))
    # The plan has one row a block.
    e = edges.join(F.broadcast(plan), "block").select("block", "src", "dst", *[F.expr(f"case when w{j} between win_lo and win_hi then 1 else 0 end").alias(f"q{j}") for j in J])
    e = e.where(" or ".join(f"q{j} = 1" for j in J))
    if len(J) > 1:  # runs of one pair may serve different lanes; within a lane they don't overlap
        e = e.groupBy("block", "src", "dst").agg(*[F.max(f"q{j}").alias(f"q{j}") for j in J])
    e = _held(e.repartition(parts, "block", "src"))
    deg = e.groupBy("block", "src").agg(*[F.sum(f"q{j}").alias(f"d{j}") for j in J], F.count("*").alias("own"))
    out = deg.withColumnRenamed("src", "v")
    d = [F.expr(f"coalesce(d{j}, 0)").alias(f"d{j}") for j in J]
    if scope != "active":  # every vertex of the block's edges, or of all edges, counts in each of its windows
        src = edges if scope == "block" else edges.drop("block")
        keys = ["block"] if scope == "block" else []
        vs = src.select(*keys, F.col("src").alias("v")).union(src.select(*keys, F.col("dst").alias("v"))).distinct()
        vs = vs if scope == "block" else vs.withColumn("block", F.explode(F.array(*[F.lit(b) for b, _ in lanes])))
        base = vs.join(out, ["block", "v"], "left").join(F.broadcast(plan), "block")
        v = base.select("block", "v", "own", *d, *[F.expr(f"w{j} is not null").alias(f"a{j}") for j in J])
    else:
        ins = e.groupBy("block", F.col("dst").alias("v")).agg(*[F.max(f"q{j}").alias(f"i{j}") for j in J])
        both = out.join(ins, ["block", "v"], "full")
        v = both.select("block", "v", "own", *d, *[F.expr(f"coalesce(d{j}, 0) + coalesce(i{j}, 0) > 0").alias(f"a{j}") for j in J])
    v = _held(v)
    facts = v.groupBy("block").agg(*[F.sum(F.col(f"a{j}").cast("long")).alias(f"n{j}") for j in J], F.sum("own").alias("own"), F.max("own").alias("most"))
    counts = {r.block: r for r in facts.collect()}  # one row a block
    heavy = max(hub_edges, sum(r.own or 0 for r in counts.values()) / parts)
    dangles = [f"(a{j} and d{j} = 0)" for j in J]
    own_rows = v.select("block", F.col("v").alias("src"), F.col("v").alias("dst"), F.expr(f"coalesce(own, 0) > {heavy}").alias("hub"), F.lit(True).alias("own_row"),
        F.expr(" | ".join(f"if({x}, {1 << j}, 0)" for j, x in enumerate(dangles))).alias("z"), *[F.expr(f"if({x}, 1D, 0D)" if dangling == "self" else "0D").alias(f"w{j}") for j, x in enumerate(dangles)])
    flow = e.join(deg, ["block", "src"]).select("block", "src", "dst", F.expr(f"own > {heavy}").alias("hub"), F.lit(False).alias("own_row"), F.lit(0).alias("z"), *[F.expr(f"if(q{j} = 1, 1D / d{j}, 0D)").alias(f"w{j}") for j in J])
    hubbed = None
    if any((r.most or 0) > heavy for r in counts.values()):
        hubbed = pin(flow.where("hub"))
        flow = flow.where("not hub")
    light = _held(flow.unionByName(own_rows).repartition(parts, "block", "src").sortWithinPartitions("block", "src"))
    n = F.broadcast(spark.createDataFrame([(b, *[r[f"n{j}"] for j in J]) for b, r in counts.items()], "block int, " + ", ".join(f"n{j} long" for j in J)))
    z = F.expr(" | ".join(f"if({x}, {1 << j}, 0)" for j, x in enumerate(dangles))).alias("z")
    state = v.join(n, "block")
    first = [F.expr(f"case when a{j} then 1D / n{j} end").alias(f"p{j}") for j in J]
    if start is not None:
        old = start.select("block", "v", *[F.col(f"p{j}").alias(f"o{j}") for j in J])
        state = state.join(old, ["block", "v"], "left")
        sums = state.groupBy("block").agg(*[x for j in J for x in (F.expr(f"sum(case when a{j} then o{j} end)").alias(f"s{j}"), F.expr(f"count(case when a{j} then o{j} end)").alias(f"c{j}"))])
        state = state.join(F.broadcast(sums), "block")
        first = [F.expr(f"case when a{j} then coalesce(c{j} / n{j} * o{j} / s{j}, 1D / n{j}) end").alias(f"p{j}") for j in J]
    return light, hubbed, state.select("block", "v", z, *first), counts, [e, v, light]


def contributions(state: DataFrame, light: DataFrame, hubbed: DataFrame | None, J) -> DataFrame:
    """(block, v, z, o0 .., g0 ..): every vertex's old rank and what it receives; one exchange of partial sums."""
    was = state.select("block", F.col("v").alias("src"), *[f"p{j}" for j in J])
    cols = ["block", "dst", "own_row", "z", *[F.expr(f"p{j} * w{j}").alias(f"t{j}") for j in J], *[F.expr(f"case when own_row then p{j} end").alias(f"o{j}") for j in J]]
    flow = light.join(was.hint("merge"), ["block", "src"]).select(*cols)
    if hubbed is not None:  # at most as many hubs as parts
        hubs = hubbed.select("block", "src").distinct()
        flow = flow.union(hubbed.join(F.broadcast(was.join(F.broadcast(hubs), ["block", "src"], "left_semi")), ["block", "src"]).select(*cols))
    return flow.groupBy("block", F.col("dst").alias("v")).agg(F.max("z").alias("z"), *[F.sum(f"t{j}").alias(f"g{j}") for j in J], *[F.max(f"o{j}").alias(f"o{j}") for j in J])


def unpack_lanes(frame: DataFrame, lanes, iterations) -> DataFrame:
    """(win, v, rank, iterations) from a frame of lanes."""
    spark = frame.sparkSession
    rows = [(b, j, w, iterations.get((b, j), 0)) for b, ws in lanes for j, w in enumerate(ws) if w is not None]
    names = spark.createDataFrame(rows, "block int, lane int, win int, iterations int")
    k = len(lanes[0][1])
    long = frame.select("block", "v", F.explode(F.array(*[F.struct(F.lit(j).alias("lane"), F.col(f"p{j}").alias("rank")) for j in range(k)])).alias("x")).select("block", "v", "x.*").where("rank is not null")
    return long.join(F.broadcast(names), ["block", "lane"]).select("win", "v", "rank", "iterations")


def pagerank(edges: DataFrame, start: DataFrame | None = None, **options) -> DataFrame:
    """(v, rank, iterations) of one graph (src, dst), relationally. ``start``: (v, rank) to warm from."""
    one = edges.select("src", "dst").distinct().selectExpr("0 block", "src", "dst", "0 win_lo", "0 win_hi")
    old = start.selectExpr("0 block", "v", "rank p0") if start is not None else None
    frame, its = rank_lanes(one, [(0, [0])], start=old, **options)
    return unpack_lanes(frame, [(0, [0])], its).drop("win")
