"""Registered queries of the ranking engine, with equivalent SQL."""

from __future__ import annotations

from datetime import datetime
from uuid import uuid4

from pyspark.sql import Window
from pyspark.sql import functions as F

from chronorank import workloads as wl
from chronorank.functions import measures as ms
from chronorank.operators import downstream as ds
from chronorank.operators import temporal as tp
from chronorank.operators.grid import WindowGrid, assign_windows, grid_from_events, grid_from_pairs
from chronorank.operators.kernel_block import degree_block, pagerank_exact
from chronorank.operators.kernel_rel import pagerank
from chronorank.operators.starts import uniform_start, warm_start
from chronorank.plans import blocks as bp
from chronorank.plans.baselines import offline_rank, streaming_rank
from chronorank.plans.levels import RunConfig, rank_windows, suggest_config
from chronorank.sources.relations import DAY, EXAMPLE_WINDOWS, HOUR, RELATIONS, THINNINGS
from chronorank.sources.tables import read_event_slice, shared_dir, table, write_event_store

K = 8
Q: dict = {}
SQL: dict[str, str] = {}


def query(name, sql=None):
    def add(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


# ---------------------------------------------------------------- relations as SQL

_HANDOVER = """select event_id, src, dst, ts from (select event_id, user_id src, lead(user_id) over (partition by event_type, cast(ts as date) order by ts, event_id) dst,
  epoch_us(ts) - epoch_us(timestamp '2024-01-01') ts from events) where dst is not null and dst <> src"""
_SHIP = "epoch_us(l_shipdate) - epoch_us(timestamp '1995-01-01')"
_LO = "from lineitem join orders on l_orderkey = o_orderkey"
_DUCK_THIN = {k: v.replace(" div ", " // ") for k, v in THINNINGS.items()}
_ROLE = "case {} when 'assistant' then 0 when 'system' then 1 when 'tool' then 2 when 'user' then 3 else 4 end"
REL = {
    "handover": f"select src, dst, ts from ({_HANDOVER})",
    **{k: f"select src, dst, ts from ({_HANDOVER}) where {v}" for k, v in _DUCK_THIN.items()},
    "succession": f"select src, dst, ts from (select l_partkey src, lead(l_partkey) over (partition by l_orderkey order by l_shipdate, l_linenumber, l_partkey, l_suppkey) dst, {_SHIP} ts from lineitem) where dst is not null and dst <> src",
    "review": f"select 2 * o_custkey src, 2 * l_partkey + 1 dst, {_SHIP} ts {_LO}",
    "trade": f"select 2 * o_custkey src, 2 * l_suppkey + 1 dst, {_SHIP} ts {_LO}",
    "nation_flow": f"select cast(c_nationkey as bigint) src, cast(s_nationkey as bigint) dst, {_SHIP} ts {_LO} join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey",
    "topic": "select 2 * user_id src, 2 * cast(json_extract_string(props, '$.k') as bigint) + 1 dst, epoch_us(ts) - epoch_us(timestamp '2024-01-01') ts from events",
    "links": """select cast('0x' || substr(md5('h' || host), 1, 12) as bigint) src, cast('0x' || substr(md5('p' || path), 1, 12) as bigint) dst, page_id ts from
      (select page_id, regexp_extract(url, '^https?://([^/]+)', 1) host, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) path from pages)""",
    "turns": f"select cast({_ROLE.format('role')} as bigint) src, cast({_ROLE.format('nxt')} as bigint) dst, turn ts from (select role, turn, lead(role) over (partition by conv_id order by turn) nxt from conversations) where nxt is not null and nxt <> role",
}


def windows_sql(rel: str, grid: WindowGrid, directed=True) -> str:
    """Common table expressions ev, al (events with lo, hi), ed (distinct win, src, dst)."""
    ev = REL[rel] if directed else f"select src, dst, ts from ({REL[rel]}) union all select dst, src, ts from ({REL[rel]}) where src <> dst"
    return f"""ev as ({ev}),
al as (select * from (select src, dst, ts, case when ts <= {grid.delta} then 0 else (ts - {grid.delta} + {grid.slide} - 1) // {grid.slide} end lo, least({grid.last}, ts // {grid.slide}) hi from ev) where lo <= hi),
ed as materialized (select distinct win, src, dst from (select src, dst, unnest(range(lo, hi + 1)) win from al))"""


RUNS_SQL = """rn as (select src, dst, cast(min(win) as integer) win_lo, cast(max(win) as integer) win_hi
  from (select src, dst, win, win - row_number() over (partition by src, dst order by win) isl from ed) group by src, dst, isl)"""
VX = "vx as materialized (select distinct win, v from (select win, src v from ed union all select win, dst from ed))"


def _tail(k, dangling, i, prev):
    loose = ""
    if dangling == "uniform":
        loose = f"m{i} as (select r.win, sum(p) m from {prev} r left join dg on dg.win = r.win and dg.v = r.v where dg.d is null group by 1),"
    value = {"drop": "", "uniform": " + coalesce(m, 0) / n", "self": " + case when d is null then p else 0 end"}[dangling]
    join = f" left join m{i} on m{i}.win = vx.win" if dangling == "uniform" else f" left join dg on dg.win = vx.win and dg.v = vx.v left join {prev} o on o.win = vx.win and o.v = vx.v" if dangling == "self" else ""
    return loose, value, join


def steps_sql(k: int, dangling="drop", vertices=VX, start="select vx.win, v, cast(1 as double) / n p from vx join nn on vx.win = nn.win") -> str:
    """Common table expressions r0 .. rk."""
    out = [vertices, "dg as materialized (select win, src v, count(*) d from ed group by 1, 2)", "nn as materialized (select win, count(*) n from vx group by 1)", f"r0 as materialized ({start})"]
    for i in range(1, k + 1):
        loose, value, join = _tail(k, dangling, i, f"r{i - 1}")
        out.append(
            f"""s{i} as (select ed.win, ed.dst v, sum(p / d) s from ed join r{i - 1} r on r.win = ed.win and r.v = ed.src join dg on dg.win = ed.win and dg.v = ed.src group by 1, 2),
{loose} r{i} as materialized (select vx.win, vx.v, 0.15::double / n + 0.85::double * (coalesce(s, 0){value}) p from vx join nn on nn.win = vx.win left join s{i} on s{i}.win = vx.win and s{i}.v = vx.v{join})"""
        )
    return ",\n".join(out)


def ranks_sql(rel, grid, k=K, dangling="drop", directed=True, vertices=VX, extra=""):
    return f"with {windows_sql(rel, grid, directed)},\n{extra}{steps_sql(k, dangling, vertices)}\nselect cast(win as integer) win, v, floor(p * 1e9 + 0.37) / 1e9 rank from r{k}"


def chain_sql(rel, grid, cold, k, back=False):
    """Ranks of all windows where each window starts from the one before, or after, unless it is in ``cold``."""
    out = [windows_sql(rel, grid), VX, "dg as materialized (select win, src v, count(*) d from ed group by 1, 2)", "nn as materialized (select win, count(*) n from vx group by 1)"]
    for w in list(range(grid.count))[:: -1 if back else 1]:
        if w in cold:
            out.append(f"c{w}_0 as materialized (select v, cast(1 as double) / n p from vx join nn on vx.win = nn.win where vx.win = {w})")
        else:
            out.append(
                f"""o{w} as (select v.v, p from (select v from vx where win = {w}) v join c{w + 1 if back else w - 1}_{k} using (v)),
c{w}_0 as materialized (select v.v, coalesce((select count(*) from o{w})::double / n * p / (select sum(p) from o{w}), cast(1 as double) / n) p
  from (select v from vx where win = {w}) v left join o{w} using (v), (select n from nn where win = {w}))"""
            )
        for i in range(1, k + 1):
            out.append(
                f"""c{w}_{i} as materialized (select v.v, 0.15::double / n + 0.85::double * coalesce(s, 0) p from (select v from vx where win = {w}) v left join
  (select ed.dst v, sum(p / d) s from ed join c{w}_{i - 1} r on r.v = ed.src join dg on dg.win = {w} and dg.v = ed.src where ed.win = {w} group by 1) s using (v), (select n from nn where win = {w}))"""
            )
    return f"with {', '.join(out)}\n" + " union all ".join(f"select {w} win, v, floor(p * 1e9 + 0.37) / 1e9 rank from c{w}_{k}" for w in range(grid.count))


def nine(column):
    """Nine digits, cut off the midpoints on which exact decimals of two engines would fall to either side."""
    return F.floor(F.col(column) * F.lit(1e9) + 0.37) / F.lit(1e9)


def rounded(df):
    return df.select("win", "v", nine("rank").alias("rank"))


# ---------------------------------------------------------------- event relations

for _name, _f in RELATIONS.items():
    if _name in REL:
        query(("thin_" if _name in THINNINGS else "norm_events_") + _name, REL[_name])(_f)

# Grids reach the end of their logs: 30 days of events, 2,498 days of orders.
G10 = WindowGrid(0, 10 * DAY, 12 * HOUR, 40)
G8 = WindowGrid(0, 10 * DAY, 2 * DAY, 10)
G4 = WindowGrid(0, 4 * DAY, 2 * DAY, 13)
E90 = WindowGrid(0, 90 * DAY, 30 * DAY, 81)
KERNEL = {"tol": None, "max_iter": K}


def runs_of(spark, sf_dir, rel="handover", grid=G10):
    return tp.activity_runs(RELATIONS[rel](spark, sf_dir), grid)


@query("norm_events_orders", "select o_custkey src, o_orderkey dst, epoch_us(o_orderdate) - epoch_us(timestamp '1995-01-01') ts from orders union all select o_orderkey, o_custkey, epoch_us(o_orderdate) - epoch_us(timestamp '1995-01-01') from orders where o_custkey <> o_orderkey")
def _(spark, sf):
    return tp.normalize_events(table(spark, sf, "orders"), "o_custkey", "o_orderkey", "o_orderdate", directed=False, nulls="drop", t0="1995-01-01 00:00:00")


@query("window_grid", f"with ev as ({REL['handover']}), g as (select min(ts) t0, (max(ts) - min(ts) - {10 * DAY}) // {12 * HOUR} m from ev) select cast(i as integer) win, t0 + i * {12 * HOUR} t_lo, t0 + i * {12 * HOUR} + {10 * DAY} t_hi from (select t0, unnest(range(0, m + 1)) i from g)")
def _(spark, sf):
    return grid_from_events(RELATIONS["handover"](spark, sf), 10 * DAY, 12 * HOUR).frame(spark)


@query("window_graph", f"select distinct src, dst from ({REL['handover']}) where ts between {5 * DAY} and {15 * DAY}")
def _(spark, sf):
    return tp.window_graph(RELATIONS["handover"](spark, sf), 5 * DAY, 15 * DAY)


@query("window_graph_half_open", f"select distinct src, dst from ({REL['succession']}) where ts >= {30 * DAY} and ts < {60 * DAY}")
def _(spark, sf):
    return tp.window_graph(RELATIONS["succession"](spark, sf), 30 * DAY, 60 * DAY, "left")


@query("window_edges", f"with {windows_sql('handover', G10)} select cast(win as integer) win, src, dst from ed")
def _(spark, sf):
    return tp.window_edges(runs_of(spark, sf))


@query("window_vertices", f"with {windows_sql('handover', G10)}, {VX} select cast(win as integer) win, v from vx")
def _(spark, sf):
    return tp.window_vertices(tp.window_edges(runs_of(spark, sf)))


@query("window_vertices_global", f"with {windows_sql('topic', G4)}, {VX} select cast(w.win as integer) win, v.v from (select distinct win from ed) w, (select distinct v from vx) v")
def _(spark, sf):
    return tp.window_vertices(tp.window_edges(runs_of(spark, sf, "topic", G4)), "global")


for _rel, _grid in (("handover", G10), ("succession", E90), ("topic", G4), ("burst", G4)):
    _cte = windows_sql(_rel, _grid)
    query(f"assign_ranges_{_rel}", f"with {_cte} select src, dst, ts, cast(lo as integer) win_lo, cast(hi as integer) win_hi from al")(lambda spark, sf, r=_rel, g=_grid: assign_windows(RELATIONS[r](spark, sf), g))
    query(f"activity_runs_{_rel}", f"with {_cte}, {RUNS_SQL} select * from rn")(lambda spark, sf, r=_rel, g=_grid: runs_of(spark, sf, r, g))
    query(f"out_degrees_{_rel}", f"with {_cte} select cast(win as integer) win, src, count(*) deg from ed group by 1, 2")(lambda spark, sf, r=_rel, g=_grid: tp.out_degrees(runs_of(spark, sf, r, g)))


@query("assign_windows_exploded", f"with {windows_sql('turns', WindowGrid(0, 2, 1, 4))} select src, dst, ts, cast(unnest(range(lo, hi + 1)) as integer) win from al")
def _(spark, sf):
    return assign_windows(RELATIONS["turns"](spark, sf), WindowGrid(0, 2, 1, 4), explode=True)


#: Calendar quarters of the orders' seven years, in microseconds since 1995-01-01, ends shared.
_QUARTERS = [int((datetime(y, m, 1) - datetime(1995, 1, 1)).days) * DAY for y in range(1995, 2002) for m in (1, 4, 7, 10)]
QUARTERS = list(zip(_QUARTERS, _QUARTERS[1:], strict=False)) + [(_QUARTERS[-1], _QUARTERS[-1] + 92 * DAY)]


@query("assign_calendar_windows", f"select src, dst, ts, cast(i as integer) win from ({REL['succession']}), (values {', '.join(f'({i}, {a}, {b})' for i, (a, b) in enumerate(QUARTERS))}) w(i, a, b) where ts between a and b")
def _(spark, sf):
    return assign_windows(RELATIONS["succession"](spark, sf), grid_from_pairs(QUARTERS), explode=True)


@query("edge_multiplicity", f"with {windows_sql('nation_flow', E90)} select cast(win as integer) win, src, dst, count(*) n from (select src, dst, unnest(range(lo, hi + 1)) win from al) group by 1, 2, 3")
def _(spark, sf):
    return tp.edge_multiplicity(RELATIONS["nation_flow"](spark, sf), E90)


@query("out_degree_steps", f"""with {windows_sql('burst', G4)}, {RUNS_SQL}, st as (select src, win, sum(d) d from (select src, win_lo win, 1 d from rn union all select src, win_hi + 1, -1 from rn) group by 1, 2 having sum(d) <> 0)
select src, cast(win as integer) win, cast(sum(d) over (partition by src order by win) as bigint) deg from st""")
def _(spark, sf):
    return tp.out_degree_steps(runs_of(spark, sf, "burst", G4))


@query("adjacency_times", f"select src, dst, array_to_string(list(ts order by ts), ',') times from ({REL['nation_flow']}) group by 1, 2")
def _(spark, sf):
    return tp.build_temporal_adjacency(RELATIONS["nation_flow"](spark, sf)).select("src", "dst", F.array_join("times", ",").alias("times"))


@query("adjacency_packed", f"select src, array_to_string(list(dst order by dst, ts), ',') col, array_to_string(list(ts order by dst, ts), ',') time from ({REL['handover']}) group by 1")
def _(spark, sf):
    p = tp.pack_adjacency(tp.build_temporal_adjacency(RELATIONS["handover"](spark, sf)))
    return p.select("src", F.array_join("col", ",").alias("col"), F.array_join("time", ",").alias("time"))


@query("adjacency_parts", f"""with a as (select src, dst, count(*) n from ({REL['handover']}) group by 1, 2), c as (select *, cast(coalesce(sum(n) over (partition by src order by dst rows between unbounded preceding and 1 preceding), 0) // 20 as integer) part from a)
select src, part, count(*) neighbours, cast(sum(n) as bigint) times from c group by 1, 2""")
def _(spark, sf):
    p = tp.pack_adjacency(tp.build_temporal_adjacency(RELATIONS["handover"](spark, sf)), 20)
    return p.select("src", "part", F.size(F.array_distinct("col")).cast("long").alias("neighbours"), F.size("time").cast("long").alias("times"))


@query("adjacency_arrays", f"select count(distinct src) vertices, count(*) times, cast(sum(dst) as bigint) dsts from ({REL['handover']})")
def _(spark, sf):
    b = tp.packed_blocks(tp.build_temporal_adjacency(RELATIONS["handover"](spark, sf)))
    return b.agg(F.sum(F.expr("cast(size(rows) / 2 as long)")).alias("vertices"), F.sum(F.size("time")).alias("times"), F.sum(F.expr("aggregate(col, 0L, (s, x) -> s + x)")).alias("dsts"))


@query("adjacency_in", f"select dst src, src dst, count(*) n from ({REL['review']}) group by 1, 2")
def _(spark, sf):
    return tp.build_temporal_adjacency(RELATIONS["review"](spark, sf), "in").select("src", "dst", F.size("times").cast("long").alias("n"))


@query("active_neighbors", f"select distinct src, dst from ({REL['handover']}) where ts between {3 * DAY} and {9 * DAY}")
def _(spark, sf):
    return tp.active_neighbors(tp.build_temporal_adjacency(RELATIONS["handover"](spark, sf)), 3 * DAY, 9 * DAY)


# ---------------------------------------------------------------- blocks

def _block_sql(y, grid=G10):
    starts = bp.plan_blocks(grid, y).starts
    return "case " + " ".join(f"when win >= {s} then {b}" for b, s in sorted(enumerate(starts), reverse=True)) + " end"


def _event_blocks(y):
    return f"eb as (select distinct block, src, dst, ts, k from (select src, dst, ts, k, {_block_sql(y)} block from (select src, dst, ts, k, unnest(range(lo, hi + 1)) win from (select *, row_number() over () k from al))))"


@query("block_edges_y6", f"""with {windows_sql('handover', G10)}, b as (select src, dst, win, {_block_sql(6)} block from ed)
select cast(block as integer) block, src, dst, cast(min(win) as integer) win_lo, cast(max(win) as integer) win_hi from (select *, win - row_number() over (partition by block, src, dst order by win) isl from b) group by block, src, dst, isl""")
def _(spark, sf):
    return bp.materialize_blocks(runs_of(spark, sf), bp.plan_blocks(G10, 6))


@query("block_memory", f"""with {windows_sql('handover', G10)}, {_event_blocks(6)}, v as (select block, count(*) vertices from (select block, src v from eb union select block, dst from eb) group by 1), e as (select block, count(*) edges from eb group by 1)
select cast(block as integer) block, vertices, edges, 8 * (vertices + 1 + 2 * edges) bytes from v join e using (block)""")
def _(spark, sf):
    return ms.block_memory(bp.block_events(RELATIONS["handover"](spark, sf), G10, bp.plan_blocks(G10, 6)))


@query("block_vertices", f"""with {windows_sql('handover', G10)}, {_event_blocks(4)}, v as (select distinct block, v from (select block, src v from eb union select block, dst from eb))
select cast(block as integer) block, v, cast(row_number() over (partition by block order by v) - 1 as integer) local from v""")
def _(spark, sf):
    return bp.block_vertices(bp.block_events(RELATIONS["handover"](spark, sf), G10, bp.plan_blocks(G10, 4)))


_YS = (1, 2, 4, 6, 8, 16, 32)
_rep = " union all ".join(f"select {y} y, (select count(*) from (select distinct k, {_block_sql(y)} block from w)) stored, (select count(*) from ev) events" for y in _YS)


@query("replication_by_y", f"with {windows_sql('handover', G10)}, w as (select k, unnest(range(lo, hi + 1)) win from (select *, row_number() over () k from al)), r as ({_rep}) select y, stored, cast(events as bigint) events, round(stored / events, 9) factor from r")
def _(spark, sf):
    e = RELATIONS["handover"](spark, sf)
    out = None
    for y in _YS:
        r = ms.replication(bp.block_events(e, G10, bp.plan_blocks(G10, y)), e).select(F.lit(y).alias("y"), "stored", "events", F.round("factor", 9).alias("factor"))
        out = r if out is None else out.union(r)
    return out


@query("traversal_overhead", f"""with {windows_sql('handover', G10)}, {_event_blocks(6)}, be as (select block, count(*) block_edges from eb group by 1), n as (select win, count(*) edges, {_block_sql(6)} block from ed group by win)
select cast(win as integer) win, block_edges, edges, round(block_edges / edges, 9) overhead from n join be using (block)""")
def _(spark, sf):
    plan = bp.plan_blocks(G10, 6)
    t = ms.traversal_overhead(bp.block_events(RELATIONS["handover"](spark, sf), G10, plan), runs_of(spark, sf), plan)
    return t.withColumn("overhead", F.round("overhead", 9))


@query("blocks_by_edges", f"with {windows_sql('growth', G10)} select cast(win as integer) win, count(*) n from (select unnest(range(lo, hi + 1)) win from al) group by 1")
def _(spark, sf):
    w = bp.edges_per_window(RELATIONS["growth"](spark, sf), G10)
    return spark.createDataFrame(list(enumerate(w)), "win int, n long")


_ALIVE = f"with {windows_sql('growth', G10)}, wt as (select win, count(*) n from (select unnest(range(lo, hi + 1)) win from al) group by 1), cu as (select win, n, sum(n) over (order by win) c, sum(n) over () t from wt)"


@query("plan_by_edges", f"""{_ALIVE}, st as (select 0 s union select min(win) + 1 from cu, (select unnest(range(1, 6)) b) where c * 6 >= t * b group by b having min(win) + 1 < {G10.count})
select cast(row_number() over (order by s) - 1 as integer) block, cast(s as integer) "first", cast(coalesce(lead(s) over (order by s), {G10.count}) - 1 as integer) "last" from st""")
def _(spark, sf):
    plan = bp.plan_blocks(G10, 6, "edges", bp.edges_per_window(RELATIONS["growth"](spark, sf), G10))
    return spark.createDataFrame([(b, plan.windows(b)[0], plan.windows(b)[-1]) for b in range(plan.blocks)], "block int, first int, last int")


_BUDGETS = (200_000, 500_000, 2_000_000)
_worst = " union all ".join(f"select {y} y, max(n) worst from (select block, count(distinct k) n from (select k, {_block_sql(y)} block from kw) group by 1)" for y in range(1, G10.count + 1))


@query("blocks_for_memory", f"""with {windows_sql('handover', G10)}, kw as materialized (select k, unnest(range(lo, hi + 1)) win from (select *, row_number() over () k from al)), ws as ({_worst}), bs as (select unnest([{', '.join(map(str, _BUDGETS))}]) bytes)
select cast(bytes as bigint) bytes, cast(coalesce((select min(y) from ws where (8 * 4 + 16 * 2) * worst <= bytes), {G10.count}) as integer) blocks from bs""")
def _(spark, sf):
    seen = bp.histogram(RELATIONS["handover"](spark, sf), G10)
    return spark.createDataFrame([(b, bp.blocks_for_memory(seen, G10, b)) for b in _BUDGETS], "bytes long, blocks int")


def _pieces_sql(p, lanes=1):
    """Pieces of two-window units in one block: each a group of units, numbered in order of first window."""
    unit = f"least(win // 2, {(G10.count - 1) // 2})"
    last = (G10.count - 1) // 2
    group = {"simple": "u", "static": f"u * {min(8, last + 1)} // {last + 1}", "auto": "floor(b / greatest(1.0, t / 24.0))"}[p]
    order = "n desc, f" if p == "auto" else "f"
    return f"""{_ALIVE}, un as (select {unit} u, min(win) f, max(win) l, sum(n) n, min(c - n) b, max(t) t from cu group by 1), pc as (select {group} g, min(f) f, max(l) l, sum(n) n from un group by 1)
select cast(row_number() over (order by {order}) - 1 as integer) chunk, 0 block, cast(f as integer) "first", cast(l as integer) "last" from pc"""


for _p in ("auto", "simple", "static"):
    @query(f"partitioner_chunks_{_p}", _pieces_sql(_p))
    def _(spark, sf, p=_p):
        w = bp.edges_per_window(RELATIONS["growth"](spark, sf), G10)
        return spark.createDataFrame([(i, *c) for i, c in enumerate(bp.chunks(bp.plan_blocks(G10, 1), p, 8, 2, w))], "chunk int, block int, first int, last int")


#: 80 windows of the shipping log.
E80 = WindowGrid(0, 90 * DAY, 30 * DAY, 79)


@query("lane_schedule", f"""with al as (select * from (select case when ts <= {E80.delta} then 0 else (ts - {E80.delta} + {E80.slide} - 1) // {E80.slide} end lo, least({E80.last}, ts // {E80.slide}) hi from ({REL['succession']})) where lo <= hi),
n as (select win, count(*) events from (select unnest(range(lo, hi + 1)) win from al) group by 1)
select cast(win % 10 as integer) batch, cast(win // 10 as integer) lane, cast(win as integer) win, events from n""")
def _(spark, sf):
    """The batch and lane of every window, and how many events are alive there."""
    plan = [(r, j, w) for r, b in enumerate(bp.lane_schedule(range(E80.count), 8)) for j, w in enumerate(b) if w is not None]
    n = assign_windows(RELATIONS["succession"](spark, sf), E80).groupBy("win_lo", "win_hi").agg(F.count("*").alias("n"))
    n = n.select(F.explode(F.expr("sequence(win_lo, win_hi)")).alias("win"), "n").groupBy("win").agg(F.sum("n").alias("events"))
    return n.join(F.broadcast(spark.createDataFrame(plan, "batch int, lane int, win int")), "win").select("batch", "lane", "win", "events")  # 80 rows


# ---------------------------------------------------------------- ranks

@query("uniform_start", f"with {windows_sql('handover', G8)}, {VX} select cast(win as integer) win, v, round(1.0::double / count(*) over (partition by win), 12) rank from vx")
def _(spark, sf):
    return uniform_start(tp.window_vertices(tp.window_edges(runs_of(spark, sf, grid=G8)))).select("win", "v", F.round("rank", 12).alias("rank"))


def _ranked(rel, grid, directed=True, config=None, **kernel):
    def run(spark, sf):
        e = RELATIONS[rel](spark, sf)
        if not directed:
            e = e.union(e.where("src <> dst").selectExpr("dst", "src", "ts"))
        return rounded(rank_windows(e, grid, config or RunConfig(start="full"), **{**KERNEL, **kernel}))

    return run


query("rank_full_k", ranks_sql("handover", G10))(_ranked("handover", G10))
query("rank_uniform_dangling_k", ranks_sql("burst", G4, dangling="uniform"))(_ranked("burst", G4, dangling="uniform"))
query("rank_self_dangling_k", ranks_sql("burst", G4, dangling="self"))(_ranked("burst", G4, dangling="self"))
query("rank_undirected_k", ranks_sql("handover", G8, directed=False))(_ranked("handover", G8, directed=False))
query("rank_bipartite_k", ranks_sql("review", E90))(_ranked("review", E90))
query("rank_trade_k", ranks_sql("trade", E90, dangling="uniform"))(_ranked("trade", E90, dangling="uniform"))
query("rank_topic_k", ranks_sql("topic", G4))(_ranked("topic", G4, config=RunConfig(start="full", lanes=4, partitioner="simple", grain=6)))
query("rank_links_k", ranks_sql("links", WindowGrid(0, 50, 25, 8)))(_ranked("links", WindowGrid(0, 50, 25, 8)))
query("rank_turns_k", ranks_sql("turns", WindowGrid(0, 2, 1, 4)))(_ranked("turns", WindowGrid(0, 2, 1, 4)))
query("rank_nation_flow_k", ranks_sql("nation_flow", E90))(_ranked("nation_flow", E90))
query("rank_succession_k", ranks_sql("succession", E90))(_ranked("succession", E90, config=RunConfig(start="full", blocks=3, lanes=2)))
query("rank_lanes_consecutive_k", ranks_sql("handover", G10))(_ranked("handover", G10, config=RunConfig(lanes=8, lane_order="consecutive", blocks=1, partitioner="static", slots=1)))
_GLOBAL = "vx as materialized (select w.win, v.v from (select distinct win from ed) w, (select src v from ed union select dst from ed) v)"
query("rank_global_scope_k", ranks_sql("burst", G4, vertices=_GLOBAL))(_ranked("burst", G4, config=RunConfig(level="nested", blocks=1, lanes=14, start="full"), scope="global"))
_BLOCK = f"bx as (select distinct {_block_sql(3, G4)} block, win, src, dst from ed), vx as materialized (select w.win, v.v from (select distinct block, win from bx) w join (select block, src v from bx union select block, dst from bx) v using (block))"
query("rank_block_scope_k", ranks_sql("burst", G4, vertices=_BLOCK))(_ranked("burst", G4, config=RunConfig(level="nested", blocks=3, lanes=5, start="full"), scope="block"))


def cold_windows(grid, c: RunConfig) -> set[int]:
    """Windows that start cold: the first of every lane of every piece, or block."""
    plan = bp.plan_blocks(grid, c.blocks)
    if c.carry_across_blocks:
        return {0}
    if c.level == "window":
        return {p[0] for x in bp.chunks(plan, c.partitioner, c.slots, c.grain, None, c.lanes) for p in bp.regions(range(x.first, x.last + 1), x.lanes)}
    return {p[0] for b in range(plan.blocks) for p in bp.regions(plan.windows(b), c.lanes)}


_G3 = WindowGrid(0, 10 * DAY, 4 * DAY, 5)
_G16 = WindowGrid(0, 10 * DAY, 32 * HOUR, 15)
_G25 = WindowGrid(0, 10 * DAY, 20 * HOUR, 24)
for _name, _rel, _grid, _k, _config in (
    ("rank_warm_chain_k", "handover", G8, 4, RunConfig(partitioner="static", slots=1)),
    ("rank_window_level_k", "handover", G8, 4, RunConfig(blocks=2, partitioner="static", slots=2)),
    ("rank_simple_grain_k", "growth", G8, 4, RunConfig(partitioner="simple", grain=3)),
    ("rank_nested_k", "handover", G8, 4, RunConfig(level="nested", blocks=2, lanes=2)),
    ("rank_nested_static_k", "handover", _G3, 3, RunConfig(level="nested", blocks=3, partitioner="static", slots=3)),
    ("rank_kernel_level_k", "handover", _G3, 4, RunConfig(level="kernel", blocks=2)),
    ("rank_kernel_grain_k", "handover", _G3, 3, RunConfig(level="kernel", blocks=2, lanes=2, partitioner="simple", grain=50)),
    ("rank_carry_across_blocks_k", "handover", _G3, 4, RunConfig(level="kernel", blocks=2, carry_across_blocks=True)),
    ("rank_lanes8_k", "handover", _G16, 3, RunConfig(partitioner="static", slots=1, lanes=8)),
    ("rank_lanes16_k", "handover", _G16, 3, RunConfig(partitioner="static", slots=1, lanes=16)),
    ("rank_lanes_dealt_k", "handover", _G16, 3, RunConfig(blocks=2, partitioner="static", slots=4, lanes=4)),
    ("untuned_k", "handover", _G25, 2, RunConfig.bare()),
):
    query(_name, chain_sql(_rel, _grid, cold_windows(_grid, _config), _k))(_ranked(_rel, _grid, config=_config, max_iter=_k))
query("rank_push_k", ranks_sql("burst", G4))(_ranked("burst", G4, config=RunConfig(start="full", lanes=4), orient="push"))


@query("rank_backward_k", chain_sql("handover", G8, {10}, 3, back=True))
def _(spark, sf):
    """Windows from the last to the first, each warmed by the one after it."""
    return rounded(rank_windows(RELATIONS["handover"](spark, sf), G8, RunConfig(partitioner="static", slots=1, visit="backward"), tol=None, max_iter=3))


@query("degree_centrality", f"with {windows_sql('handover', G10)}, {VX}, t as (select win, count(*) n from ed group by 1), i as (select win, dst v, count(*) c from ed group by 1, 2) select cast(win as integer) win, v, round(coalesce(c, 0) / n, 9) share from vx join t using (win) left join i using (win, v)")
def _(spark, sf):
    """Another analysis on the same pieces."""
    r = rank_windows(RELATIONS["handover"](spark, sf), G10, RunConfig(blocks=4, lanes=2), analysis=degree_block)
    return r.select("win", "v", F.round("rank", 9).alias("share"))


@query("offline_k", ranks_sql("handover", _G3, 4))
def _(spark, sf):
    return rounded(offline_rank(RELATIONS["handover"](spark, sf), _G3, tol=None, max_iter=4))


@query("offline_task_k", ranks_sql("handover", _G3, 4))
def _(spark, sf):
    return rounded(offline_rank(RELATIONS["handover"](spark, sf), _G3, engine="task", tol=None, max_iter=4))


@query("offline_pruned_k", ranks_sql("growth", _G3, 4))
def _(spark, sf):
    """From a store that is partitioned by day: a window reads its own days only."""
    path = f"{shared_dir(spark)}/pinned/days-{uuid4().hex}"
    write_event_store(RELATIONS["growth"](spark, sf), path, DAY)
    source = lambda lo, hi: read_event_slice(spark, path, DAY, lo, hi)
    return rounded(offline_rank(None, _G3, source, engine="task", tol=None, max_iter=4))


@query("streaming_k", chain_sql("handover", _G3, {0}, 4))
def _(spark, sf):
    return rounded(streaming_rank(RELATIONS["handover"](spark, sf), _G3, tol=None, max_iter=4))


@query("streaming_task_k", chain_sql("handover", _G3, {0}, 4))
def _(spark, sf):
    return rounded(streaming_rank(RELATIONS["handover"](spark, sf), _G3, engine="task", tol=None, max_iter=4))


def _settled(rel, grid, k=40):
    """Ranks after so many steps that six digits stand."""
    return f"with {windows_sql(rel, grid)},\n{steps_sql(k)}\nselect cast(win as integer) win, v, floor(p * 1e6 + 0.37) / 1e6 rank from r{k}"


def _six(df):
    return df.select("win", "v", (F.floor(F.col("rank") * 1e6 + 0.37) / 1e6).alias("rank"))


for _start in ("carry", "renormalise", "uniform"):
    @query(f"streaming_{_start}", _settled("handover", _G3))
    def _(spark, sf, s=_start):
        return _six(streaming_rank(RELATIONS["handover"](spark, sf), _G3, start=s, engine="task", tol=1e-11, max_iter=300))


@query("streaming_frontier", _settled("handover", _G3))
def _(spark, sf):
    return _six(streaming_rank(RELATIONS["handover"](spark, sf), _G3, update="frontier", engine="task", tol=1e-11, max_iter=300))


@query("pagerank_one_graph_k", f"""with ed as materialized (select distinct 0 win, src, dst from ({REL['handover']}) where ts between 0 and {10 * DAY}), {steps_sql(K)} select v, floor(p * 1e9 + 0.37) / 1e9 rank from r{K}""")
def _(spark, sf):
    r = pagerank(tp.window_graph(RELATIONS["handover"](spark, sf), 0, 10 * DAY), **KERNEL)
    return r.select("v", nine("rank").alias("rank"))


@query("pagerank_exact", f"""with ed as materialized (select distinct 0 win, src, dst from ({REL['nation_flow']})), {steps_sql(40)} select v, round(p, 7) rank from r40""")
def _(spark, sf):
    return pagerank_exact(RELATIONS["nation_flow"](spark, sf)).select("v", F.round("rank", 7).alias("rank"))


for _norm in ("l1", "l2", "linf"):
    @query(f"pagerank_converged_{_norm}", f"""with ed as materialized (select distinct 0 win, src, dst from ({REL['nation_flow']})), {steps_sql(40)} select v, round(p, 6) rank from r40""")
    def _(spark, sf, n=_norm):
        return pagerank(RELATIONS["nation_flow"](spark, sf), tol=1e-9, norm=n, check_every=2).select("v", F.round("rank", 6).alias("rank"))


@query("warm_vector", f"""with {windows_sql('handover', G8)}, {steps_sql(4)}, o as (select vx.win, vx.v, r.p from vx join r4 r on r.win = vx.win - 1 and r.v = vx.v), t as (select win, sum(p) s, count(*) c from o group by 1)
select cast(vx.win as integer) win, vx.v, floor(coalesce(c::double / n * p / s, 1.0::double / n) * 1e9 + 0.37) / 1e9 rank from vx join nn using (win) left join o on o.win = vx.win and o.v = vx.v left join t on t.win = vx.win where vx.win > 0""")
def _(spark, sf):
    e = RELATIONS["handover"](spark, sf)
    r = rank_windows(e, G8, RunConfig(start="full"), tol=None, max_iter=4)
    return rounded(warm_start(tp.window_vertices(tp.window_edges(tp.activity_runs(e, G8))), r).where("win > 0"))


# ---------------------------------------------------------------- measures

for _name, _rel, _bucket in (("hour", "growth", HOUR), ("day", "burst", DAY), ("month", "succession", 30 * DAY)):
    query(f"edge_histogram_{_name}", f"select ts // {_bucket} bucket, count(*) n from ({REL[_rel]}) group by 1")(lambda spark, sf, r=_rel, b=_bucket: ms.edge_histogram(RELATIONS[r](spark, sf), b))


@query("window_imbalance", f"with {windows_sql('burst', G4)}, n as (select win, count(*) e, row_number() over (order by count(*) desc, win) r from ed group by 1) select count(*) windows, round(avg(e), 9) mean, max(e) most, round(max(e) / avg(e), 9) imbalance, round(sum(e) filter (r <= 2) / sum(e), 9) top2 from n")
def _(spark, sf):
    return ms.window_imbalance(runs_of(spark, sf, "burst", G4)).select("windows", F.round("mean", 9).alias("mean"), "most", F.round("imbalance", 9).alias("imbalance"), F.round("top2", 9).alias("top2"))


@query("degree_skew", f"with {windows_sql('trade', E90)}, d as (select win, dst, count(*) d from ed group by 1, 2) select cast(win as integer) win, count(*) vertices, round(avg(d), 9) mean, max(d) most, round(max(d) / avg(d), 9) skew, round(quantile_cont(d, 0.9), 9) p90 from d group by 1")
def _(spark, sf):
    d = ms.degree_skew(runs_of(spark, sf, "trade", E90), "dst")
    return d.select("win", "vertices", F.round("mean", 9).alias("mean"), "most", F.round("skew", 9).alias("skew"), F.round("p90", 9).alias("p90"))


@query("window_overlap", f"""with {windows_sql('growth', G8)}, {VX}, nv as (select win, count(*) n from vx group by 1), ne as (select win, count(*) n from ed group by 1),
sv as (select a.win, count(*) s from vx a join vx b on a.win = b.win + 1 and a.v = b.v group by 1), se as (select a.win, count(*) s from ed a join ed b on a.win = b.win + 1 and a.src = b.src and a.dst = b.dst group by 1)
select cast(sv.win as integer) win, sv.s shared_v, round(sv.s / (x.n + y.n - sv.s), 9) jaccard_v, se.s shared_e, round(se.s / (p.n + q.n - se.s), 9) jaccard_e
from sv join se using (win) join nv x on x.win = sv.win join nv y on y.win = sv.win - 1 join ne p on p.win = sv.win join ne q on q.win = sv.win - 1""")
def _(spark, sf):
    o = ms.window_overlap(runs_of(spark, sf, "growth", G8))
    return o.select("win", "shared_v", F.round("jaccard_v", 9).alias("jaccard_v"), "shared_e", F.round("jaccard_e", 9).alias("jaccard_e"))


@query("rank_mass", f"with {windows_sql('burst', G4)}, {steps_sql(K)} select cast(win as integer) win, round(sum(p), 9) mass, count(*) vertices from r{K} group by 1")
def _(spark, sf):
    return ms.rank_mass(rank_windows(RELATIONS["burst"](spark, sf), G4, RunConfig(start="full"), **KERNEL)).select("win", F.round("mass", 9).alias("mass"), "vertices")


def residual_sql(rel, grid, k, tol) -> str:
    """Common table expressions it (win, iterations): the first step whose summed change is within ``tol``, of a cold start."""
    res = " union all ".join(f"select a.win, {i} i, sum(abs(a.p - b.p)) r from r{i} a join r{i - 1} b using (win, v) group by 1" for i in range(1, k + 1))
    return f"{windows_sql(rel, grid)}, {steps_sql(k)}, rs as ({res}), it as (select win, min(i) iterations from rs where r <= {tol} group by 1)"


@query("residuals", f"with {windows_sql('burst', G4)}, {steps_sql(K + 1)} select cast(a.win as integer) win, round(sum(abs(a.p - b.p)), 9) residual from r{K + 1} a join r{K} b using (win, v) group by 1")
def _(spark, sf):
    e = RELATIONS["burst"](spark, sf)
    runs = tp.activity_runs(e, G4)
    r = rank_windows(e, G4, RunConfig(start="full"), runs=runs, **KERNEL)
    return ms.residuals(r, runs).select("win", F.round("residual", 9).alias("residual"))


def _two(spark, sf):
    """The same windows after few and after more steps, at two levels."""
    e = RELATIONS["handover"](spark, sf)
    a = rank_windows(e, G8, RunConfig(lanes=4, start="full"), tol=None, max_iter=2)
    return rounded(a), rounded(rank_windows(e, G8, RunConfig(level="nested", blocks=1, lanes=G8.count, start="full"), **KERNEL))


_AB = f"with {windows_sql('handover', G8)}, {steps_sql(K)}, ab as (select a.win, a.v, floor(a.p * 1e9 + 0.37) / 1e9 p, floor(b.p * 1e9 + 0.37) / 1e9 q from r2 a join r{K} b using (win, v))"


@query("agreement", f"""{_AB}, pl as (select *, row_number() over (partition by win order by p desc, v) i, row_number() over (partition by win order by q desc, v) j from ab)
select cast(win as integer) win, round(max(abs(p - q)), 9) max_diff, round(sum(abs(p - q)), 8) l1, 0::bigint one_sided, round(count(*) filter (i <= 10 and j <= 10) / 10, 9) top from pl group by 1""")
def _(spark, sf):
    return ms.agreement(*_two(spark, sf)).select("win", F.round("max_diff", 9).alias("max_diff"), F.round("l1", 8).alias("l1"), "one_sided", F.round("top", 9).alias("top"))


@query("kendall_tau", f"{_AB} select cast(x.win as integer) win, round(sum(sign(x.p - y.p) * sign(x.q - y.q)) / count(*), 9) tau from ab x join ab y on x.win = y.win and x.v < y.v group by 1")
def _(spark, sf):
    return ms.kendall_tau(*_two(spark, sf)).select("win", F.round("tau", 9).alias("tau"))


@query("iterations_by_window", f"with {residual_sql('handover', G10, 14, 1e-6)} select cast(win as integer) win, cast(iterations as integer) iterations from it")
def _(spark, sf):
    return ms.iterations_by_window(rank_windows(RELATIONS["handover"](spark, sf), G10, RunConfig(start="full", lanes=4), tol=1e-6))


@query("edge_visits", f"""with {residual_sql('handover', G10, 14, 1e-6)}, br as (select {_block_sql(4)} block, src, dst, win, win - row_number() over (partition by {_block_sql(4)}, src, dst order by win) isl from ed),
be as (select block, count(*) e from (select distinct block, src, dst, isl from br) group by 1) select cast(block as integer) block, cast(sum(iterations) * max(e) as bigint) visits from (select *, {_block_sql(4)} block from it) join be using (block) group by 1""")
def _(spark, sf):
    plan, e = bp.plan_blocks(G10, 4), RELATIONS["handover"](spark, sf)
    runs = tp.activity_runs(e, G10)
    ranks = rank_windows(e, G10, RunConfig(lanes=2, start="full"), plan=plan, runs=runs, tol=1e-6)
    return ms.edge_visits(ranks, bp.materialize_blocks(runs, plan), plan)


_visits = " union all ".join(f"select {y} y, sum(e * w) visits from (select block, count(distinct k) e, count(distinct win) w from (select k, win, {_block_sql(y)} block from w) group by 1)" for y in (1, 2, 4, 6, 8, 16, 32))


@query("speedup", f"with {windows_sql('handover', G10)}, w as materialized (select k, unnest(range(lo, hi + 1)) win from (select *, row_number() over () k from al)), x as ({_visits}) select 'blocks' run_id, 'y' || y \"method\", round((select visits from x where y = 1) / visits, 9) speedup from x")
def _(spark, sf):
    """Edges that a sweep over all windows reads, against the undivided log."""
    rows = [r for r in wl.run_x5(spark, sf, _YS, "handover", grid=G10, timed=False).collect() if r.metric == "visits_per_sweep"]
    d = ms.metric_rows(spark, [("blocks", r.method, {}, "visits", r.value) for r in rows])
    return ms.speedup(d, "y1", "visits").withColumn("speedup", F.round("speedup", 9))


def converged_sql(rel, grid, cold, k, tol) -> str:
    """Common table expressions st (win, i): steps of every window until its summed change is within ``tol``, at most ``k``,
    where each window starts from the final ranks of the one before unless it is in ``cold``."""
    out = [windows_sql(rel, grid), VX, "dg as materialized (select win, src v, count(*) d from ed group by 1, 2)", "nn as materialized (select win, count(*) n from vx group by 1)"]
    for w in range(grid.count):
        if w in cold:
            out.append(f"c{w}_0 as materialized (select v, cast(1 as double) / n p from vx join nn on vx.win = nn.win where vx.win = {w})")
        else:
            out.append(
                f"""o{w} as (select v.v, p from (select v from vx where win = {w}) v join f{w - 1} using (v)),
c{w}_0 as materialized (select v.v, coalesce((select count(*) from o{w})::double / n * p / (select sum(p) from o{w}), cast(1 as double) / n) p
  from (select v from vx where win = {w}) v left join o{w} using (v), (select n from nn where win = {w}))"""
            )
        for i in range(1, k + 1):
            out.append(
                f"""c{w}_{i} as materialized (select v.v, 0.15::double / n + 0.85::double * coalesce(s, 0) p from (select v from vx where win = {w}) v left join
  (select ed.dst v, sum(p / d) s from ed join c{w}_{i - 1} r on r.v = ed.src join dg on dg.win = {w} and dg.v = ed.src where ed.win = {w} group by 1) s using (v), (select n from nn where win = {w}))"""
            )
        res = " union all ".join(f"select {i} i, sum(abs(a.p - b.p)) r from c{w}_{i} a join c{w}_{i - 1} b using (v)" for i in range(1, k + 1))
        out.append(f"k{w} as materialized (select coalesce(min(i), {k}) i from ({res}) where r <= {tol})")
        out.append(f"f{w} as materialized ({' union all '.join(f'select v, p from c{w}_{i} where (select i from k{w}) = {i}' for i in range(1, k + 1))})")
    out.append(f"st as ({' union all '.join(f'select {w} win, i from k{w}' for w in range(grid.count))})")
    return ", ".join(out)


@query("init_gain", f"""select 'handover' run_id, 'iterations' metric, round(f.k / w.k, 9) gain
from (with {converged_sql('handover', G8, set(range(G8.count)), 10, 1e-4)} select sum(i) k from st) f, (with {converged_sql('handover', G8, {0}, 10, 1e-4)} select sum(i) k from st) w""")
def _(spark, sf):
    """Iterations of cold over warm starts."""
    e, rows = RELATIONS["handover"](spark, sf), []
    for start in ("full", "warm"):
        r = rank_windows(e, G8, RunConfig(partitioner="static", slots=1, start=start), tol=1e-4)
        rows.append(("handover", start, {}, "iterations", float(ms.iterations_by_window(r).agg(F.sum("iterations")).first()[0])))
    return ms.init_gain(ms.metric_rows(spark, rows)).withColumn("gain", F.round("gain", 9))


_ADVISED = (("handover", G10), ("burst", G4), ("growth", WindowGrid(0, 10 * DAY, 108 * 60_000_000, 266)), ("handover", WindowGrid(0, 15 * DAY, 15 * DAY, 1)))


def _advice_sql(i, rel, g):
    y = max(1, min(8, g.count // 4))
    return f"""select {i} i, '{rel}' relation, {g.count} windows, case when {g.count} <= 2 or ({g.count} > 4 and 2 * top > total) then 'kernel' when {g.count} >= 32 and most < 1000000 then 'window' else 'nested' end "level",
'auto' partitioner, {y} blocks, {max(1, min(16, g.count // (8 * y)))} lanes, 2 grain from (with {windows_sql(rel, g)}, n as (select win, count(*) n from (select unnest(range(lo, hi + 1)) win from al) group by 1)
select sum(n) total, max(n) most, sum(n) filter (r <= 2) top from (select n, row_number() over (order by n desc) r from n))"""


@query("advisor", "select relation, windows, \"level\", partitioner, blocks, lanes, grain from (" + " union all ".join(_advice_sql(i, *x) for i, x in enumerate(_ADVISED)) + ")")
def _(spark, sf):
    rows = []
    for rel, grid in _ADVISED:
        c = suggest_config(RELATIONS[rel](spark, sf), grid, 8)
        rows.append((rel, grid.count, c.level, c.partitioner, c.blocks, c.lanes, c.grain))
    return spark.createDataFrame(rows, "relation string, windows int, level string, partitioner string, blocks int, lanes int, grain int")


# ---------------------------------------------------------------- experiments: counts only, no clocks

_X1 = (("handover", 1), ("growth", 1), ("burst", 1), ("spiky", 1), ("succession", 30), ("review", 30), ("trade", 30))


@query("x1_distribution", " union all ".join(f"select '{r}' relation, {d} \"days\", count(*) buckets, max(n) most, round(avg(n), 9) mean, round(max(n) / avg(n), 9) ratio from (select ts // {d * DAY} b, count(*) n from ({REL[r]}) group by 1)" for r, d in _X1))
def _(spark, sf):
    out = None
    for rel, days in _X1:
        h = ms.edge_histogram(RELATIONS[rel](spark, sf), days * DAY).agg(F.count("*").alias("buckets"), F.max("n").alias("most"), F.round(F.avg("n"), 9).alias("mean"), F.round(F.max("n") / F.avg("n"), 9).alias("ratio"))
        h = h.select(F.lit(rel).alias("relation"), F.lit(days).alias("days"), "*")
        out = h if out is None else out.union(h)
    return out


def _counts(df, *metrics):
    """(run_id, method, metric, value) of a workload without its seconds."""
    return df.where(F.col("metric").isin(*metrics)).select("run_id", "method", "metric", "value")


for _case in wl.X2:
    query(f"x2_{_case}")(lambda spark, sf, c=_case: _counts(wl.run_x2(spark, sf, (c,)), "iterations", "max_diff"))
query("x3_warm_start")(lambda spark, sf: _counts(wl.run_x3(spark, sf, timed=False), "iterations"))
query("x4_partitioners")(lambda spark, sf: _counts(wl.run_x4(spark, sf, grains=(1, 8, 64, 256)), "iterations", "pieces", "cold", "imbalance"))


@query("x5_blocks", f"""with {windows_sql('growth', G10)}, w as materialized (select k, src, dst, unnest(range(lo, hi + 1)) win from (select *, row_number() over () k from al)), x as ({' union all '.join(f"select {y} y, sum(e) stored, sum(e * w) visits, sum(8 * (v + 1 + 2 * e)) bytes from (select block, count(distinct k) e, count(distinct win) w from (select k, win, {_block_sql(y)} block from w) group by 1) join (select block, count(distinct v) v from (select {_block_sql(y)} block, unnest([src, dst]) v from w) group by 1) using (block)" for y in (1, 2, 4, 6, 8, 16, 32, 41))})
select 'x5' run_id, 'y' || y "method", m.metric, cast(case m.metric when 'stored' then stored when 'visits_per_sweep' then visits else bytes end as double) "value" from x, (select unnest(['stored', 'visits_per_sweep', 'bytes']) metric) m""")
def _(spark, sf):
    return _counts(wl.run_x5(spark, sf, (1, 2, 4, 6, 8, 16, 32, 41), grid=G10, timed=False), "stored", "visits_per_sweep", "bytes")


query("x6_few_windows")(lambda spark, sf: _counts(wl.run_x6(spark, sf, tol=1e-3), "iterations", "pieces", "cold"))
_H672 = WindowGrid(0, 2 * DAY, HOUR, 672)


@query("x7_many_windows", f"with {residual_sql('handover', _H672, 24, 1e-4)} select count(*) windows, cast(sum(iterations) as bigint) iterations, cast(max(iterations) as integer) most from it")
def _(spark, sf):
    r = rank_windows(RELATIONS["handover"](spark, sf), _H672, RunConfig(start="full", blocks=32, lanes=4), tol=1e-4)
    return ms.iterations_by_window(r).agg(F.count("*").alias("windows"), F.sum("iterations").alias("iterations"), F.max("iterations").alias("most"))


query("x8_best")(lambda spark, sf: _counts(wl.run_x8(spark, sf), "iterations"))
query("x9_guideline")(lambda spark, sf: ms.regret(wl.run_x9(spark, sf), "suggested", "iterations").select("run_id", "best", F.round("regret", 9).alias("regret")))
query("x10_lanes")(lambda spark, sf: _counts(wl.run_x10(spark, sf, timed=False), "iterations", "cold"))


def _log_grids():
    return [(name, rel, d, s) for name in wl.GRIDS for rel, d, s in wl.grid_for(name)]


_SPAN = {"burst": 30, "growth": 30, "succession": 2499, "review": 2499}


def _grid_of(rel, d, s):
    return WindowGrid(0, d, s, -(-(_SPAN[rel] * DAY - d) // s))


@query("x11_grids", " union all ".join(f"select '{n}' log, '{r}' relation, {d // HOUR} delta_hours, {s // HOUR} slide_hours, {_grid_of(r, d, s).count} windows, count(*) events, cast(sum(hi - lo + 1) as bigint) alive from (with {windows_sql(r, _grid_of(r, d, s)).replace('ed as materialized', 'ed as')} select * from al)" for n, r, d, s in _log_grids()))
def _(spark, sf):
    """Every setting of every log's stand-in, over the whole log: windows, events inside, and events alive summed over windows."""
    out = None
    for name, rel, d, s in _log_grids():
        g = _grid_of(rel, d, s)
        a = assign_windows(RELATIONS[rel](spark, sf), g).agg(F.count("*").alias("events"), F.sum(F.expr("cast(win_hi - win_lo + 1 as long)")).alias("alive"))
        a = a.select(F.lit(name).alias("log"), F.lit(rel).alias("relation"), F.lit(d // HOUR).alias("delta_hours"), F.lit(s // HOUR).alias("slide_hours"), F.lit(g.count).alias("windows"), "events", "alive")
        out = a if out is None else out.union(a)
    return out


query("x11_ranked")(lambda spark, sf: _counts(wl.run_x11(spark, sf, logs=("questions",)), "iterations"))


# ---------------------------------------------------------------- downstream

_R = f"{windows_sql('handover', G8)}, {steps_sql(K)}, pl as (select cast(win as integer) win, v, floor(p * 1e9 + 0.37) / 1e9 rank, row_number() over (partition by win order by floor(p * 1e9 + 0.37) / 1e9 desc, v) place from r{K})"


def _ranks8(spark, sf):
    return rounded(rank_windows(RELATIONS["handover"](spark, sf), G8, RunConfig(start="full", lanes=4), **KERNEL))


@query("topk_per_window", f"with {_R} select win, v, rank, cast(place as integer) place from pl where place <= 10")
def _(spark, sf):
    return ds.top_k_per_window(_ranks8(spark, sf), 10)


@query("rank_change", f"with {_R} select a.win, a.v, round(a.rank - b.rank, 9) delta, cast(b.place - a.place as integer) position_delta from pl a join pl b on a.win = b.win + 1 and a.v = b.v")
def _(spark, sf):
    return ds.rank_change(_ranks8(spark, sf)).withColumn("delta", F.round("delta", 9))


@query("rank_series", f"with {_R} select v, max(rank) filter (win = 0) w0, max(rank) filter (win = 3) w3, max(rank) filter (win = 7) w7 from pl where win in (0, 3, 7) group by 1")
def _(spark, sf):
    return ds.rank_series(_ranks8(spark, sf).where("win in (0, 3, 7)"), [0, 3, 7]).select("v", F.col("0").alias("w0"), F.col("3").alias("w3"), F.col("7").alias("w7"))


@query("entering_leaving", f"with {_R}, t as (select win, v from pl where place <= 10) select win, v, 'enters' move from t where win > 0 and not exists (select 1 from t o where o.win = t.win - 1 and o.v = t.v) union all select win + 1, v, 'leaves' from t where win < {G8.last} and not exists (select 1 from t o where o.win = t.win + 1 and o.v = t.v)")
def _(spark, sf):
    return ds.entering_leaving_topk(_ranks8(spark, sf), 10)


@query("volatility", f"with {_R} select v, count(*) windows, round(avg(rank), 8) mean, round(stddev_pop(rank), 8) spread from pl group by 1")
def _(spark, sf):
    return ds.volatility(_ranks8(spark, sf)).select("v", "windows", F.round("mean", 8).alias("mean"), F.round("spread", 8).alias("spread"))


_E = f"{windows_sql('trade', E90)}, {steps_sql(4)}"


@query("rank_by_nation_rollup", f"""with {_E}, m as (select 2 * c_custkey v, r_name region, n_name nation from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)
select cast(win as integer) win, region, nation, round(sum(floor(p * 1e9 + 0.37) / 1e9), 9) mass, count(*) n from r4 join m using (v) group by rollup (win, region, nation)""")
def _(spark, sf):
    r = rounded(rank_windows(RELATIONS["trade"](spark, sf), E90, RunConfig(start="full", lanes=4), tol=None, max_iter=4))
    n = table(spark, sf, "nation").join(F.broadcast(table(spark, sf, "region")), F.expr("n_regionkey = r_regionkey"))  # 25 and 5 rows
    m = table(spark, sf, "customer").join(F.broadcast(n), F.expr("c_nationkey = n_nationkey")).selectExpr("2 * c_custkey v", "r_name region", "n_name nation")
    return ds.rank_rollup(r, m, ["region", "nation"]).withColumn("mass", F.round("mass", 9))


@query("cube_metrics", f"select event_type, cast(user_id % 3 as integer) third, count(*) n, round(sum(value), 4) total from events group by cube (event_type, user_id % 3)")
def _(spark, sf):
    e = table(spark, sf, "events").withColumn("third", F.expr("cast(user_id % 3 as int)"))
    return e.cube("event_type", "third").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


# ---------------------------------------------------------------- single operators

@query("join_semi_live", f"with ev as ({REL['handover']}), a as (select distinct src, dst from ev where ts <= {5 * DAY}), b as (select distinct src, dst from ev where ts > {5 * DAY} and ts <= {9 * DAY}) select * from a where exists (select 1 from b where b.src = a.src and b.dst = a.dst)")
def _(spark, sf):
    e = RELATIONS["handover"](spark, sf)
    return tp.window_graph(e, 0, 5 * DAY).join(tp.window_graph(e, 5 * DAY + 1, 9 * DAY), ["src", "dst"], "left_semi")


@query("join_anti_expired", f"with ev as ({REL['handover']}), a as (select distinct src, dst from ev where ts <= {5 * DAY}), b as (select distinct src, dst from ev where ts > {5 * DAY} and ts <= {9 * DAY}) select * from a where not exists (select 1 from b where b.src = a.src and b.dst = a.dst)")
def _(spark, sf):
    e = RELATIONS["handover"](spark, sf)
    return tp.window_graph(e, 0, 5 * DAY).join(tp.window_graph(e, 5 * DAY + 1, 9 * DAY), ["src", "dst"], "left_anti")


@query("asof_latest_event", f"with ev as ({REL['topic']}), w as (select src, unnest(range(0, 11)) win from (select distinct src from ev)) select src, cast(win as integer) win, max(ts) ts from w join ev using (src) where ts <= win * {2 * DAY} + {10 * DAY} group by 1, 2")
def _(spark, sf):
    """Latest event of a vertex at or before each window's end: events land in the first window that ends after them, and a
    running maximum over windows carries them on."""
    e = RELATIONS["topic"](spark, sf).selectExpr("src", "ts", f"cast(greatest(0, (ts - {10 * DAY} + {2 * DAY} - 1) div {2 * DAY}) as int) win").where("win < 11")
    known = e.groupBy("src", "win").agg(F.max("ts").alias("ts"))
    every = RELATIONS["topic"](spark, sf).select("src").distinct().select("src", F.explode(F.expr("sequence(0, 10)")).alias("win"))
    w = Window.partitionBy("src").orderBy("win").rowsBetween(Window.unboundedPreceding, 0)
    return every.join(known, ["src", "win"], "left").withColumn("ts", F.max("ts").over(w)).where("ts is not null")


@query("moving_event_counts", f"with ev as ({REL['growth']}) select src, ts, count(*) over (partition by src order by ts range between {2 * DAY} preceding and current row) n from ev")
def _(spark, sf):
    w = Window.partitionBy("src").orderBy("ts").rangeBetween(-2 * DAY, 0)
    return RELATIONS["growth"](spark, sf).select("src", "ts", F.count("*").over(w).alias("n"))


@query("pair_sessions", f"with ev as (select distinct src, dst, ts from ({REL['handover']})), s as (select *, sum(cast(gap > {DAY} or gap is null as integer)) over (partition by src, dst order by ts) k from (select *, ts - lag(ts) over (partition by src, dst order by ts) gap from ev)) select src, dst, min(ts) t_lo, max(ts) t_hi, count(*) n from s group by src, dst, k")
def _(spark, sf):
    w = Window.partitionBy("src", "dst").orderBy("ts")
    e = RELATIONS["handover"](spark, sf).distinct().withColumn("new", F.expr("cast(1 as int)")).withColumn("gap", F.col("ts") - F.lag("ts").over(w))
    e = e.withColumn("k", F.sum(F.expr(f"cast(gap is null or gap > {DAY} as int)")).over(w))
    return e.groupBy("src", "dst", "k").agg(F.min("ts").alias("t_lo"), F.max("ts").alias("t_hi"), F.count("*").alias("n")).drop("k")


@query("edges_added_removed", f"with {windows_sql('handover', G8)}, a as (select src, dst from ed where win = 1), b as (select src, dst from ed where win = 0) select src, dst, 'added' change from (select * from a except select * from b) union all select src, dst, 'removed' from (select * from b except select * from a)")
def _(spark, sf):
    e = tp.window_edges(runs_of(spark, sf, grid=G8))
    a, b = (e.where(f"win = {w}").select("src", "dst") for w in (1, 0))
    return a.subtract(b).withColumn("change", F.lit("added")).union(b.subtract(a).withColumn("change", F.lit("removed")))


@query("shared_vertices", f"with {windows_sql('handover', G8)}, {VX} select v from vx where win = 0 intersect select v from vx where win = 1")
def _(spark, sf):
    v = tp.window_vertices(tp.window_edges(runs_of(spark, sf, grid=G8)))
    return v.where("win = 0").select("v").intersect(v.where("win = 1").select("v"))


@query("lane_masks", f"with {windows_sql('burst', G4)} select src, dst, cast(sum(1 << win) as bigint) mask, count(*) alive from ed group by 1, 2")
def _(spark, sf):
    m = F.expr("aggregate(sequence(win_lo, win_hi), 0L, (m, w) -> m | shiftleft(1L, w))")
    r = runs_of(spark, sf, "burst", G4).withColumn("m", m).groupBy("src", "dst").agg(F.expr("bit_or(m)").alias("mask"))
    return r.withColumn("alive", F.bit_count("mask").cast("long"))


@query("json_property", "select cast(json_extract_string(props, '$.k') as integer) k, count(*) n, min(user_id) low from events group by 1")
def _(spark, sf):
    e = table(spark, sf, "events").select(F.from_json("props", "k int").alias("p"), "user_id")
    return e.groupBy("p.k").agg(F.count("*").alias("n"), F.min("user_id").alias("low"))


@query("time_array_functions", f"with ev as ({REL['nation_flow']}) select src, dst, count(*) n, min(ts) first, max(ts) last, count(*) filter (ts between {90 * DAY} and {180 * DAY}) inside from ev group by 1, 2")
def _(spark, sf):
    a = tp.build_temporal_adjacency(RELATIONS["nation_flow"](spark, sf))
    return a.select("src", "dst", F.size("times").cast("long").alias("n"), F.element_at("times", 1).alias("first"), F.element_at("times", -1).alias("last"), F.size(F.filter("times", lambda t: t.between(90 * DAY, 180 * DAY))).cast("long").alias("inside"))


@query("map_of_targets", f"with ev as ({REL['turns']}) select src, array_to_string(list(dst || ':' || n order by dst), ',') targets from (select src, dst, count(*) n from ev group by 1, 2) group by 1")
def _(spark, sf):
    n = RELATIONS["turns"](spark, sf).groupBy("src", "dst").agg(F.count("*").alias("n"))
    m = n.groupBy("src").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("dst", "n")))).alias("m"))
    return m.select("src", F.array_join(F.transform(F.map_entries("m"), lambda x: F.concat(x["key"].cast("string"), F.lit(":"), x["value"].cast("string"))), ",").alias("targets"))


@query("rank_functions", f"with {_R} select win, v, cast(rank() over (partition by win order by rank desc) as integer) r, cast(dense_rank() over (partition by win order by rank desc) as integer) d, round(percent_rank() over (partition by win order by rank), 9) p, round(cume_dist() over (partition by win order by rank), 9) c from pl where win < 2")
def _(spark, sf):
    x, down, up = _ranks8(spark, sf).where("win < 2"), Window.partitionBy("win").orderBy(F.desc("rank")), Window.partitionBy("win").orderBy("rank")
    return x.select("win", "v", F.rank().over(down).alias("r"), F.dense_rank().over(down).alias("d"), F.round(F.percent_rank().over(up), 9).alias("p"), F.round(F.cume_dist().over(up), 9).alias("c"))


@query("sql_view_top", f"with {_R} select v, count(*) times from pl where place <= 5 group by v")
def _(spark, sf):
    _ranks8(spark, sf).createOrReplaceTempView("window_ranks")
    return spark.sql("select v, count(*) times from (select v, row_number() over (partition by win order by rank desc, v) place from window_ranks) where place <= 5 group by v")


#: The worked example's three windows, a day of theirs as ten days of the shipping log.
EXPLICIT = [(10 * DAY * a, 10 * DAY * b) for a, b in EXAMPLE_WINDOWS]


@query("example_windows", f"""with e as ({REL['succession']}), w as (select * from (values {', '.join(f'({i}, {a}, {b})' for i, (a, b) in enumerate(EXPLICIT))}) t(win, a, b)),
ed as materialized (select distinct win, src, dst from e, w where ts between a and b),
v as (select win, count(*) vertices from (select win, src v from ed union select win, dst from ed) group by 1)
select win, cast(count(*) as integer) edges, cast(any_value(vertices) as integer) vertices from ed join v using (win) group by win""")
def _(spark, sf):
    e = tp.window_edges(tp.activity_runs(RELATIONS["succession"](spark, sf), grid_from_pairs(EXPLICIT)))
    n = e.groupBy("win").agg(F.count("*").cast("int").alias("edges"))
    return n.join(tp.window_vertices(e).groupBy("win").agg(F.count("*").cast("int").alias("vertices")), "win")


@query("join_range_reference", f"with {windows_sql('turns', WindowGrid(0, 2, 1, 4))} select cast(win as integer) win, count(*) n from (select unnest(range(lo, hi + 1)) win from al) group by 1")
def _(spark, sf):
    """The range join that integer assignment replaces, kept as a reference on a small log."""
    g = WindowGrid(0, 2, 1, 4).frame(spark)  # five rows
    return RELATIONS["turns"](spark, sf).join(F.broadcast(g), F.expr("ts between t_lo and t_hi")).groupBy("win").agg(F.count("*").alias("n"))


@query("join_lateral", f"with {windows_sql('turns', WindowGrid(0, 2, 1, 4))} select src, cast(win as integer) win, count(*) n from (select src, unnest(range(lo, hi + 1)) win from al) group by 1, 2")
def _(spark, sf):
    assign_windows(RELATIONS["turns"](spark, sf), WindowGrid(0, 2, 1, 4)).createOrReplaceTempView("turn_ranges")
    return spark.sql("select src, win, count(*) n from turn_ranges, lateral (select explode(sequence(win_lo, win_hi)) win) group by src, win")


@query("join_cross_grid", f"select cast(w as integer) win, n_nationkey v from (select unnest(range(0, 4)) w), nation")
def _(spark, sf):
    return spark.range(4).select(F.col("id").cast("int").alias("win")).crossJoin(table(spark, sf, "nation").select(F.col("n_nationkey").alias("v")))  # 4 and 25 rows


@query("grouping_sets", "select event_type, cast(extract(day from ts) as integer) as \"day\", count(*) n from events group by grouping sets ((event_type), (extract(day from ts)), ())")
def _(spark, sf):
    table(spark, sf, "events").selectExpr("event_type", "day(ts) day").createOrReplaceTempView("event_days")
    return spark.sql("select event_type, day, count(*) n from event_days group by grouping sets ((event_type), (day), ())")


@query("degree_percentiles", f"with {windows_sql('handover', G8)}, d as (select win, src, count(*) d from ed group by 1, 2) select cast(win as integer) win, cast(quantile_disc(d, 0.5) as bigint) p50, cast(quantile_disc(d, 0.99) as bigint) p99, round(stddev_samp(d), 9) spread from d group by 1")
def _(spark, sf):
    d = tp.out_degrees(runs_of(spark, sf, grid=G8))
    # At this accuracy the sketch holds every degree, so its percentiles are exact.
    return d.groupBy("win").agg(F.percentile_approx("deg", 0.5, 100_000).alias("p50"), F.percentile_approx("deg", 0.99, 100_000).alias("p99"), F.round(F.stddev("deg"), 9).alias("spread"))


@query("rank_quarters", f"with {_R} select win, v, cast(ntile(4) over (partition by win order by rank desc, v) as integer) \"quarter\", first_value(v) over w head, last_value(v) over w tail, nth_value(v, 3) over w third from pl window w as (partition by win order by rank desc, v rows between unbounded preceding and unbounded following)")
def _(spark, sf):
    x = _ranks8(spark, sf)
    order = Window.partitionBy("win").orderBy(F.desc("rank"), "v")
    every = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return x.select("win", "v", F.ntile(4).over(order).alias("quarter"), F.first("v").over(every).alias("head"), F.last("v").over(every).alias("tail"), F.nth_value("v", 3).over(every).alias("third"))


@query("page_of_ranks", f"with {_R} select win, v, rank from pl order by rank desc, win, v limit 20 offset 10")
def _(spark, sf):
    return _ranks8(spark, sf).orderBy(F.desc("rank"), "win", "v").offset(10).limit(20)
