"""Kernels that rank many windows inside one task, and the dealing of pieces of work to tasks."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from typing import Protocol

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.plans.blocks import Piece, lane_schedule, regions

#: Edges times lanes whose contributions are held at once.
SLAB = 1 << 20
#: Share of a batch's edges that a lane has alive, on average, from which one pass over all of them is the cheaper way.
SHARED = 0.5
#: Share of edges from which a selection of them is not worth an array of its own.
MOST = 0.75
#: Ranks of a window that leave a task at once.
ROWS = 1 << 18
#: Edges that a task packs at a time.
PACKED = 1 << 18


class WindowKernel(Protocol):
    """What ranks a piece: from its edges as parallel arrays and its windows in order, lists or yields (win, vertices,
    values, iterations). Blocks, pieces and placement don't depend on the analysis."""

    def __call__(self, src, dst, lo, hi, windows, *, lanes: int = 1, **options) -> Iterable[tuple[int, np.ndarray, np.ndarray, int]]: ...


def _numbered(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(vertices in order, each edge's source and target by place among them). Ids that lie close are marked in a table,
    others hashed; neither sorts the edges."""
    low, high = (min(src.min(), dst.min()), max(src.max(), dst.max())) if len(src) else (0, -1)
    if int(high) - int(low) < 4 * len(src) + 1024:
        place = np.zeros(int(high) - int(low) + 1, np.int32)
        place[src - low] = 1
        place[dst - low] = 1
        vs = np.flatnonzero(place) + low
        place = np.cumsum(place, dtype=np.int32) - 1
        return vs, place[src - low], place[dst - low]
    code, vs = pd.factorize(np.concatenate([src, dst]))
    by = np.argsort(vs)
    place = np.empty(len(vs), np.int32)
    place[by] = np.arange(len(vs), dtype=np.int32)
    return vs[by], place[code[: len(src)]], place[code[len(src) :]]


def _order(at: np.ndarray) -> np.ndarray:
    """Places of numbers in ascending order, equal ones as they come."""
    key = at.astype(np.int64) << 32
    key |= np.arange(len(at))
    key.sort()
    return key & 0xFFFFFFFF


class _Edges:
    """A piece's edges over local vertex numbers, in order of target (``pull``) or source (``push``)."""

    def __init__(self, src, dst, lo, hi, orient: str):
        if orient not in ("pull", "push"):
            raise ValueError(f"orient is pull or push, not {orient}")
        self.vs, s, d = _numbered(np.asarray(src), np.asarray(dst))
        by = _order(d if orient == "pull" else s)
        self.s, self.d, self.orient = s[by], d[by], orient
        self.lo, self.hi = (np.asarray(x, np.int32)[by] for x in (lo, hi))
        self._mark_heads()

    def _mark_heads(self):
        self.heads = np.flatnonzero(np.concatenate([[True], self.d[1:] != self.d[:-1]])) if len(self.d) else np.zeros(0, np.int64)
        self.own, self.apart = {}, None

    def only(self, keep: np.ndarray, every: bool) -> tuple[_Edges, np.ndarray]:
        """Some of the edges, over the vertices at their ends (or all, with ``every``) numbered anew, and those vertices' places."""
        part = object.__new__(_Edges)
        part.orient, part.s, part.d, part.lo, part.hi = self.orient, self.s[keep], self.d[keep], self.lo[keep], self.hi[keep]
        ends = np.full(len(self.vs), every)
        ends[part.s] = ends[part.d] = True
        part.vs, number = self.vs[ends], np.cumsum(ends, dtype=np.int32) - 1
        part.s, part.d = number[part.s], number[part.d]
        part._mark_heads()
        return part, np.flatnonzero(ends)

    def during(self, first: int, last: int) -> _Edges:
        """The edges that are alive in some window from one to another, over the same vertices; all, if most are."""
        keep = (self.lo <= last) & (self.hi >= first)
        if np.count_nonzero(keep) > MOST * len(keep):
            return self
        part = object.__new__(_Edges)
        part.vs, part.orient = self.vs, self.orient
        part.s, part.d, part.lo, part.hi = (x[keep] for x in (self.s, self.d, self.lo, self.hi))
        return part

    def window(self, w: int, every: bool) -> tuple[_Edges, np.ndarray]:
        """The graph of one window, and its vertices' places. Numbers are of the width that numpy indexes by."""
        keep = (self.lo <= w) & (self.hi >= w)
        s, d = (self.s, self.d) if keep.all() else (self.s[keep], self.d[keep])
        ends = np.full(len(self.vs), every)
        ends[s] = ends[d] = True
        at, number = np.flatnonzero(ends), np.cumsum(ends) - 1
        part = object.__new__(_Edges)
        part.vs, part.orient, part.s, part.d = self.vs[at], self.orient, number[s], number[d]
        part.held = np.empty(len(s))
        return part, at

    def share(self, wins: list[int]) -> float:
        """Share of the edges of some windows that one of them has alive, on average."""
        used, total = np.zeros(len(self.s), bool), 0
        for w in wins:
            own = (self.lo <= w) & (self.hi >= w)
            used |= own
            total += np.count_nonzero(own)
        return total / max(1, len(wins) * np.count_nonzero(used))

    def alive(self, wins: np.ndarray) -> np.ndarray:
        return (self.lo[:, None] <= wins) & (wins <= self.hi[:, None])

    def counted(self, at: np.ndarray, mask: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(at[mask[:, j]], minlength=len(self.vs)) for j in range(mask.shape[1])], axis=1).astype(np.float64)

    def spread(self, sends: np.ndarray, mask: np.ndarray, lanes: np.ndarray) -> np.ndarray:
        """Sums of ``sends`` over alive edges into each target, a slab of edges at a time. Pulling adds up each target's
        run of edges; pushing adds every edge to its target's cell. Where lanes share few edges each walks its own. A
        window's graph alone (``sends`` of one dimension) has every edge alive."""
        if sends.ndim == 1:
            return np.bincount(self.d, np.take(sends, self.s, out=self.held, mode="clip"), len(self.vs))
        k = sends.shape[1]
        if self.apart is None:
            self.apart = mask.shape[1] == 1 or mask.mean() < SHARED
        if self.apart:
            out = np.zeros((len(self.vs), k))
            for j, lane in enumerate(lanes.tolist()):
                if lane not in self.own:
                    at = mask[:, lane]
                    self.own[lane] = (self.s, self.d) if at.all() else (self.s[at], self.d[at])
                s, d = self.own[lane]
                out[:, j] = np.bincount(d, np.ascontiguousarray(sends[:, j]).take(s), len(self.vs))
            return out
        out = np.zeros((len(self.vs), k))
        every = len(lanes) == mask.shape[1]
        if self.orient == "push":
            for j in range(k):
                own = mask[:, lanes[j]]
                out[:, j] = np.bincount(self.d[own], sends[self.s[own], j], len(self.vs))
            return out
        rows = max(1, SLAB // k)
        cut = 0
        while cut < len(self.heads):
            a = self.heads[cut]
            end = max(cut + 1, int(np.searchsorted(self.heads, a + rows, side="right")) - 1)
            b = self.heads[end] if end < len(self.heads) else len(self.d)
            part = sends[self.s[a:b]]
            part *= mask[a:b] if every else mask[a:b][:, lanes]
            out[self.d[self.heads[cut:end]]] = np.add.reduceat(part, self.heads[cut:end] - a, axis=0)
            cut = end
        return out


def _graphs(e: _Edges, windows: list[int], every: bool) -> Iterator[tuple[int, _Edges, np.ndarray]]:
    """(window, graph, places of its vertices), in order. Halves of the windows choose from what both of them have alive, so
    that an edge is passed over a few times and not once a window."""
    if len(windows) == 1:
        yield windows[0], *e.window(windows[0], every)
        return
    for half in regions(windows, 2):
        yield from _graphs(e.during(min(half), max(half)), half, every)


def _gap(y: np.ndarray, x: np.ndarray, norm: str) -> float:
    gap = np.subtract(y, x, out=x)
    if norm == "l2":
        return float(np.sqrt(gap @ gap))
    gap = np.abs(gap, out=gap)
    return float(gap.sum() if norm == "l1" else gap.max())


def _chain(piece: _Edges, windows: list[int], old, old_in, warm: bool, alpha, tol, max_iter, norm, dangling, scope) -> Iterator[tuple[int, np.ndarray, np.ndarray, int]]:
    """PageRank of windows that follow each other in one lane: every one has arrays of its own length, of one dimension."""
    for w, e, at in _graphs(piece.during(min(windows), max(windows)), windows, scope != "active"):
        n = max(1, len(at))
        every = np.broadcast_to(True, (len(e.s), 1))
        deg = np.bincount(e.s, minlength=len(at)).astype(np.float64)
        x = np.full(len(at), 1 / n)
        if warm and old is not None:
            was, both = old[at], old_in[at]
            was *= both
            total = was.sum()
            if total > 0:
                x = np.where(both, np.count_nonzero(both) / n * was / total, x)
        loose = (deg == 0).astype(np.float64)
        weight = np.divide(1 - alpha, deg, out=np.zeros_like(deg), where=deg > 0)
        sends, its = np.empty_like(x), 0
        while its < max_iter and len(at):
            y = e.spread(np.multiply(x, weight, out=sends), every, (0,))
            y += alpha / n
            if dangling == "uniform":
                y += (1 - alpha) * (x @ loose) / n
            elif dangling == "self":
                y += (1 - alpha) * x * loose
            x, past = y, x
            its += 1
            if tol is not None and not _gap(x, past, norm) > tol:
                break
        yield w, e.vs, x, its
        if warm:
            old, old_in = np.zeros(len(piece.vs)), np.zeros(len(piece.vs), bool)
            old[at], old_in[at] = x, True


def rank_block(*edges, **options) -> list[tuple[int, np.ndarray, np.ndarray, int]]:
    """What ``rank_each`` yields, at once."""
    return list(rank_each(*edges, **options))


def rank_each(src, dst, lo, hi, windows, *, lanes=1, lane_order="region", visit="forward", orient="pull", start="warm", alpha=0.15, tol=1e-6, max_iter=100, norm="l1", dangling="drop", scope="active", known=None) -> Iterator[tuple[int, np.ndarray, np.ndarray, int]]:
    """PageRank of ``windows`` of one piece. Lanes that share few edges are chains of their own, one after the other; else
    a step reads the edges that the batch has alive, for all its lanes. ``known`` (vertex to rank, or vertices in order and
    their ranks) warms the first batch's lanes as the window before would."""
    piece = _Edges(src, dst, lo, hi, orient)
    del src, dst, lo, hi
    vs = piece.vs
    old, old_in = None, None
    if known is not None and len(known):
        names, ranks = known if isinstance(known, tuple) else map(np.array, zip(*sorted(known.items()), strict=True))
        place = np.minimum(np.searchsorted(names, vs), max(0, len(names) - 1))
        old_in = names[place] == vs if len(names) else np.zeros(len(vs), bool)
        old = np.where(old_in, ranks[place], 0.0) if len(names) else np.zeros(len(vs))
    order = list(windows)[:: 1 if visit == "forward" else -1]
    own = regions(order, lanes) if lane_order == "region" else [order]
    if order and (lanes == 1 or lane_order == "region" and piece.share([p[0] for p in own]) < SHARED):
        for part in own:
            yield from _chain(piece, part, old, old_in, start == "warm" and lane_order == "region", alpha, tol, max_iter, norm, dangling, scope)
        return
    if old is not None:
        old, old_in = old[:, None], old_in[:, None]
    for batch in lane_schedule(windows, lanes, lane_order, visit):
        k = len(batch)
        wins = np.array([-1 if w is None else w for w in batch])
        mask = piece.alive(wins)
        used = mask.any(axis=1)
        (e, at), mask = piece.only(used, scope != "active"), mask[used]
        deg, inn = e.counted(e.s, mask), e.counted(e.d, mask)
        active = (deg + inn > 0) if scope == "active" else np.repeat((wins >= 0)[None, :], len(vs), axis=0)
        n = np.maximum(1, active.sum(axis=0)).astype(np.float64)
        x = active / n
        if start == "warm" and old is not None and lane_order == "region":
            was, both = old[at], active & old_in[at]
            total, count = (was * both).sum(axis=0), both.sum(axis=0)
            ok = total > 0
            x = np.where(both & ok, count / n * was / np.where(ok, total, 1), x)
        its = np.zeros(k, int)
        live = np.flatnonzero(active.any(axis=0))
        weight = np.divide(1 - alpha, deg, out=np.zeros_like(deg), where=deg > 0)
        loose = active & (deg == 0)
        for _ in range(max_iter):
            if not len(live):
                break
            cur = x[:, live]
            y = e.spread(cur * weight[:, live], mask, live)
            y += alpha / n[live]
            if dangling == "uniform":
                y += (1 - alpha) * (cur * loose[:, live]).sum(axis=0) / n[live]
            elif dangling == "self":
                y += (1 - alpha) * cur * loose[:, live]
            y *= active[:, live]
            gap = np.abs(y - cur)
            x[:, live] = y
            its[live] += 1
            if tol is not None:
                res = gap.sum(axis=0) if norm == "l1" else np.sqrt((gap**2).sum(axis=0)) if norm == "l2" else gap.max(axis=0)
                live = live[res > tol]
        for j, w in enumerate(batch):
            if w is not None:
                keep = active[:, j]
                yield w, e.vs[keep], x[keep, j], int(its[j])
        (ranks, ours), (x, active) = (x, active), (np.zeros((len(vs), k)), np.zeros((len(vs), k), bool))
        x[at], active[at] = ranks, ours
        if old is None or x.shape != np.shape(old):
            old, old_in = x, active
        else:  # an idle lane keeps what it had
            old, old_in = np.where(wins >= 0, x, old), np.where(wins >= 0, active, old_in)


def degree_block(src, dst, lo, hi, windows, *, lanes=1, side="dst", **_):
    """A second kernel for the same pieces: degree centrality, the share of a window's edges that end (or begin) at a vertex."""
    e = _Edges(src, dst, lo, hi, "pull")
    out = []
    for batch in lane_schedule(windows, lanes):
        mask = e.alive(np.array([-1 if w is None else w for w in batch]))
        n = e.counted(e.d if side == "dst" else e.s, mask)
        both = e.counted(e.s, mask) + e.counted(e.d, mask) > 0
        out += [(w, e.vs[both[:, j]], n[both[:, j], j] / max(1, mask[:, j].sum()), 1) for j, w in enumerate(batch) if w is not None]
    return out


def exact_ranks(src, dst, alpha=0.15, dangling="drop"):
    """(vertices, ranks) by solving the linear system; for small graphs."""
    pairs = sorted(set(zip(src, dst, strict=True)))
    vs = sorted({x for p in pairs for x in p})
    at = {v: i for i, v in enumerate(vs)}
    n = len(vs)
    m = np.zeros((n, n))
    for a, b in pairs:
        m[at[b], at[a]] = 1
    deg = m.sum(axis=0)
    m = m / np.where(deg > 0, deg, 1)
    if dangling == "uniform":
        m[:, deg == 0] = 1 / n
    elif dangling == "self":
        m[deg == 0, deg == 0] = 1
    return vs, np.linalg.solve(np.eye(n) - (1 - alpha) * m, np.full(n, alpha / n))


def pagerank_exact(edges: DataFrame, alpha=0.15, dangling="drop") -> DataFrame:
    """(v, rank) of one small graph (src, dst), solved in a single group."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        vs, r = exact_ranks(pdf.src.tolist(), pdf.dst.tolist(), alpha, dangling)
        return pd.DataFrame({"v": vs, "rank": r})

    return edges.select("src", "dst", F.lit(0).alias("one")).groupBy("one").applyInPandas(solve, "v long, rank double")


RANKED = "win int, v long, rank double, iterations int"


def ranked_rows(win: int, vs: np.ndarray, ranks: np.ndarray, iterations: int) -> Iterator[pa.RecordBatch]:
    """A window's ranks, so many at a time."""
    for a in range(0, len(vs), ROWS):
        v, r = vs[a : a + ROWS], ranks[a : a + ROWS]
        cols = [pa.array(np.full(len(v), win, np.int32)), pa.array(v), pa.array(r), pa.array(np.full(len(v), iterations, np.int32))]
        yield pa.RecordBatch.from_arrays(cols, ["win", "v", "rank", "iterations"])


def rank_chunks(blocks: DataFrame, pieces: list[Piece], kernel: WindowKernel = rank_each, **options) -> DataFrame:
    """(win, v, rank, iterations): piece i, from (block, src, dst, win_lo, win_hi), is partition i and so a task of its own;
    tasks start in the order of the pieces."""
    spark = blocks.sparkSession
    names = spark.createDataFrame([(i, p.block, p.first, p.last) for i, p in enumerate(pieces)], "chunk int, block int, w_lo int, w_hi int")
    # One row a piece, O(windows); equal blocks, then interval overlap inside the block.
    cut = blocks.join(F.broadcast(names), "block").where("win_lo <= w_hi and win_hi >= w_lo")
    cut = cut.selectExpr("chunk", "src", "dst", "greatest(win_lo, w_lo) win_lo", "least(win_hi, w_hi) win_hi")
    return rank_dealt(dealt(cut, len(pieces)), pieces, kernel, **options)


#: The columns of a piece's edges, as numpy has them.
COLUMNS = (("src", np.int64), ("dst", np.int64), ("win_lo", np.int32), ("win_hi", np.int32))


def dealt(rows: DataFrame, pieces: int) -> DataFrame:
    """Rows (chunk, src, dst, win_lo, win_hi) in a partition a piece, many edges to a row as the bytes of their columns: what
    a piece's one task would have to do row by row is done by all tasks before."""

    def pack(batches):
        held, count = [], 0

        def out():
            t = pa.Table.from_batches(held)
            held.clear()
            chunk = t.column("chunk").to_numpy()
            by = np.argsort(chunk, kind="stable")
            names, first = np.unique(chunk[by], return_index=True)
            cols = [t.column(c).to_numpy().astype(kind, copy=False)[by] for c, kind in COLUMNS]
            parts = [[x[a:b].tobytes() for a, b in zip(first, [*first[1:], len(by)], strict=True)] for x in cols]
            yield pa.RecordBatch.from_arrays([pa.array(names.astype(np.int32)), *(pa.array(x, pa.binary()) for x in parts)], ["chunk", *(c for c, _ in COLUMNS)])

        for b in batches:
            if b.num_rows:
                held.append(b)
                count += b.num_rows
                if count >= PACKED:
                    yield from out()
                    count = 0
        if held:
            yield from out()

    packed = rows.select("chunk", *(c for c, _ in COLUMNS)).mapInArrow(pack, "chunk int, " + ", ".join(f"{c} binary" for c, _ in COLUMNS))
    return packed.repartitionById(max(1, pieces), "chunk")


def unpacked(batches) -> tuple[int | None, list[np.ndarray]]:
    """The number of a partition's piece, and the columns of its edges."""
    held, chunk = [[] for _ in COLUMNS], None
    for b in batches:
        if b.num_rows:
            chunk = b.column("chunk")[0].as_py()
            for own, (c, kind) in zip(held, COLUMNS, strict=True):
                own += [np.frombuffer(x.as_buffer(), kind) for x in b.column(c)]
    out = []
    while held:
        out.append(np.concatenate(own)) if (own := held.pop(0)) else None
    return chunk, out


def rank_dealt(rows: DataFrame, pieces: list[Piece], kernel: WindowKernel = rank_each, **options) -> DataFrame:
    """Rank pieces whose rows of ``dealt`` lie in a partition each."""

    def run(batches):
        chunk, cols = unpacked(batches)
        if chunk is None:
            return
        p = pieces[chunk]
        for found in kernel(*(cols.pop(0) for _ in COLUMNS), range(p.first, p.last + 1), lanes=p.lanes, **options):
            yield from ranked_rows(*found)

    return rows.mapInArrow(run, RANKED)
