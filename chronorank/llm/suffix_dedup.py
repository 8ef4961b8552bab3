"""Exact substring deduplication: every byte under a string of ``LENGTH`` bytes that also starts elsewhere goes.

Sorting all suffixes of a large corpus is out of reach, and so is a merge that carries every byte for ``LENGTH``
rounds, so exact steps first leave only what they can't decide:

1. *Anchors.* The k-gram with the least hash inside a window of ``LENGTH`` bytes depends on the window's content
   only. Windows that share their anchor follow each other, and equal windows have equal anchors at equal offsets. Runs
   of windows are grouped by anchor: an anchor that occurs once has no repeated window; a run whose whole extent
   occurs twice has only repeated ones.
2. *Cores.* The rest, the edges of repeated regions, are cut into snippets: a core of ``LENGTH - EDGE`` bytes with
   ``EDGE`` bytes on either side. A core that occurs once has no repeated window. Equal snippets collapse.
3. *Burrows-Wheeler merge.* Snippets with a common core become short strings over bytes and one symbol for the core.
   Shards of them get Burrows-Wheeler transforms; transforms are merged by refining their interleave one symbol
   a round, without sorting suffixes again. The round in which a boundary appears is the common prefix there, and an
   interval that has none after ``EDGE + 1`` rounds is a repeated string of ``LENGTH`` bytes.

Extents and cores are compared by two 64-bit polynomial hashes. Hot cores (above ``HOT`` different snippets) are
counted window by window with map-side combining, which gives the same answer without meeting in one task.

Strings are judged on the input and never cross documents. Null text is empty; rows that repeat are documents of
their own, so each is a copy of the other; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.llm.store import drop, materialize, numbered, partitions, slices, texts, tidy

LENGTH = 400
GRAM = 120
EDGE = 16
HOT = 50_000
#: Snippets that one chain of merges takes, and those of one shard.
CHUNK, SHARD = 20_000, 5_000
#: Bytes that are hashed at once; longer texts go in overlapping segments, shorter ones together.
SEGMENT = 1 << 19
_BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**j and its inverse powers modulo 2**64, grown as texts need them."""
    known = _POWERS.get(base)
    if known is None or len(known[0]) <= n:
        size = max(1 << 16, 2 * n + 2)
        pair = []
        for b in (base, pow(base, -1, 1 << 64)):
            steps = np.full(size, b, np.uint64)
            steps[0] = 1
            pair.append(np.cumprod(steps, dtype=np.uint64))
        known = _POWERS[base] = tuple(pair)
    return known


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Hashes:
    """Hashes of any substrings of one byte array, by prefix sums."""

    def __init__(self, data: np.ndarray, base: int):
        self.power, self.inverse = _powers(base, len(data))
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * self.power[: len(data)], out=self.sums[1:])

    def spans(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return _mixed((self.sums[stop] - self.sums[start]) * self.inverse[start])

    def grams(self, k: int) -> np.ndarray:
        return _mixed((self.sums[k:] - self.sums[:-k]) * self.inverse[: len(self.sums) - k])


def least_at(v: np.ndarray, width: int) -> np.ndarray:
    """Index of the leftmost least value in every window of ``width`` values: block-wise running minima from both ends."""
    n = len(v)
    blocks = -(-n // width)
    big = np.full(blocks * width, np.iinfo(np.uint64).max, np.uint64)
    big[:n] = v
    at = np.arange(blocks * width).reshape(blocks, width)
    big = big.reshape(blocks, width)
    head = np.minimum.accumulate(big, axis=1)
    falls = np.ones(big.shape, bool)
    falls[:, 1:] = big[:, 1:] < head[:, :-1]
    head_at = np.maximum.accumulate(np.where(falls, at, 0), axis=1).ravel()
    tail = np.minimum.accumulate(big[:, ::-1], axis=1)[:, ::-1]
    falls[:, -1] = True
    falls[:, :-1] = big[:, :-1] <= tail[:, 1:]
    tail_at = np.minimum.accumulate(np.where(falls, at, n + width)[:, ::-1], axis=1)[:, ::-1].ravel()
    p = np.arange(n - width + 1)
    return np.where(tail.ravel()[p] <= head.ravel()[p + width - 1], tail_at[p], head_at[p + width - 1])


def anchor_runs(docs: list[bytes], length: int = LENGTH, gram: int = GRAM):
    """Arrays (doc, at, n, anchor, gram hash, extent hash 1, extent hash 2): n windows from at share one anchor."""
    size = np.array([len(d) for d in docs], np.int64)
    data = np.frombuffer(b"".join(docs), np.uint8)
    if len(data) < length:
        return [np.zeros(0, np.int64)] * 4 + [np.zeros(0, np.uint64)] * 3
    ends = np.cumsum(size)
    first = Hashes(data, _BASES[0])
    v = first.grams(gram)
    least = least_at(v, length - gram + 1)
    doc = np.repeat(np.arange(len(docs)), size)[: len(least)]
    p = np.flatnonzero(np.arange(len(least)) + length <= ends[doc])
    if not len(p):
        return [np.zeros(0, np.int64)] * 4 + [np.zeros(0, np.uint64)] * 3
    a, d = least[p], doc[p]
    new = np.flatnonzero(np.concatenate([[True], (a[1:] != a[:-1]) | (d[1:] != d[:-1])]))
    n = np.diff(np.append(new, len(p)))
    at, anchor, own = p[new], a[new], d[new]
    stop = at + n - 1 + length
    begin = (ends - size)[own]
    return [own, at - begin, n, anchor - begin, v[anchor], first.spans(at, stop), Hashes(data, _BASES[1]).spans(at, stop)]


def shard_transform(s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Burrows-Wheeler transform of the rows of ``s`` and the flat position of each suffix, in suffix order.

    Every row ends in the terminator 0. Suffixes that begin with a terminator come first, in order of position.
    """
    rows, width = s.shape
    rank, step = s.astype(np.int64), 1
    while step < width:
        after = np.zeros_like(rank)
        after[:, : width - step] = rank[:, step:]
        rank = np.unique(rank * (rank.max() + 1) + after, return_inverse=True)[1].reshape(rows, width)
        step *= 2
    rank[s == 0] = -1
    order = np.argsort(rank.ravel(), kind="stable")
    before = np.zeros_like(s)
    before[:, 1:] = s[:, :-1]
    return before.ravel()[order], order


def merge(first: np.ndarray, second: np.ndarray, n_first: int, n_second: int, rounds: int):
    """Interleave of two transforms and its common prefixes.

    ``n_first`` and ``n_second`` count the suffixes that begin with a terminator. Returns (z, lcp): z says from
    which transform each merged place comes; lcp[i] is the common prefix of places i - 1 and i, at most ``rounds``.
    A round reads both transforms in the order of the last interleave and deals their places out by symbol, stably;
    places that agreed on t symbols and go to the same symbol now agree on t + 1.
    """
    n = len(first) + len(second)
    z = np.zeros(n, np.uint8)
    z[len(first) :] = 1
    fixed = np.concatenate([np.zeros(n_first, np.uint8), np.ones(n_second, np.uint8)])
    lcp = np.full(n, rounds, np.int64)
    lcp[0] = 0
    block = np.zeros(n, np.int64)
    for t in range(rounds):
        symbol = np.empty(n, first.dtype)
        symbol[z == 0], symbol[z == 1] = first, second
        order = np.argsort(symbol, kind="stable")
        order = order[np.searchsorted(symbol[order], 1) :]
        came, sym = block[order], symbol[order]
        edge = np.ones(n, bool)
        edge[len(fixed) + 1 :] = (sym[1:] != sym[:-1]) | (came[1:] != came[:-1])
        lcp[edge & (lcp == rounds)] = t
        z = np.concatenate([fixed, z[order]])
        block = np.cumsum(edge)
    return z, lcp


def repeated_suffixes(s: np.ndarray, depth: int, shard: int = 0) -> np.ndarray:
    """Flat flags: the suffix at this place has a first ``depth`` symbols, none a terminator, that occur elsewhere too."""
    rows, width = s.shape
    shard = shard or SHARD
    held = []
    for at in range(0, rows, shard):
        bwt, order = shard_transform(s[at : at + shard])
        held.append((bwt, order + at * width, int((s[at : at + shard] == 0).sum())))
    lcp = None
    if len(held) == 1:  # against an empty transform the rounds only derive the common prefixes
        lcp = merge(held[0][0], held[0][0][:0], held[0][2], 0, depth)[1]
    while len(held) > 1:
        paired = []
        for a, b in zip(held[::2], held[1::2], strict=False):
            last = len(held) == 2
            z, lcp = merge(a[0], b[0], a[2], b[2], depth if last else width)
            bwt, order = np.empty(len(z), s.dtype), np.empty(len(z), np.int64)
            for k, x in enumerate((a, b)):
                bwt[z == k], order[z == k] = x[0], x[1]
            paired.append((bwt, order, a[2] + b[2]))
        held = paired + held[len(paired) * 2 :]
    order = held[0][1]
    shared = np.zeros(len(order), bool)
    shared[1:] = lcp[1:] >= depth
    shared[:-1] |= shared[1:].copy()
    out = np.zeros(rows * width, bool)
    out[order] = shared
    whole = np.zeros((rows, width), bool)
    none = np.cumsum(s == 0, axis=1)
    whole[:, : width - depth + 1] = (none[:, depth - 1 :] - np.concatenate([np.zeros((rows, 1), none.dtype), none[:, : width - depth]], axis=1)) == 0
    return out & whole.ravel()


def _span_list(*cols):
    return F.collect_list(F.struct(*cols))


def segments(docs: list[bytes], length: int, most: int):
    """Groups of (document, offset, bytes): every window of every text lies in one segment. A run that a border cuts is
    only less likely to be settled early."""
    group, size = [], 0
    for i, text in enumerate(docs):
        for at in range(0, len(text) - length + 1, most):
            part = text[at : at + most + length - 1]
            group.append((i, at, part))
            size += len(part)
            if size >= most:
                yield group
                group, size = [], 0
    if group:
        yield group


def find_runs(rows: DataFrame) -> DataFrame:
    def run(batches):
        for batch in slices(batches, 300):
            for group in segments(texts(batch), LENGTH, SEGMENT):
                own, at, n, anchor, g, f1, f2 = anchor_runs([part for _, _, part in group])
                doc, base = (np.array([x[k] for x in group], np.int64) for k in (0, 1))
                at, anchor = at + base[own], anchor + base[own]
                cols = [batch.column("row").take(pa.array(doc[own])), pa.array(at.astype(np.int32)), pa.array(n.astype(np.int32)), pa.array(anchor.astype(np.int32))]
                yield pa.RecordBatch.from_arrays(cols + [pa.array(x.view(np.int64)) for x in (g, f1, f2)], names)

    names = ["row", "at", "n", "anchor", "g", "f1", "f2"]
    return rows.select("row", "text").mapInArrow(run, "row long, at int, n int, anchor int, g long, f1 long, f2 long")


def cut_snippets(held: DataFrame) -> DataFrame:
    """(row, at, c1, c2, left, right) for every core at a multiple of EDGE before an undecided run's anchor."""

    def run(batches):
        for batch in slices(batches, 100):
            out = [[] for _ in range(6)]
            for row, text, runs in zip(batch.column("row").to_pylist(), texts(batch), batch.column("open").to_pylist(), strict=True):
                if not runs:
                    continue
                at, n, anchor = (np.array([r[k] for r in runs], np.int64) for k in ("at", "n", "anchor"))
                low, high = (anchor - at - n + 1) // EDGE, (anchor - at) // EDGE
                k = high - low + 1
                q = np.repeat(low, k) + np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k)
                core = np.unique(np.repeat(anchor, k) - EDGE * q)
                core = core[(core >= 0) & (core + LENGTH - EDGE <= len(text))]
                out[0] += [row] * len(core)
                out[1] += core.tolist()
                for base in range(0, len(text), SEGMENT):
                    mine = core[np.searchsorted(core, base) : np.searchsorted(core, base + SEGMENT)] - base
                    if len(mine):
                        data = np.frombuffer(text[base : base + SEGMENT + LENGTH], np.uint8)
                        for k, b in enumerate(_BASES):
                            out[2 + k] += Hashes(data, b).spans(mine, mine + LENGTH - EDGE).view(np.int64).tolist()
                out[4] += [text[max(0, c - EDGE) : c] for c in core.tolist()]
                out[5] += [text[c + LENGTH - EDGE : c + LENGTH] for c in core.tolist()]
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, kinds, strict=True)], ["row", "at", "c1", "c2", "left", "right"])

    return held.mapInArrow(run, "row long, at int, c1 long, c2 long, left binary, right binary")


def snippet_matrix(core: np.ndarray, left: list[bytes], right: list[bytes]) -> np.ndarray:
    """Strings over terminator 0, bytes 1 to 256 and core symbols from 257."""
    s = np.zeros((len(core), 2 * EDGE + 2), np.uint16)
    for side, parts, at in ((0, left, 0), (1, right, EDGE + 1)):
        raw = b"".join(x.rjust(EDGE, b"\0") if side == 0 else x.ljust(EDGE, b"\0") for x in parts)
        size = np.array([len(x) for x in parts])[:, None]
        col = np.arange(EDGE)[None, :]
        real = col >= EDGE - size if side == 0 else col < size
        s[:, at : at + EDGE] = np.where(real, np.frombuffer(raw, np.uint8).reshape(-1, EDGE).astype(np.uint16) + 1, 0)
    s[:, EDGE] = 257 + core
    return s


def merged_masks(snippets: DataFrame) -> DataFrame:
    """(c1, c2, left, right, mask) of distinct snippets, whose core has others: bit l is the window from l bytes before the core."""

    def solve(c1, c2, left, right):
        core = np.cumsum(np.concatenate([[0], (c1[1:] != c1[:-1]) | (c2[1:] != c2[:-1])]))
        flags = repeated_suffixes(snippet_matrix(core, left, right), EDGE + 1).reshape(len(core), -1)
        mask = np.zeros(len(core), np.int64)
        for back in range(EDGE + 1):
            mask |= flags[:, EDGE - back].astype(np.int64) << back
        return pa.RecordBatch.from_arrays([pa.array(c1), pa.array(c2), pa.array(left, pa.binary()), pa.array(right, pa.binary()), pa.array(mask)], names)

    def run(batches):
        c1, c2, left, right = np.zeros(0, np.int64), np.zeros(0, np.int64), [], []
        for batch in slices(batches, 5_000):
            c1, c2 = np.concatenate([c1, batch.column("c1").to_numpy()]), np.concatenate([c2, batch.column("c2").to_numpy()])
            left, right = left + batch.column("left").to_pylist(), right + batch.column("right").to_pylist()
            while len(c1) > CHUNK:  # whole cores only; a core has HOT snippets at most
                new = np.flatnonzero((c1[1:] != c1[:-1]) | (c2[1:] != c2[:-1])) + 1
                fits = new[new <= CHUNK]
                cut = int(fits[-1]) if len(fits) else int(new[0]) if len(new) else 0
                if not cut:
                    break
                yield solve(c1[:cut], c2[:cut], left[:cut], right[:cut])
                c1, c2, left, right = c1[cut:], c2[cut:], left[cut:], right[cut:]
        if len(c1):
            yield solve(c1, c2, left, right)

    names = ["c1", "c2", "left", "right", "mask"]
    dealt = snippets.repartition(partitions(snippets.sparkSession), "c1", "c2").sortWithinPartitions("c1", "c2", "left", "right")
    return dealt.select("c1", "c2", "left", "right").mapInArrow(run, "c1 long, c2 long, left binary, right binary, mask long")


def counted_masks(snippets: DataFrame) -> DataFrame:
    """As ``merged_masks``, for cores of any number of snippets: every window is counted with map-side combining."""
    key = ["c1", "c2", "left", "right"]
    inside = f"l <= octet_length(left) and {EDGE} - l <= octet_length(right)"
    window = f"concat(substring(left, octet_length(left) - l + 1, l), substring(right, 1, {EDGE} - l))"
    leaf = snippets.select(*key, F.explode(F.expr(f"sequence(0, {EDGE})")).alias("l")).where(inside)
    leaf = leaf.select(*key, "l", F.expr(f"case when l = 0 then substring(right, 1, {EDGE}) else {window} end").alias("w"))
    twice = leaf.groupBy("c1", "c2", "l", "w").agg(F.count("*").alias("n")).where("n > 1").drop("n")
    return leaf.join(twice, ["c1", "c2", "l", "w"]).groupBy(*key).agg(F.expr("bit_or(shiftleft(1L, l))").alias("mask"))


def repeated_windows(snippets: DataFrame) -> DataFrame:
    """(row, start, stop) of repeated windows, from the snippets of ``cut_snippets``."""
    key = ["c1", "c2", "left", "right"]
    same = snippets.groupBy(*key).agg(F.count("*").alias("n"))
    cores = same.groupBy("c1", "c2").agg(F.count("*").alias("kinds"), F.sum("n").alias("total")).where("total > 1")
    known = materialize(same.join(cores, ["c1", "c2"]), "cores")
    tidy(snippets.sparkSession)
    all_ = f"case when octet_length(left) + octet_length(right) < {EDGE} then 0L else aggregate(sequence(0, {EDGE}), 0L, (m, l) -> case when l <= octet_length(left) and {EDGE} - l <= octet_length(right) then m | shiftleft(1L, l) else m end) end"
    copies = known.where("n > 1").select(*key, F.expr(all_).alias("mask"))
    mixed = known.where("kinds > 1")
    found = merged_masks(mixed.where(F.col("kinds") <= HOT)).union(counted_masks(mixed.where(F.col("kinds") > HOT)))
    masks = copies.union(found.select(*key, "mask")).groupBy(*key).agg(F.expr("bit_or(mask)").alias("mask")).where("mask <> 0")
    masks = materialize(masks, "masks")
    tidy(snippets.sparkSession)
    hits = snippets.join(masks, key).select("row", "at", F.explode(F.expr(f"filter(sequence(0, {EDGE}), l -> (shiftright(mask, l) & 1) = 1)")).alias("l"))
    return hits.groupBy("row", "at").agg(F.min("l").alias("a"), F.max("l").alias("b"), F.sort_array(F.collect_list("l")).alias("ls")).select(
        "row", F.explode(F.expr(f"transform(ls, l -> struct(at - l as start, at - l + {LENGTH} as stop))")).alias("s")
    ).select("row", "s.start", "s.stop")


def dedup(docs: DataFrame, *, id_col="doc_id", text_col="text", with_text=False) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans (removed, in byte offsets), and the text if asked for."""
    picked = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    rows = numbered(picked, "doc_id")
    runs = materialize(find_runs(rows), "runs")
    kinds = runs.groupBy("g", "f1", "f2").agg(F.count("*").alias("n_runs"), F.min(F.struct("row", "at", "n", "anchor")).alias("one"))
    kinds = materialize(kinds, "kinds")
    tidy(docs.sparkSession)
    copied = kinds.where("n_runs > 1").select("g", "f1", "f2")
    whole = runs.join(copied, ["g", "f1", "f2"], "left_semi").select("row", F.col("at").alias("start"), F.expr(f"at + n - 1 + {LENGTH}").alias("stop"))
    shared = kinds.groupBy("g").agg(F.count("*").alias("k")).where("k > 1").select("g")
    undecided = kinds.where("n_runs = 1").join(shared, "g", "left_semi").select("one.*")
    # An undecided run may match inside a copied one, so one copy of each of those is cut too.
    heads = kinds.where("n_runs > 1").join(shared, "g", "left_semi").select("one.*")
    per_row = undecided.union(heads).groupBy("row").agg(_span_list("at", "n", "anchor").alias("open"))
    done = whole.groupBy("row").agg(_span_list("start", "stop").alias("done"))
    lists = done.join(per_row, "row", "full")
    held = materialize(rows.select("row", "text").join(lists, "row"), "held")
    tidy(docs.sparkSession)
    drop(runs)
    drop(kinds)
    snippets = materialize(cut_snippets(held.where("open is not null").select("row", "text", "open")), "snippets")
    edges = materialize(repeated_windows(snippets).groupBy("row").agg(_span_list("start", "stop").alias("edges")), "edges")
    drop(snippets)
    tidy(docs.sparkSession)
    joined = held.select("row", "text", "done").join(edges, "row", "left")
    fixed = _apply(joined, with_text)
    plain = rows.select("row", "doc_id", F.octet_length("text").cast("long").alias("whole"), F.sha2("text", 256).alias("sha"), *[F.col("text").alias("old")] * with_text)
    out = plain.join(fixed, "row", "left").select(
        "doc_id",
        F.col("whole").alias("n_bytes"),
        F.coalesce("n_removed", F.lit(0)).alias("n_removed"),
        F.coalesce("n_spans", F.lit(0)).alias("n_spans"),
        F.coalesce("kept_sha256", "sha").alias("kept_sha256"),
        "spans",
        *[F.coalesce("kept", F.col("old").cast("binary")).alias("kept")] * with_text,
    )
    return out


def _apply(joined: DataFrame, with_text: bool) -> DataFrame:
    def run(batches):
        for batch in slices(batches, 300):
            rows = []
            for row, text, done, edges in zip(batch.column("row").to_pylist(), texts(batch), batch.column("done").to_pylist(), batch.column("edges").to_pylist(), strict=True):
                step = np.zeros(len(text) + 1, np.int64)
                for s in (*(done or ()), *(edges or ())):
                    step[s["start"]] += 1
                    step[s["stop"]] -= 1
                gone = np.cumsum(step[:-1]) > 0
                kept = np.frombuffer(text, np.uint8)[~gone].tobytes()
                turn = np.flatnonzero(np.diff(np.concatenate([[False], gone, [False]]).astype(np.int8)))
                spans = [{"start": a, "stop": b} for a, b in turn.reshape(-1, 2).tolist()]
                rows.append({"row": row, "n_removed": int(gone.sum()), "n_spans": len(spans), "kept_sha256": hashlib.sha256(kept).hexdigest(), "spans": spans} | ({"kept": kept} if with_text else {}))
            yield from pa.Table.from_pylist(rows, schema).to_batches()

    fields = [("row", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string()), ("spans", pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())])))]
    schema = pa.schema(fields + [("kept", pa.binary())] * with_text)
    return joined.mapInArrow(run, "row long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start:int,stop:int>>" + ", kept binary" * with_text)
