"""Near-duplicate lines: MinHash of character shingles, banding, exact Jaccard, one line kept per component.

Equal lines collapse first: units are sorted by a 128-bit digest of their normalised text. Distinct lines get a
one-permutation MinHash over ``SHINGLE`` consecutive characters: every shingle is hashed once, falls into a bin, and
each bin keeps its least hash; an empty bin borrows from the first full one of a fixed series of bins, so two lines agree in a bin with their
Jaccard similarity as probability. Bins form bands, whose number and width follow from the number of lines
(``plan_bands``): a pair of similarity 0.8 shares one with probability 0.996, and unrelated lines rarely do.

Keys travel packed, many to a row by cells of buckets. A band's bucket of up to ``SMALL`` lines gives its pairs; a
larger one gives the pairs of its first line, and is kept. Size codes in the keys' last byte drop pairs that can't reach the similarity. Each pair is checked once, by exact
Jaccard similarity of the two texts. Large buckets that the links found so far leave in parts are opened: their texts
meet in tasks that return a spanning forest, never all pairs. Beyond ``HOT`` lines, lines outside the bucket's
main part meet everyone else in tiles; lines of the main part never meet each other again. No pair of a bucket goes
unchecked. Components of all links are found by distributed union-find, and their earliest ranked occurrence stays.

Every unit with a word takes part; one of fewer than ``SHINGLE`` characters is a single shingle, and very long ones are
compared whole. Null text has no lines; repeated rows are documents of their own; of ties in rank the smaller row
name is first; null doc_ids rank first; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from itertools import chain
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.llm.graph import components
from chronorank.llm.line_dedup import keyed, split_units
from chronorank.llm.store import drop, listed, materialize, partitions, slices, texts, tidy

SHINGLE, THRESHOLD, MISS = 5, 0.8, 0.004
#: Similarity of unrelated texts, and how many of them a text may meet by chance, about.
BACKGROUND, CHANCE = 0.05, 0.1
MIN_WORDS = 1
SMALL, HOT = 8, 10_000
#: Digests of lines that a task remembers to have given.
GIVEN = 200_000
#: Keys that a task packs at once, and how many a cell of buckets holds, about.
PACK, CELL = 1 << 20, 1 << 19
#: Bits of the filter that says whose texts are needed.
SIEVE = 1 << 26
#: Words of a shingle of whole documents.
WORDS = 5
#: Sizes of similar sets differ by at most CODES steps of a code that grows by a factor of 1.06.
CODE, CODES = math.log(1.06), math.ceil(math.log(1 / THRESHOLD) / math.log(1.06)) + 1
_EMPTY = np.uint32(0xFFFFFFFF)


def normal_units(text: bytes, unit: str) -> tuple[list[tuple[int, int]], list[str]]:
    """Byte spans of the units, and their normalised texts, empty where a unit has no word."""
    spans = split_units(text, unit)
    parts = text.decode().casefold().split("\n") if unit == "line" else [text[a:b].decode().casefold() for a, b in spans]
    return spans, [" ".join(x.split()) for x in parts]


def lines(rows: DataFrame, unit: str, min_words: int) -> DataFrame:
    """(row, rank, unit, start, stop, d1, d2, line): ``line`` is the normalised text, null where the task has just given
    an equal one; d1 and d2 are its digest."""

    def run(batches):
        given = set()
        for batch in slices(batches, 500):
            of, ks, spans, held = [], [], [], []
            for i, text in enumerate(texts(batch)):
                where, parts = normal_units(text, unit)
                real = [k for k, x in enumerate(parts) if x and (min_words <= 1 or x.count(" ") + 1 >= min_words)]
                of += [i] * len(real)
                ks += real
                spans += [where[k] for k in real]
                held += [parts[k] for k in real]
            ends = np.array(spans, np.int32).reshape(-1, 2)
            own = pa.array(of, pa.int64())
            digests = [*map(xxhash.xxh3_128_digest, held)]
            for k, x in enumerate(digests):
                if x in given:
                    held[k] = None
                else:
                    given.add(x)
            if len(given) > GIVEN:
                given.clear()
            both = np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)
            cols = [batch.column("row").take(own), batch.column("rank").take(own), pa.array(ks, pa.int32()), pa.array(ends[:, 0]), pa.array(ends[:, 1]), pa.array(both[:, 0]), pa.array(both[:, 1]), pa.array(held, pa.string())]
            yield pa.RecordBatch.from_arrays(cols, names)

    names = ["row", "rank", "unit", "start", "stop", "d1", "d2", "line"]
    spec = f"row long, rank {rows.schema['rank'].dataType.simpleString()}, unit int, start int, stop int, d1 long, d2 long, line string"
    return rows.select("row", "rank", "text").mapInArrow(run, spec)


def placed_lines(rows: DataFrame, unit: str, min_words: int) -> DataFrame:
    """(row, rank, unit, start, stop, line, ln, first, head): every unit, with the number of its text, the row that holds
    the text's earliest ranked unit, and whether it is that unit; ``line`` is null but once for each ln."""
    every = lines(rows, unit, min_words).repartition(partitions(rows.sparkSession), "d1", "d2").sortWithinPartitions("d1", "d2", "rank", "row", "unit")

    def run(batches):
        base, n = TaskContext.get().partitionId() << 33, 0  # texts so far
        digest, first, told = None, 0, False  # of the text that may go on: its first row, and whether it has been given
        for batch in slices(batches, 10_000):
            if not batch.num_rows:
                continue
            d1, d2, row = (batch.column(c).to_numpy() for c in ("d1", "d2", "row"))
            head = np.ones(len(row), bool)
            head[1:] = (d1[1:] != d1[:-1]) | (d2[1:] != d2[:-1])
            head[0] = digest != (d1[0], d2[0])
            group = np.cumsum(head)  # 0: the text that goes on
            firsts = np.concatenate([[first], row[head]])
            has = np.flatnonzero(batch.column("line").is_valid().to_numpy(zero_copy_only=False))
            gives = np.ones(len(has), bool)
            gives[1:] = group[has[1:]] != group[has[:-1]]
            gives &= ~((group[has] == 0) & told)
            gone = np.ones(len(row), bool)
            gone[has[gives]] = False
            cols = [batch.column(c) for c in ("row", "rank", "unit", "start", "stop")]
            cols += [pc.if_else(pa.array(gone), pa.scalar(None, pa.string()), batch.column("line")), pa.array(base + n + group - 1), pa.array(firsts[group]), pa.array(head)]
            yield pa.RecordBatch.from_arrays(cols, names)
            told = bool((group[has] == group[-1]).any()) or (told and not head.any())
            digest, first, n = (d1[-1], d2[-1]), firsts[-1], n + int(group[-1])

    names = ["row", "rank", "unit", "start", "stop", "line", "ln", "first", "head"]
    spec = f"row long, rank {rows.schema['rank'].dataType.simpleString()}, unit int, start int, stop int, line string, ln long, first long, head boolean"
    return every.mapInArrow(run, spec)


def shingles(line: str) -> frozenset[str]:
    return frozenset(line[i : i + SHINGLE] for i in range(max(1, len(line) - SHINGLE + 1)))


def similar(a: frozenset, b: frozenset) -> bool:
    """Jaccard similarity of at least THRESHOLD, in whole numbers: a size bound first."""
    small, large = sorted((len(a), len(b)))
    if small * 5 < large * 4:
        return False
    both = len(a & b)
    return both * 5 >= (len(a) + len(b) - both) * 4


def plan_bands(n: int) -> tuple[int, int]:
    """(bands, values a band) for ``n`` texts: bands as narrow as chance meetings allow, as many as the recall needs."""
    for rows in range(4, 20):
        bands = math.ceil(math.log(MISS) / math.log(1 - THRESHOLD**rows))
        if bands * n * BACKGROUND**rows <= CHANCE:
            break
    return bands, rows


def _probes(bins: int) -> np.ndarray:
    """The fixed series of bins that an empty bin asks, by bin."""
    return np.random.default_rng(20).integers(0, bins, (64, bins))


def bin_minima(h: np.ndarray, size: np.ndarray, bins: int, probes: np.ndarray) -> np.ndarray:
    """Least 32-bit hash of every text and bin; ``h`` holds the texts' hashes in a row, ``size`` of each."""
    place = np.repeat(np.arange(len(size), dtype=np.int64) * bins, size)
    place += (h >> np.uint32(16)) * np.uint32(bins) >> np.uint32(16)
    out = np.full(len(size) * bins, _EMPTY, np.uint32)
    np.minimum.at(out, place, h * np.uint32(0x9E3779B1))  # an odd factor, so that the bin doesn't tell the value
    need = np.flatnonzero(out == _EMPTY)
    own = out.copy()
    for t, ask in enumerate(probes):
        if not len(need):
            break
        bin_ = need % bins
        got = own[need - bin_ + ask[bin_]]
        full = got != _EMPTY
        out[need[full]] = got[full] * np.uint32(2 * t + 3)
        need = need[~full]
    return out.reshape(len(size), bins)


def character_hashes(lines_: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """32-bit hashes of all shingles of the lines in a row, and their number by line."""
    size = np.array([max(1, len(x) - SHINGLE + 1) for x in lines_])
    # A gap after every line keeps shingles inside it.
    chars = np.frombuffer("".join([x + "\0" * (SHINGLE - 1) for x in lines_]).encode("utf-32-le"), "<u4")
    h = np.zeros(len(chars), np.uint32)
    for k in range(SHINGLE):
        h *= np.uint32(0x01000193)
        h[: len(chars) - k] += chars[k:]
    for shift, factor in ((16, 0x85EBCA6B), (13, 0xC2B2AE35)):
        h ^= h >> np.uint32(shift)
        h *= np.uint32(factor)
    h ^= h >> np.uint32(16)
    start = np.cumsum([0, *[len(x) + SHINGLE - 1 for x in lines_[:-1]]])
    real = np.repeat(start - np.cumsum(size) + size, size)
    real += np.arange(len(real))
    return h[real], size


def word_shingles(text: str) -> np.ndarray:
    """Distinct 64-bit hashes, in order, of every run of ``WORDS`` words (lower case, as in ``simhash``)."""
    words = text.encode().lower().split()
    own = np.array([*map(xxhash.xxh64_intdigest, words)] or [0], np.uint64)
    n = max(1, len(own) - WORDS + 1)
    h = np.full(n, len(own) if len(own) < WORDS else WORDS, np.uint64)
    for k in range(min(WORDS, len(own))):
        h = (h ^ own[k : k + n]) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(32)
    return np.unique(h)


def word_hashes(texts_: list[str]) -> tuple[np.ndarray, np.ndarray]:
    sets = [word_shingles(x) for x in texts_]
    return (np.concatenate(sets) >> np.uint64(32)).astype(np.uint32), np.array([*map(len, sets)])


def similar_hashes(a: np.ndarray, b: np.ndarray) -> bool:
    """As ``similar``, of sorted arrays without repeats."""
    small, large = (a, b) if len(a) <= len(b) else (b, a)
    if len(small) * 5 < len(large) * 4:
        return False
    both = int((large.take(np.searchsorted(large, small), mode="clip") == small).sum())
    return both * 5 >= (len(a) + len(b) - both) * 4


def line_set(line: str) -> tuple[str, np.ndarray | None]:
    """A line with its shingles as sorted whole numbers, 12 bits a character; none if a character needs more."""
    c = np.frombuffer(line.encode("utf-32-le"), "<u4").astype(np.uint64)
    if len(c) < SHINGLE or c.max() >= 1 << 12:
        return line, None
    n = len(c) - SHINGLE + 1
    codes = c[:n].copy()
    for k in range(1, SHINGLE):
        codes |= c[k : k + n] << np.uint64(12 * k)
    codes.sort()
    return line, codes[np.concatenate([[True], codes[1:] != codes[:-1]])]


def line_sets(lines_: list[str]) -> list[tuple[str, np.ndarray | None]]:
    """``line_set`` of each line, most of it for all lines at once."""
    size = np.array([len(x) for x in lines_], np.int64)
    # A gap after every line keeps it from being empty; codes that reach into it are not used.
    c = np.frombuffer("".join([x + "\0" for x in lines_]).encode("utf-32-le"), "<u4").astype(np.uint64)
    starts = np.cumsum(size + 1) - size - 1
    plain = ((np.maximum.reduceat(c, starts) < 1 << 12) & (size >= SHINGLE)).tolist() if len(lines_) else []
    codes = c.copy()
    for k in range(1, SHINGLE):
        codes[:-k] |= c[k:] << np.uint64(12 * k)
    fresh = np.ones(len(c), bool)
    spans = [*zip(starts.tolist(), (starts + size - SHINGLE + 1).tolist(), strict=True)]
    for (a, b), ok in zip(spans, plain, strict=True):
        if ok:
            codes[a:b].sort()
    fresh[1:] = codes[1:] != codes[:-1]
    fresh[starts] = True
    return [(x, codes[a:b][fresh[a:b]] if ok else None) for x, (a, b), ok in zip(lines_, spans, plain, strict=True)]


def similar_sets(a: tuple, b: tuple) -> bool:
    """As ``similar``, of ``line_set``."""
    if a[1] is None or b[1] is None:
        return similar(shingles(a[0]), shingles(b[0]))
    return similar_hashes(a[1], b[1])


def similar_line(own: tuple, line: str) -> bool:
    """Whether ``line`` is similar to the line of ``own``; a line too short for that needs no set."""
    if own[1] is not None and 5 * max(1, len(line) - SHINGLE + 1) < 4 * len(own[1]):
        return False
    return similar_sets(own, line_set(line))


class Kind(NamedTuple):
    """What texts are compared by: their sets, hashes of their sets, the check of two sets, texts hashed at once.

    A size code comes from the number of hashes. Characters' hashes repeat with their shingles, which sets don't, so
    there the code can't bound the similarity and is left out."""

    sets: Callable
    hashes: Callable
    similar: Callable
    rows: int
    coded: bool


LINES = Kind(line_sets, character_hashes, similar_sets, 400, False)
DOCUMENTS = Kind(lambda texts_: [*map(word_shingles, texts_)], word_hashes, similar_hashes, 100, True)


def band_keys(texts_: list[str], kind: Kind, bands: int, rows: int, probes: np.ndarray) -> np.ndarray:
    """A key per text and band: 56 bits of the bucket, 8 of the size."""
    h, size = kind.hashes(texts_)
    least = bin_minima(h, size, bands * rows, probes).astype(np.uint64)
    key = np.repeat(np.arange(1, bands + 1, dtype=np.uint64)[None, :], len(texts_), axis=0)
    for r in range(rows):
        key = (key ^ least[:, r::rows]) * np.uint64(0x9E3779B97F4A7C15)
        key ^= key >> np.uint64(32)
    code = np.minimum(255, np.log(size) / CODE).astype(np.uint64) if kind.coded else np.zeros(len(size), np.uint64)
    return (key & ~np.uint64(0xFF) | code[:, None]).view(np.int64)


def bucket_pairs(distinct: DataFrame, kind: Kind = LINES) -> DataFrame:
    """(bucket, a, b): bucket null for a pair to check; else a is a line of a large bucket and b is null."""
    lines_ = distinct.count()
    bands, width = plan_bands(lines_)
    probes = _probes(bands * width)

    cells = max(4 * partitions(distinct.sparkSession), lines_ * bands // CELL)
    bits = min(32, max(1, (cells - 1).bit_length()))

    def keys(batches):
        held, n = [], 0
        for batch in chain(slices(batches, kind.rows), [None]):
            if batch is not None and batch.num_rows:
                found = band_keys(listed(batch.column("line")), kind, bands, width, probes)
                held.append((found.ravel(), np.repeat(batch.column("ln").to_numpy(), bands)))
                n += found.size
            if n >= PACK or (batch is None and n):
                yield pack(*map(np.concatenate, zip(*held, strict=True)), bits)
                held, n = [], 0

    def pairs(batches):
        at, held, n, large = None, [], 0, {}

        def settle(last):
            out, *left = meetings(*map(np.concatenate, zip(*held, strict=True)), large, last)
            for bucket, a, b in out:
                if len(a):
                    cols = [pa.nulls(len(a), pa.int64()) if x is None else pa.array(np.broadcast_to(x, len(a))) for x in (bucket, a, b)]
                    yield pa.RecordBatch.from_arrays(cols, ["bucket", "a", "b"])
            held[:] = [left]

        for batch in slices(batches, 64):
            for cell, packed in zip(batch.column("cell").to_pylist(), batch.column("packed"), strict=True):
                if cell != at:
                    if held:
                        yield from settle(True)
                    at, held, n, large = cell, [], 0, {}
                held.append(unpack(packed.as_buffer()))
                n += len(held[-1][0])
                if n > 8 * CELL:  # a cell with very large buckets, which need not wait for their last row
                    yield from settle(False)
                    n = 0
        if held:
            yield from settle(True)

    every = distinct.select("ln", "line").mapInArrow(keys, "cell long, packed binary")
    dealt = every.repartition(partitions(distinct.sparkSession), "cell").sortWithinPartitions("cell")
    return dealt.mapInArrow(pairs, "bucket long, a long, b long")


def pack(key: np.ndarray, ln: np.ndarray, bits: int) -> pa.RecordBatch:
    """A row per cell, the first ``bits`` bits of a key: its number, and its keys and lines byte by byte, which compress."""
    cell = key.view(np.uint64) >> np.uint64(64 - bits)
    if bits <= 16:
        cell = cell.astype(np.uint16)  # sorted by radix
    order = np.argsort(cell, kind="stable")
    cell = cell[order]
    cuts = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]]))
    both = np.stack([key[order], ln[order]], axis=1).view(np.uint8)
    packed = [np.ascontiguousarray(x.T).tobytes() for x in np.split(both, cuts[1:])]
    return pa.RecordBatch.from_arrays([pa.array(cell[cuts].astype(np.int64)), pa.array(packed, pa.binary())], ["cell", "packed"])


def unpack(packed) -> tuple[np.ndarray, np.ndarray]:
    """Keys and lines of a row of ``pack``."""
    both = np.ascontiguousarray(np.frombuffer(packed, np.uint8).reshape(16, -1).T).view(np.int64)
    return both[:, 0], both[:, 1]


def meetings(key: np.ndarray, ln: np.ndarray, large: dict[int, tuple], last: bool) -> tuple[list[tuple], np.ndarray, np.ndarray]:
    """What the buckets of some rows give, as (bucket, a, b), and the rows that wait for others: those of small buckets,
    unless these are the ``last`` rows. ``large`` holds the first rows of large buckets, new ones included."""
    order = np.argsort(key)
    key, ln = key[order], ln[order]
    bucket = key >> 8
    starts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])[: len(key)])
    sizes = np.diff(np.append(starts, len(key)))
    big = sizes > SMALL
    if large:
        big |= np.isin(bucket[starts], [*large])
    out, stay = [], np.full(len(key), not last)
    for at, k in zip(starts[big].tolist(), sizes[big].tolist(), strict=True):
        own = slice(at, at + k)
        out += _large(key[own], ln[own], large.setdefault(int(bucket[at]), _first(key[own], ln[own])))
        stay[own] = False
    for k in range(2, SMALL + 1) if last else ():
        at = starts[(sizes == k) & ~big]
        i, j = np.triu_indices(k, 1)
        x, y = (at[:, None] + i).ravel(), (at[:, None] + j).ravel()
        fit = np.abs((key[y] & 255) - (key[x] & 255)) <= CODES
        x, y = ln[x[fit]], ln[y[fit]]
        out.append((None, np.maximum(x, y), np.minimum(x, y)))  # the same way in every band
    return out, key[stay], ln[stay]


def _first(key: np.ndarray, ln: np.ndarray) -> tuple:
    """The row that a large bucket's others are paired with: of the least ln, so that buckets of one group agree on it."""
    at = int(ln.argmin())
    return key[at], ln[at]


def _large(key: np.ndarray, ln: np.ndarray, first: tuple) -> list[tuple]:
    """Rows of a large bucket: its members, and those that its first row may be similar to."""
    near = (np.abs((key & 255) - (first[0] & 255)) <= CODES) & (ln != first[1])
    return [(first[0] >> 8, ln, None), (None, np.maximum(ln[near], first[1]), np.minimum(ln[near], first[1]))]


def sieve(table: DataFrame, ids: DataFrame) -> DataFrame:
    """``table`` with a column ``hit``: whether its ln may be among ``ids`` (ln), as all are that are. A filter of ``SIEVE``
    bits, at most ``SIEVE`` / 64 rows whatever the data, keeps most other rows out of the shuffle that follows."""
    at = F.expr(f"pmod(xxhash64(ln), {SIEVE}L)")
    words = ids.select(at.alias("at")).groupBy(F.expr("at div 64").alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(at % 64 as int)))").alias("bits"))
    held = table.withColumn("at", at).join(F.broadcast(materialize(words, "sieve")), F.expr("at div 64 = word"), "left")
    return held.withColumn("hit", F.expr("bits is not null and (shiftright(bits, cast(at % 64 as int)) & 1) = 1")).drop("at", "word", "bits")


def sift(distinct: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of ``distinct`` (ln, line) whose ln may be among ``ids`` (ln), and all that are."""
    return sieve(distinct.select("ln", "line"), ids).where("hit").drop("hit")


def check_pairs(pairs: DataFrame, distinct: DataFrame, kind: Kind = LINES) -> DataFrame:
    """The pairs (a, b) whose texts are similar. Texts are dealt out once, to the pairs' ends, and meet by pair, in order of b."""
    one = materialize(pairs.distinct(), "pairs")
    distinct = sift(distinct, one.selectExpr("a ln").union(one.select("b")))
    ends = one.selectExpr("a", "b", "a ln", "0 side").union(one.selectExpr("a", "b", "b", "1"))
    held = ends.join(distinct, "ln").drop("ln")
    met = held.repartition(partitions(one.sparkSession), "a", "b").sortWithinPartitions("b", "a", "side").select("a", "b", "side", "line")

    def run(batches):
        of, own, left = None, None, None
        for batch in slices(batches, 500):
            out, (firsts, seconds, sides, held) = [], (listed(batch.column(c)) for c in ("a", "b", "side", "line"))
            before = of
            need = []  # of each b one text
            for b, side in zip(seconds, sides, strict=True):
                need.append(side == 0 or b != before)
                before = before if side == 0 else b
            sets = iter(kind.sets([x for x, n in zip(held, need, strict=True) if n]))
            for a, b, side, n in zip(firsts, seconds, sides, need, strict=True):
                if side == 0:
                    left = next(sets)
                    continue
                if n:
                    of, own = b, next(sets)
                if kind.similar(own, left):
                    out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], ["a", "b"])

    return met.mapInArrow(run, "a long, b long")


def forest(ids: list[int], tree: list[int], sets: list, similar: Callable) -> list[tuple[int, int]]:
    """Edges that connect whatever similar pairs connect, beyond the trees that are known to be connected.

    Lines of a tree compare with the lines outside it; a line found similar joins with its whole tree.
    """
    members: dict[int, list[int]] = {}
    for i, t in enumerate(tree):
        members.setdefault(t, []).append(i)
    out, left = [], sorted(members.values(), key=len)
    while len(left) > 1:
        front, rest = left[0], left[1:]
        while front and rest:
            x = front.pop()
            stay = []
            for group in rest:
                y = next((y for y in group if similar(sets[x], sets[y])), None)
                if y is None:
                    stay.append(group)
                else:
                    out.append((ids[x], ids[y]))
                    front = front + group
            rest = stay
        left = rest
    return out


def open_buckets(members: DataFrame, distinct: DataFrame, trees: DataFrame, kind: Kind = LINES) -> DataFrame:
    """Forest edges (a, b) of the large buckets, rows (bucket, ln), whose lines are not all connected yet.

    Lines of the bucket's largest tree need no more meetings among themselves: tiles hold the others, and each tile meets
    every tile, so a line's copies follow the number of lines outside that tree.
    """
    spark = distinct.sparkSession
    named = members.join(trees.withColumnRenamed("node", "ln"), "ln", "left").select("bucket", "ln", F.coalesce("root", "ln").alias("tree"))
    per = named.groupBy("bucket", "tree").agg(F.count("*").alias("n"))
    sizes = per.groupBy("bucket").agg(F.sum("n").alias("n"), F.max(F.struct("n", "tree")).alias("main"), F.count("*").alias("trees")).where("trees > 1")
    sizes = sizes.selectExpr("bucket", "main.tree main", "cast(ceil(n / {0}) as int) tiles".format(HOT), "cast(ceil((n - main.n) / {0}) as int) loose".format(HOT))
    own = named.join(sizes, "bucket").withColumn("at", F.expr("xxhash64(ln)"))
    # A meeting is (loose tile, tile of all); loose lines sit in both parts of theirs.
    spread = """case when tiles = 1 then array(0)
        when tree = main then transform(sequence(0, loose - 1), o -> o * tiles + cast(pmod(at, tiles) as int))
        else array_distinct(concat(transform(sequence(0, tiles - 1), o -> cast(pmod(at, loose) as int) * tiles + o),
          transform(sequence(0, loose - 1), o -> o * tiles + cast(pmod(at, tiles) as int)))) end"""
    asked = materialize(own.select("bucket", "ln", "tree", F.explode(F.expr(spread)).alias("pair")), "asked")
    filled = asked.join(sift(distinct, asked.select("ln")), "ln").repartition(partitions(spark), "bucket", "pair").sortWithinPartitions("bucket", "pair", "ln")

    def run(batches):
        at, ids, tree, sets = None, [], [], []

        def solve():
            found = forest(ids, tree, sets, kind.similar)
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], pa.int64()) for k in (0, 1)], ["a", "b"])

        for batch in slices(batches, 500):
            named_ = (listed(batch.column(c)) for c in ("bucket", "pair", "ln", "tree"))
            for bucket, pair, ln, t, own in zip(*named_, kind.sets(listed(batch.column("line"))), strict=True):
                if (bucket, pair) != at:
                    if len(ids) > 1:
                        yield solve()
                    at, ids, tree, sets = (bucket, pair), [], [], []
                ids.append(ln)
                tree.append(t)
                sets.append(own)
        if len(ids) > 1:
            yield solve()

    return filled.mapInArrow(run, "a long, b long")


def similar_lines(distinct: DataFrame, kind: Kind = LINES, more_pairs: DataFrame | None = None) -> DataFrame:
    """(node, root) of the distinct lines (ln, line) that have a near-duplicate; root is the component's smallest ln.
    ``more_pairs`` (a, b) are checked beside those of the bands."""
    spark = distinct.sparkSession
    met = materialize(bucket_pairs(distinct, kind), "met")
    tidy(spark)
    pairs = met.where("bucket is null").select("a", "b")
    edges = materialize(check_pairs(pairs if more_pairs is None else pairs.union(more_pairs), distinct, kind), "links")
    tidy(spark)
    trees = components(edges)
    members = met.where("bucket is not null").selectExpr("bucket", "a ln")
    if not members.isEmpty():
        more = materialize(open_buckets(members, distinct, trees, kind), "links")
        if not more.isEmpty():
            trees = components(edges.union(more))
    drop(met)
    tidy(spark)
    return trees


def duplicate_spans(rows: DataFrame, unit="line", min_words=MIN_WORDS) -> DataFrame:
    """(row, spans): the units that an earlier ranked, equal or similar unit makes superfluous, in text order."""
    placed = materialize(placed_lines(rows, unit, min_words), "placed")
    tidy(rows.sparkSession)
    trees = similar_lines(placed.where("line is not null").select("ln", "line"))
    # Units of a text that has no tree know their first; the others ask their tree.
    asking = sieve(placed.drop("line"), trees.select(F.col("node").alias("ln"))).where("hit or not head")
    firsts = asking.where("head and hit").join(trees, F.expr("ln = node"))
    best = firsts.groupBy("root").agg(F.min(F.struct("rank", "row", "unit")).alias("best"))
    marks = trees.join(best, "root").select(F.col("node").alias("ln"), F.col("best.row").alias("r"), F.col("best.unit").alias("u"))
    again = asking.join(marks, "ln", "left").where("case when r is null then not head else row <> r or unit <> u end")
    ids = rows.select(F.col("row").alias("of"), F.col("doc_id").alias("first_doc_id"))
    again = again.withColumn("of", F.coalesce("r", "first")).join(ids, "of")
    return again.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("start", "stop", "first_doc_id", "unit"))).alias("spans"))


def report(docs: DataFrame, unit="line", min_words=MIN_WORDS, *, id_col="doc_id", text_col="text", rank_col=None) -> DataFrame:
    """One row per document: doc_id, n_removed and the removed spans; ``line_dedup.remove`` turns spans into texts."""
    rows = keyed(docs, id_col, text_col, rank_col)
    spans = duplicate_spans(rows, unit, min_words)
    return rows.select("row", "doc_id").join(spans, "row", "left").select("doc_id", F.coalesce(F.size("spans"), F.lit(0)).cast("long").alias("n_removed"), F.col("spans").alias("removed"))
