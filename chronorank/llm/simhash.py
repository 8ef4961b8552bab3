"""SimHash near-duplicates: 64-bit fingerprints, pigeonhole blocks, Hamming check, components.

Two fingerprints that differ in at most ``d`` of 64 bits agree on at least ``b - d`` of ``b`` blocks, so they share
the key of some choice of ``b - d`` blocks. Copies collapse first: only distinct fingerprints take part. A bucket
is never expanded into its pairs; a task turns it into the edges of a spanning forest. Buckets above
``HOT_BUCKET`` fingerprints are dealt out again on finer keys, which keeps every link.

Null and empty texts have fingerprint zero and link like any other; rows that repeat a doc_id each count; a null
doc_id takes part but never names a component unless all its members are null; an empty table gives no rows.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.llm.fuzzy_lines import DOCUMENTS, similar_lines
from chronorank.llm.graph import components
from chronorank.llm.store import materialize, partitions, pick, slices, texts

SEED = 42
HOT_BUCKET = 50_000
#: Blocks of the longest keys: beyond, hot buckets are tiled.
MOST_BLOCKS = 10
#: Fingerprints of a bucket that are compared at once.
STRIP = 1 << 22


def fingerprint(text: bytes, shingle: int = 4) -> int:
    """Bit i is set if it is set in over half of the shingles' XXH64 values."""
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= shingle:
        return xxhash.xxh64_intdigest(joined, SEED)
    size = np.fromiter(map(len, words), np.int64, len(words))
    end = np.cumsum(size + 1) - 1
    view, digest = memoryview(joined), xxhash.xxh64_intdigest
    spans = zip((end - size)[: 1 - shingle].tolist(), end[shingle - 1 :].tolist(), strict=True)
    hashes = np.array([digest(view[s:e], SEED) for s, e in spans], "<u8")
    ones = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, *, id_col="doc_id", text_col="text", shingle: int = 4) -> DataFrame:
    """Rows (doc_id, fp); fp holds the 64 bits as a signed long."""
    source = pick(docs, id_col, text_col)

    def run(batches):
        for batch in slices(batches, 500):
            fps = np.array([fingerprint(t, shingle) for t in texts(batch)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fps)], ["doc_id", "fp"])

    return source.mapInArrow(run, f"doc_id {source.schema['doc_id'].dataType.simpleString()}, fp long")


def block_masks(blocks: int, distance: int) -> list[int]:
    """Bit masks of every choice of ``blocks - distance`` blocks of the 64 bits."""
    cuts = [64 * i // blocks for i in range(blocks + 1)]
    one = [((1 << (b - a)) - 1) << a for a, b in zip(cuts, cuts[1:], strict=False)]
    return [sum(c) for c in combinations(one, blocks - distance)]


def choose_blocks(n: int, distance: int) -> int:
    """Number of blocks with the least keys plus pairs that share a key by chance."""

    def cost(b):
        tables = comb(b, distance)
        return tables * n * (20 + n / 2.0 ** (64 * (b - distance) / b))

    return min(range(distance + 1, distance + 7), key=cost)


def _keyed(fps: DataFrame, masks: list[int]) -> DataFrame:
    signed = [m - (1 << 64) if m >> 63 else m for m in masks]
    keys = F.array(*[F.struct(F.lit(i).alias("t"), F.col("fp").bitwiseAND(F.lit(m).cast("long")).alias("key")) for i, m in enumerate(signed)])
    return fps.select("fp", F.explode(keys).alias("k")).select("k.t", "k.key", "fp")


def forest(fps: np.ndarray, distance: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges (a, b) that connect whatever links of at most ``distance`` bits connect among distinct ``fps``.

    Grows one tree at a time: every member of the tree is compared once with all that are still outside.
    """
    a, b = [], []
    left = fps.view(np.uint64)
    while len(left) > 1:
        front, left = left[:1], left[1:]
        while len(front) and len(left):
            rows = max(1, STRIP // len(left))
            near_by = np.full(len(left), -1, np.int64)
            for at in range(0, len(front), rows):
                near = np.bitwise_count(front[at : at + rows, None] ^ left[None, :]) <= distance
                hit = near.any(axis=0)
                near_by[hit] = at + near[:, hit].argmax(axis=0)
            got = near_by >= 0
            a.append(front[near_by[got]])
            b.append(left[got])
            front, left = left[got], left[~got]
    empty = np.zeros(0, np.uint64)
    return np.concatenate([empty, *a]).view(np.int64), np.concatenate([empty, *b]).view(np.int64)


def _bucket_edges(keyed: DataFrame, distance: int) -> DataFrame:
    """Forest edges of every bucket; a task reads its buckets one after another in key order."""

    def run(batches):
        rest = None

        def edges(t, key, fp, last):
            """Edges of all whole buckets, and the rows of the last one if more of it may come."""
            cut = np.flatnonzero((t[1:] != t[:-1]) | (key[1:] != key[:-1])) + 1
            starts, ends = np.concatenate([[0], cut]), np.concatenate([cut, [len(t)]])
            n_whole = len(starts) if last else len(starts) - 1
            size = (ends - starts)[:n_whole]
            s2 = starts[:n_whole][size == 2]
            x, y = fp[s2], fp[s2 + 1]
            ok = np.bitwise_count((x ^ y).view(np.uint64)) <= distance
            out = [(x[ok], y[ok])] + [forest(fp[s : s + k], distance) for s, k in zip(starts[:n_whole][size > 2].tolist(), size[size > 2].tolist(), strict=True)]
            keep = slice(len(t), None) if last else slice(starts[-1], None)
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(z)) for z in zip(*out, strict=True)], ["a", "b"]), (t[keep], key[keep], fp[keep])

        for batch in batches:
            cols = [batch.column(c).to_numpy(zero_copy_only=False) for c in ("t", "key", "fp")]
            if rest is not None:
                cols = [np.concatenate(z) for z in zip(rest, cols, strict=True)]
            if len(cols[0]):
                out, rest = edges(*cols, last=False)
                yield out
        if rest is not None and len(rest[0]):
            yield edges(*rest, last=True)[0]

    dealt = keyed.repartition(partitions(keyed.sparkSession), "t", "key").sortWithinPartitions("t", "key", "fp")
    return dealt.mapInArrow(run, "a long, b long")


def links(fps: DataFrame, distance: int = 4) -> DataFrame:
    """Edges (a, b) between distinct fingerprints, enough to connect all that links connect.

    Fingerprints of a bucket above ``HOT_BUCKET`` are keyed anew, with one block more a time, which makes keys longer. Keys
    that are still hot after the last choice are cut into tiles, and every two tiles meet in a task of their own.
    """
    blocks, found, left = choose_blocks(max(2, fps.count()), distance), None, fps
    while True:
        keyed = _keyed(left, block_masks(blocks, distance))
        sizes = keyed.groupBy("t", "key").agg(F.count("*").alias("n")).where(F.col("n") > HOT_BUCKET)
        hot = materialize(sizes, "hot")
        if hot.isEmpty():
            part = _bucket_edges(keyed, distance)
            return part if found is None else found.union(part)
        part = _bucket_edges(keyed.join(hot, ["t", "key"], "left_anti"), distance)
        found = part if found is None else found.union(part)
        if blocks >= MOST_BLOCKS:
            return found.union(_bucket_edges(_tiled(keyed, hot), distance))
        blocks, left = min(MOST_BLOCKS, blocks + 2), materialize(keyed.join(hot, ["t", "key"], "left_semi").select("fp").distinct(), "again")


def _tiled(keyed: DataFrame, hot: DataFrame) -> DataFrame:
    """Rows of hot keys, once for every pair of tiles that they belong to; the pair becomes part of the key."""
    tiles = hot.withColumn("tiles", F.ceil(F.col("n") * 2 / HOT_BUCKET).cast("int")).select("t", "key", "tiles")
    own = keyed.join(tiles, ["t", "key"]).withColumn("tile", F.expr("cast(pmod(xxhash64(fp), tiles) as int)"))
    pairs = "transform(sequence(0, tiles - 1), o -> least(o, tile) * tiles + greatest(o, tile))"
    return own.select(F.explode(F.expr(pairs)).alias("pair"), "t", "key", "fp").select(F.expr("cast(xxhash64(t, pair) as long)").alias("t"), "key", "fp")


def near_duplicates(docs: DataFrame, distance: int = 4, *, id_col="doc_id", text_col="text", shingle: int = 4) -> DataFrame:
    """Rows (doc_id, fp, component_id): the smallest doc_id that links reach, itself included."""
    marked = materialize(fingerprints(docs, id_col=id_col, text_col=text_col, shingle=shingle), "fingerprints")
    firsts = materialize(marked.groupBy("fp").agg(F.min("doc_id").alias("first")), "firsts")
    tied = firsts.groupBy("first").agg(F.count("*").alias("n")).where("n > 1 or first is null")
    if firsts.schema["first"].dataType.typeName() in ("long", "integer") and tied.isEmpty():
        # Every fingerprint goes by its smallest doc_id, so a component's smallest node is its name, and nothing meets by component.
        x, y = (firsts.select(F.col("fp").alias(c), F.col("first").cast("long").alias(f"{c}_id")) for c in "ab")
        edges = links(firsts.select("fp"), distance).join(x, "a").join(y, "b").select(F.col("a_id").alias("a"), F.col("b_id").alias("b"))
        named = firsts.join(components(edges), F.expr("first = node"), "left").select("fp", F.coalesce("root", "first").cast(marked.schema["doc_id"].dataType).alias("component_id"))
        return marked.join(named, "fp").select("doc_id", "fp", "component_id")
    found = components(links(firsts.select("fp"), distance))
    roots = firsts.join(found, firsts.fp == found.node, "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    lowest = roots.groupBy("root").agg(F.min("first").alias("component_id"))
    named = roots.join(lowest, "root").select("fp", "component_id")
    return marked.join(named, "fp").select("doc_id", "fp", "component_id")


def near_copies(distinct: DataFrame, distance: int = 4) -> DataFrame:
    """(node, root) of different texts (ln, line) that have a near copy: five-word shingles of Jaccard similarity 0.8 or more.

    Fingerprints of five-word shingles are linked as above; a link proposes a pair, and exact similarity decides. Texts of
    similarity 0.8 differ in about ten bits, beyond what blocks can find at this width, so MinHash bands propose the
    pairs that are too far apart. Equal fingerprints propose each text with the first of them.
    """
    marked = materialize(fingerprints(distinct, id_col="ln", text_col="line", shingle=5), "fingerprints")
    firsts = materialize(marked.groupBy("fp").agg(F.min("doc_id").alias("first")), "firsts")
    found = materialize(links(firsts.select("fp"), distance), "links")
    x, y = (firsts.select(F.col("fp").alias(c), F.col("first").alias(f"{c}_ln")) for c in "ab")
    pairs = found.join(x, "a").join(y, "b").select(F.col("a_ln").alias("a"), F.col("b_ln").alias("b"))
    same = marked.join(firsts, "fp").where("doc_id <> first").selectExpr("doc_id a", "first b")
    return similar_lines(distinct, DOCUMENTS, pairs.union(same))
