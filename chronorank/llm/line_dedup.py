"""Exact deduplication of lines or paragraphs by hashes of their normalised text.

A unit is normalised (case folded, white space collapsed) and digested to 128 bits. Digests are grouped over the
whole corpus with a map-side combined minimum, the earliest ranked occurrence of each stays, and all others are
removed. Every removed span keeps its byte offsets in the original text and names the document that holds the kept
copy. Every unit with a word takes part; a caller's ``min_words`` above one lets shorter units stay.

Null text has no units and stays null; repeated rows are documents of their own, later ones lose their units; null
doc_ids rank first; an empty table gives no rows; other columns don't take part.
"""

from __future__ import annotations

import re

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.llm.store import materialize, numbered, slices, texts

MIN_WORDS = 1
SEPARATORS = {"line": re.compile(rb"\n"), "paragraph": re.compile(rb"\n[ \t\r\f\v]*\n\s*")}


def split_units(text: bytes, unit: str) -> list[tuple[int, int]]:
    """Byte spans of the units, without their separators."""
    out, at = [], 0
    for m in SEPARATORS[unit].finditer(text):
        out.append((at, m.start()))
        at = m.end()
    return [*out, (at, len(text))]


def digest(raw: bytes, min_words: int) -> bytes | None:
    words = raw.decode().casefold().split()
    return xxhash.xxh3_128_digest(" ".join(words)) if len(words) >= min_words else None


def keyed(docs: DataFrame, id_col="doc_id", text_col="text", rank_col: str | None = None) -> DataFrame:
    """(row, rank, doc_id, text)."""
    rank = F.col(rank_col) if rank_col else F.col(id_col)
    named = docs.select(rank.alias("rank"), F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return numbered(named, "doc_id")


def units(rows: DataFrame, unit: str, min_words: int) -> DataFrame:
    """(row, unit, start, stop, digest) of every unit of at least ``min_words`` words."""

    def run(batches):
        for batch in slices(batches, 500):
            out = [[], [], [], [], []]
            for row, text in zip(batch.column("row").to_pylist(), texts(batch), strict=True):
                for k, (a, b) in enumerate(split_units(text, unit)):
                    if (d := digest(text[a:b], min_words)) is not None:
                        for c, v in zip(out, (row, k, a, b, d), strict=True):
                            c.append(v)
            kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, kinds, strict=True)], ["row", "unit", "start", "stop", "digest"])

    return rows.select("row", "text").mapInArrow(run, "row long, unit int, start int, stop int, digest binary")


def duplicate_spans(rows: DataFrame, unit="line", min_words=MIN_WORDS) -> DataFrame:
    """(row, spans): the units of a document that an earlier ranked equal unit makes superfluous, in text order."""
    marked = units(rows, unit, min_words).join(rows.select("row", "rank", "doc_id"), "row")
    marked = materialize(marked, "units")
    at = F.struct("rank", "row", "unit")
    firsts = marked.groupBy("digest").agg(F.min(F.struct("rank", "row", "unit", "doc_id")).alias("first"), F.count("*").alias("n")).where("n > 1").drop("n")
    again = marked.join(firsts, "digest").where(~F.expr("row = first.row and unit = first.unit"))
    span = F.struct("start", "stop", F.col("first.doc_id").alias("first_doc_id"), at.getField("unit").alias("unit"))
    return again.groupBy("row").agg(F.sort_array(F.collect_list(span)).alias("spans"))


def remove(rows: DataFrame, spans: DataFrame, unit: str) -> DataFrame:
    """(doc_id, text, n_removed, removed): texts without the spans; a removed unit takes its separator with it."""
    joined = rows.join(spans, "row", "left").select("doc_id", "text", "spans")

    def run(batches):
        for batch in slices(batches, 500):
            kept = []
            spans_of = [x or [] for x in batch.column("spans").to_pylist()]
            for text, spans_, null in zip(texts(batch), spans_of, batch.column("text").is_null().to_pylist(), strict=True):
                gone = {s["unit"] for s in spans_}
                all_ = split_units(text, unit)
                ends = [b for b, _ in all_[1:]] + [len(text)]
                kept.append(None if null else text if not gone else b"".join(text[a:e] for k, ((a, _), e) in enumerate(zip(all_, ends, strict=True)) if k not in gone))
            cols = [batch.column("doc_id"), pa.array(kept, pa.binary()).cast(pa.string()), pa.array(map(len, spans_of), pa.int64()), pa.array(spans_of, batch.column("spans").type)]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "text", "n_removed", "removed"])

    kind, inner = joined.schema["doc_id"].dataType.simpleString(), joined.schema["spans"].dataType.simpleString()
    return joined.mapInArrow(run, f"doc_id {kind}, text string, n_removed long, removed {inner}")


def dedup(docs: DataFrame, unit="line", min_words=MIN_WORDS, *, id_col="doc_id", text_col="text", rank_col=None) -> DataFrame:
    """One row per document with the remaining text and the removed spans."""
    rows = keyed(docs, id_col, text_col, rank_col)
    return remove(rows, duplicate_spans(rows, unit, min_words), unit)


