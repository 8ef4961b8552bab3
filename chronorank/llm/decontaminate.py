"""Benchmark decontamination with a distributed positional inverted index.

The index holds segments: runs of whole documents from one task, of bounded size. A segment stores its terms and, for
each, the sorted positions, as differences; and per document its first position and word count. All terms of the
training texts are posted, so that any later benchmark is looked up in the same index, without the texts. Every
benchmark phrase is looked up from its rarest term, by frequency over the whole corpus: the term's positions, less its
offset, are candidate starts; the sorted lists of the other terms, adjusted by their offsets, are intersected with
them from rare to common. A segment's lists are one array, sorted by term and position, so that each step intersects the
candidates of all phrases at once. Starts whose phrase would cross into the next document are dropped. Proximity uses
the same lists: from the rarest term on, each further term must have a position in reach; what is left is checked
exactly.

Only the benchmark is broadcast, its size checked. Null and empty texts have no words and are clean; very long texts are
segments of their own; items without words match nothing; items and documents that repeat each count (an item_id
once); of equally rare terms the first leads; empty tables give no hits.
"""

from __future__ import annotations

from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronorank.llm.store import checked_rows, new_path, pick, slices, texts

#: Bytes that part words: all ASCII but letters and digits. Letters A-Z become a-z.
PARTS = bytes(c if c >= 0x80 or chr(c).isdigit() or chr(c).islower() else c + 32 if chr(c).isupper() else 0x20 for c in range(256))
WINDOW = 10
SEGMENT_WORDS = 1 << 18
#: Candidate starts that are intersected at once.
CANDIDATES = 1 << 21
MAX_ITEM_WORDS = 5_000_000
#: Words that a proximity match may hold beyond its phrase's length, in a report.
SLOP = 2


def words(text: bytes) -> list[bytes]:
    return text.translate(PARTS).split()


class Phrases:
    """Distinct windows of the items, in term numbers; small enough to broadcast, which ``load`` checks."""

    def __init__(self, items: list[tuple], window: int):
        self.window = window
        term: dict[bytes, int] = {}
        known: dict[tuple, list[int]] = {}
        self.items: list[str] = []
        for item, text in items:
            ws = [term.setdefault(w, len(term)) for w in words(text)]
            if not ws:
                continue
            self.items.append(str(item))
            for at in range(max(1, len(ws) - window + 1)):
                owners = known.setdefault(tuple(ws[at : at + window]), [])
                if not owners or owners[-1] != len(self.items) - 1:
                    owners.append(len(self.items) - 1)
        self.term = term
        self.phrases = list(known)
        self.owners = list(known.values())

    @classmethod
    def load(cls, benchmark: DataFrame, window: int, id_col="item_id", text_col="text") -> Phrases:
        rows = benchmark.select(F.col(id_col).alias("i"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
        size = rows.agg(F.coalesce(F.sum(F.octet_length("t")), F.lit(0))).first()[0]
        if size > 6 * MAX_ITEM_WORDS:
            raise ValueError(f"benchmark of {size} bytes; split it and join the results")
        items = sorted(checked_rows(rows, MAX_ITEM_WORDS, "benchmark items"), key=lambda r: (r.i is not None, r.i))
        return cls([(r.i, r.t.encode()) for r in items], window)


_INDEX = "doc_id array<{kind}>, first array<int>, n_words array<int>, term array<string>, n array<int>, steps binary"


def build_index(docs: DataFrame, phrases, path: str, *, id_col="doc_id", text_col="text") -> DataFrame:
    """Write the segments of ``docs``, with postings of every term; ``steps`` are differences of positions. ``phrases`` may be
    None: the index doesn't depend on what will be looked up."""
    from pyspark.sql.pandas.types import to_arrow_schema

    source = pick(docs, id_col, text_col)
    spec = _INDEX.format(kind=source.schema["doc_id"].dataType.simpleString())
    schema = to_arrow_schema(docs.sparkSession.createDataFrame([], spec).schema)

    def segment(docs_, plain):
        split = pc.ascii_split_whitespace(pa.array([x for x in plain if x], pa.binary()).cast(pa.string()))
        size = np.zeros(len(plain), np.int64)
        size[[i for i, x in enumerate(plain) if x]] = pc.list_value_length(split).to_numpy()
        coded = split.flatten().dictionary_encode()
        ids = coded.indices.to_numpy().astype(np.int64)
        n = np.bincount(ids, minlength=len(coded.dictionary))
        by = np.argsort(ids << 32 | np.arange(len(ids)))
        steps = np.diff(by, prepend=0).astype("<i4").tobytes()
        cols = [pa.array([x], f.type) for x, f in zip((docs_, np.cumsum(size) - size, size), schema, strict=False)]
        lists = [pa.ListArray.from_arrays(pa.array([0, len(n)], pa.int32()), x) for x in (coded.dictionary, pa.array(n, pa.int32()))]
        return pa.RecordBatch.from_arrays([*cols, *lists, pa.array([steps], pa.binary())], schema.names)

    def run(batches):
        docs_, plain, total = [], [], 0
        for batch in slices(batches, 300):
            for doc, text in zip(batch.column("doc_id").to_pylist(), texts(batch), strict=True):
                clean = text.translate(PARTS).strip(b" ")
                docs_.append(doc)
                plain.append(clean)
                total += clean.count(b" ") + 1
                if total >= SEGMENT_WORDS:
                    yield segment(docs_, plain)
                    docs_, plain, total = [], [], 0
        if docs_:
            yield segment(docs_, plain)

    source.mapInArrow(run, spec).write.option("compression", "zstd").parquet(path)
    return docs.sparkSession.read.parquet(path)


def frequencies(index: DataFrame, terms: DataFrame) -> DataFrame:
    """Rows (term, n): positions of each of ``terms`` (term) in the whole corpus."""
    every = index.select(F.explode(F.arrays_zip("term", "n")).alias("x")).select("x.term", "x.n")
    return every.join(F.broadcast(terms), "term").groupBy("term").agg(F.sum("n").alias("n"))  # terms of the checked benchmark


class Segment:
    """One segment's lists of positions for the wanted terms, as one array sorted by term and position."""

    def __init__(self, row: dict, number: dict[str, int]):
        self.doc_id, self.first, self.n_words = row["doc_id"], np.array(row["first"], np.int64), np.array(row["n_words"], np.int64)
        self.length = int(self.first[-1] + self.n_words[-1])
        mine = np.array([*map(number.get, row["term"], repeat(-1))], np.int64)
        n = np.array(row["n"], np.int64)
        at = np.cumsum(np.frombuffer(row["steps"], "<i4").astype(np.int64))
        keep = np.repeat(mine >= 0, n)
        ids, self.at = np.repeat(mine[mine >= 0], n[mine >= 0]), at[keep]
        by = np.argsort(ids << 32 | self.at)
        self.at = self.at[by]
        self.keys = ids[by] << 32 | self.at
        self.n = np.bincount(ids, minlength=len(number))
        self.begin = np.cumsum(self.n) - self.n

    def has(self, term: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Whether each term is posted at its position."""
        want = term << 32 | at
        found = np.searchsorted(self.keys, want)
        return (at >= 0) & (self.keys.take(found, mode="clip") == want) if len(self.keys) else np.zeros(len(at), bool)

    def within(self, term: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """Whether each term is posted at some position from low to high."""
        if not len(self.keys):
            return np.zeros(len(low), bool)
        first, last = term << 32 | np.maximum(low, 0), term << 32 | np.maximum(high, 0)
        found = self.keys.take(np.searchsorted(self.keys, first), mode="clip")
        return (first <= found) & (found <= last) & (high >= 0)

    def postings(self, term: int) -> np.ndarray:
        return self.at[self.begin[term] : self.begin[term] + self.n[term]]

    def doc_of(self, at: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.first, at, side="right") - 1

    def inside(self, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Whether so many words from each start lie in one document."""
        doc = self.doc_of(start)
        return start + size <= self.first[doc] + self.n_words[doc]


class Lookup:
    """Phrases as matrices, each with its offsets ordered from the rarest term to the most common."""

    def __init__(self, phrases: Phrases, frequency: dict[str, int]):
        self.width = phrases.window
        self.number = {t.decode(): i for t, i in phrases.term.items()}
        self.size = np.array([len(p) for p in phrases.phrases], np.int64)
        self.terms = np.zeros((len(self.size), self.width), np.int64)
        rank = np.array([frequency.get(t, 0) for t in self.number], np.int64)
        for i, p in enumerate(phrases.phrases):
            self.terms[i, : len(p)] = p
        counts = np.where(np.arange(self.width)[None, :] < self.size[:, None], rank[self.terms] if len(rank) else 0, np.iinfo(np.int64).max)
        self.order = np.argsort(counts, axis=1, kind="stable")
        self.owner_n = np.array([len(o) for o in phrases.owners], np.int64)
        self.owner = np.array([i for o in phrases.owners for i in o], np.int64)
        self.owner_at = np.cumsum(self.owner_n) - self.owner_n
        self.items = phrases.items

    def _rarest(self, seg: Segment):
        """(phrase, position of its rarest term, that term's offset), some at a time, for phrases whose terms all occur."""
        if not len(self.size) or not len(seg.at):
            return
        real = np.arange(self.width)[None, :] < self.size[:, None]
        live = np.flatnonzero(((seg.n[self.terms] > 0) | ~real).all(axis=1))
        rare_at = self.order[live, 0]
        rare = self.terms[live, rare_at]
        n = seg.n[rare]
        cuts = [0, *(np.flatnonzero(np.diff(np.cumsum(n) // CANDIDATES)) + 1).tolist(), len(live)]
        for a, b in zip(cuts, cuts[1:], strict=False):
            k = n[a:b]
            phrase = np.repeat(live[a:b], k)
            within = np.arange(len(phrase)) - np.repeat(np.cumsum(k) - k, k)
            yield phrase, seg.at[np.repeat(seg.begin[rare[a:b]], k) + within], np.repeat(rare_at[a:b], k)

    def exact(self, seg: Segment) -> tuple[np.ndarray, np.ndarray]:
        """(phrase, start) of every occurrence in the segment."""
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        for phrase, at, offset in self._rarest(seg):
            start = at - offset
            for step in range(1, self.width):
                offset = self.order[phrase, step]
                same = seg.has(self.terms[phrase, offset], start + offset) | (step >= self.size[phrase])
                phrase, start = phrase[same], start[same]
            ok = (start >= 0) & seg.inside(start, self.size[phrase])
            out.append((phrase[ok], start[ok]))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))

    def near(self, seg: Segment, slop: int) -> tuple[np.ndarray, np.ndarray]:
        """(phrase, start) of every place where a term of the phrase begins a span, of its length plus ``slop`` words
        at most, that holds all its terms in any order."""
        found = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        for phrase, at, _ in self._rarest(seg):
            for step in range(1, self.width):  # every other term in reach of the rarest, from rare to common
                reach = self.size[phrase] + slop - 1
                ok = seg.within(self.terms[phrase, self.order[phrase, step]], at - reach, at + reach) | (step >= self.size[phrase])
                phrase, at = phrase[ok], at[ok]
            # Spans that begin up to the reach before the rarest term, at one of the phrase's terms.
            back = self.size[phrase] + slop
            p = np.repeat(phrase, back)
            start = np.repeat(at, back) - (np.arange(len(p)) - np.repeat(np.cumsum(back) - back, back))
            real = np.arange(self.width)[None, :] < self.size[p][:, None]
            begins = np.zeros(len(p), bool)
            for j in range(self.width):
                begins |= real[:, j] & seg.has(self.terms[p, j], start)
            p, start = np.unique(np.stack([p[begins], start[begins]]), axis=1)
            doc = seg.doc_of(start)
            last = np.minimum(start + self.size[p] + slop, seg.first[doc] + seg.n_words[doc]) - 1
            for j in range(self.width):
                ok = seg.within(self.terms[p, j], start, last) | (j >= self.size[p])
                p, start, last = p[ok], start[ok], last[ok]
            found.append((p, start))
        return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def _rows(batch: pa.RecordBatch):
    for b in range(batch.num_rows):
        yield {c: batch.column(c)[b].as_py() for c in batch.schema.names}


def _lookup(index: DataFrame, phrases):
    terms = index.sparkSession.createDataFrame([(t.decode(),) for t in phrases.value.term], "term string")
    found = {r.term: r.n for r in checked_rows(frequencies(index, terms), MAX_ITEM_WORDS, "benchmark terms")}
    return index.sparkSession.sparkContext.broadcast(Lookup(phrases.value, found))


def _kind(index: DataFrame) -> str:
    return index.schema["doc_id"].dataType.elementType.simpleString()


def contamination(index: DataFrame, phrases, slop: int = SLOP) -> DataFrame:
    """Per document: doc_id, n_words, n_hit (words inside an occurrence of a phrase), items (their ids, as sorted strings),
    near_items (those with all words of a phrase in a span of its length plus ``slop`` words)."""
    lookup = _lookup(index, phrases)

    def items_of(look, seg, phrase, start):
        k = look.owner_n[phrase]
        doc = np.repeat(seg.doc_of(start), k)
        item = look.owner[np.repeat(look.owner_at[phrase], k) + np.arange(len(doc)) - np.repeat(np.cumsum(k) - k, k)]
        items: list[list[str]] = [[] for _ in seg.doc_id]
        for d, i in np.unique(np.stack([doc, item]), axis=1).T.tolist():
            items[d].append(look.items[i])
        return pa.array([sorted(set(x)) for x in items], pa.list_(pa.string()))

    def run(batches):
        look = lookup.value
        for row in (r for b in slices(batches, 4) for r in _rows(b)):
            seg = Segment(row, look.number)
            phrase, start = look.exact(seg)
            edge = np.zeros(seg.length + 1, np.int64)
            np.add.at(edge, start, 1)
            np.add.at(edge, start + look.size[phrase], -1)
            upto = np.concatenate([[0], np.cumsum(np.cumsum(edge) > 0)])
            n_hit = upto[seg.first + seg.n_words] - upto[seg.first]
            cols = [pa.array(seg.doc_id, batch_type), pa.array(seg.n_words), pa.array(n_hit), items_of(look, seg, phrase, start), items_of(look, seg, *look.near(seg, slop))]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n_words", "n_hit", "items", "near_items"])

    from pyspark.sql.pandas.types import to_arrow_type

    batch_type = to_arrow_type(index.schema["doc_id"].dataType.elementType)
    return index.mapInArrow(run, f"doc_id {_kind(index)}, n_words long, n_hit long, items array<string>, near_items array<string>")


def matches(index: DataFrame, phrases, slop: int | None = None) -> DataFrame:
    """Rows (doc_id, item_id, word): where an item's phrase occurs exactly or, given ``slop``, in proximity."""
    lookup = _lookup(index, phrases)

    def run(batches):
        look = lookup.value
        for row in (r for b in slices(batches, 4) for r in _rows(b)):
            seg = Segment(row, look.number)
            for phrase, start in [look.exact(seg) if slop is None else look.near(seg, slop)]:
                k = look.owner_n[phrase]
                at = np.repeat(start, k)
                doc = seg.doc_of(at)
                item = look.owner[np.repeat(look.owner_at[phrase], k) + np.arange(len(at)) - np.repeat(np.cumsum(k) - k, k)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([seg.doc_id[d] for d in doc.tolist()], batch_type), pa.array([look.items[i] for i in item.tolist()], pa.string()), pa.array(at - seg.first[doc])],
                    ["doc_id", "item_id", "word"],
                )

    from pyspark.sql.pandas.types import to_arrow_type

    batch_type = to_arrow_type(index.schema["doc_id"].dataType.elementType)
    return index.mapInArrow(run, f"doc_id {_kind(index)}, item_id string, word long").distinct()


def scan(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, *, id_col="doc_id", text_col="text") -> DataFrame:
    """Index ``docs`` in the shared folder and report every document."""
    spark = docs.sparkSession
    phrases = spark.sparkContext.broadcast(Phrases.load(benchmark, window))
    return contamination(build_index(docs, None, new_path(spark, "postings"), id_col=id_col, text_col=text_col), phrases)
