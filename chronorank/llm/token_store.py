"""Token ids on disk: canonical length-limited Huffman codes, decoded by table in independent blocks.

A store is a folder of three Parquet tables, so that every write goes through Spark's commit protocol:

``codebook``  symbol, length -- canonical codes follow from the lengths, ordered by (length, symbol)
``blocks``    one row per block of at most ``BLOCK`` tokens: payload bits, the bit offset of every
              ``STRIDE``-th token, and the pieces of documents inside the block
``shards``    first token of each shard, in document order

A block is decoded alone, given the codebook. Documents may span blocks; each piece says how many tokens of its
document come before and after it. Null text is empty; an empty document is its end id alone; rows that repeat a
doc_id are kept, ordered by their ids' hash; null doc_ids come first; an empty table makes an empty store.
"""

from __future__ import annotations

import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronorank.llm.store import checked_rows, drop, listed, materialize, new_path, partitions, pick, slices, texts

BLOCK = 1 << 16
STRIDE = 64
MAX_LENGTH = 18
#: Words that a worker remembers, some 40 bytes each, and flags that tell which ones an earlier batch had.
MEMO_WORDS, SEEN = 200_000, 1 << 22
#: Bytes of text whose words are coded together.
BATCH_BYTES = 1 << 23

_ENCODERS: dict = {}
#: Words that can't hold the mark, nor, without SPECIAL, the spelling of a special token.
PLAIN, SPECIAL = "^[!-~À-ÖØ-öø-ÿ]+$", "<|"
#: Letters, and the runs of punctuation that may follow them: such a word is one piece, or two.
LETTERS, STOPS = "A-Za-zÀ-ÖØ-öø-ÿ", ".,;:!?"
#: A control character between words of one call; words of a call.
MARK, CALL_WORDS = "\x01", 20_000


def dealt(ids: np.ndarray, ends: np.ndarray) -> pa.Array:
    """Bytes of the ids between each two of ``ends``."""
    return pa.Array.from_buffers(pa.large_binary(), len(ends) - 1, [None, pa.py_buffer((ends * ids.itemsize).astype(np.int64)), pa.py_buffer(ids)])


class Encoder:
    """The library's ids of texts, as little-endian unsigned integers of ``width`` bytes."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.kind = "<u2" if self.library.get_vocab_size(with_added_tokens=True) <= 1 << 16 else "<u4"
        self.words, self.ids = pa.array([""], pa.string()), pa.array([b""], pa.large_binary())
        self.seen = np.zeros(SEEN, bool)
        alone = self.library.encode(MARK, add_special_tokens=False).ids
        between = self.library.encode(f"a {MARK} b", add_special_tokens=False).ids
        apart = [*self.library.encode("a", add_special_tokens=False).ids, *alone, *self.library.encode("b", add_special_tokens=False).ids]
        self.mark = alone[0] if len(alone) == 1 and between == apart else None
        self.spelling = self.spelled()

    def spelled(self) -> dict | None:
        """How the library spells each of ``LETTERS`` for its model; none unless it leaves words of them in one piece, and cuts
        ``STOPS`` off."""
        library, letters = self.library, "".join(c for c in map(chr, range(65, 256)) if re.match(f"[{LETTERS}]", c))
        if not (library.normalizer and library.pre_tokenizer):
            return None
        pieces = {w: library.pre_tokenizer.pre_tokenize_str(library.normalizer.normalize_str(w)) for w in (*letters, letters, letters[::-1])}
        out = {ord(c): pieces[c][0][0] if pieces[c] else "" for c in letters}
        if any(len(x) != 1 or x[0][0] != w.translate(out) for w, x in pieces.items()):
            return None
        probes = ["a", "Zebra", "ßÉÿþ", "xqZjv" * 9, letters]
        for w in probes:
            head = self.model_ids(w.translate(out))
            for stop in ("", *STOPS, STOPS, STOPS[::-1], "..."):
                if library.encode(w + stop, add_special_tokens=False).ids != head + library.encode(stop, add_special_tokens=False).ids:
                    return None
        return out

    def model_ids(self, piece: str) -> list[int]:
        return [t.id for t in self.library.model.tokenize(piece)]

    def lettered_words(self, words: pa.Array) -> pa.Array:
        """Ids of words of letters and then stops. The library's model codes each different spelling once; stops are few."""
        heads = pc.utf8_rtrim(words, STOPS)
        stops = pc.utf8_ltrim(words, "".join(map(chr, self.spelling))).dictionary_encode()
        spelled = pa.array(" ".join(listed(heads)).translate(self.spelling).split(" "), pa.string()).dictionary_encode()
        ids, ends, tokenize = array("I"), [0], self.library.model.tokenize
        for piece in listed(spelled.dictionary):
            ids.extend([t.id for t in tokenize(piece)])
            ends.append(len(ids))
        coded = dealt(np.frombuffer(ids, np.uint32).astype(self.kind), np.array(ends))
        after = pa.array(self.whole(stops.dictionary.to_pylist()), pa.large_binary())
        return pc.binary_join_element_wise(coded.take(spelled.indices), after.take(stops.indices), pa.scalar(b"", pa.large_binary()))

    def whole(self, docs: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.kind).tobytes() for e in self.library.encode_batch_fast(docs, add_special_tokens=False)]

    def plain_words(self, words: pa.Array) -> pa.Array:
        """Ids of words of plain pieces, from one call of the library: a mark between them, which is a single id that no such
        word has, shows where each ends."""
        joined = f" {MARK} ".join(listed(words))
        ids = np.array(self.library.encode_batch_fast([joined], add_special_tokens=False)[0].ids, self.kind)
        cut = np.flatnonzero(ids == self.mark)
        return dealt(np.delete(ids, cut), np.concatenate([[0], cut - np.arange(len(cut)), [len(ids) - len(cut)]]))

    def new_ids(self, words: pa.Array) -> pa.Array:
        """Ids of different words."""
        lettered = pc.and_(pc.match_substring_regex(words, f"^[{LETTERS}]+[{STOPS}]*$"), pa.scalar(bool(self.spelling)))
        plain = pc.and_(pc.match_substring_regex(words, PLAIN), pc.invert(pc.match_substring(words, SPECIAL)))
        plain = pc.and_not(pc.and_(plain, pa.scalar(self.mark is not None)), lettered)
        rest = pc.invert(pc.or_(lettered, plain))
        marked = words.filter(plain)
        own = words.filter(lettered)
        parts = [self.lettered_words(own)] if len(own) else []
        parts += [self.plain_words(marked.slice(at, CALL_WORDS)) for at in range(0, len(marked), CALL_WORDS)]
        got = pa.concat_arrays([*parts, pa.array(self.whole(words.filter(rest).to_pylist()), pa.large_binary())])
        order = np.concatenate([np.flatnonzero(x.to_numpy(zero_copy_only=False)) for x in (lettered, plain, rest)])
        back = np.empty(len(order), np.int64)
        back[order] = np.arange(len(order))
        return got.take(pa.array(back))

    def remember(self, words: pa.Array, ids: pa.Array) -> None:
        """Keep words that an earlier batch had too, in a memo of bounded size; those of one batch alone, most of a text's
        different words, would only fill it."""
        if len(self.words) >= MEMO_WORDS:
            return
        at = np.fromiter(map(hash, listed(words)), np.int64, len(words)) % SEEN
        again = pa.array(self.seen[at])
        self.seen[at] = True
        self.words, self.ids = (pa.concat_arrays([x, y.filter(again)]) for x, y in ((self.words, words), (self.ids, ids)))

    def by_word(self, docs: list[bytes]) -> list[bytes]:
        """For tokenizers that drop white space before they look at pieces: the ids of a text are then those of its
        space-separated words in a row. Each different word is coded once; its ids are dealt out to its places."""
        split = pc.ascii_split_whitespace(pc.ascii_trim_whitespace(pa.array(docs, pa.binary()).cast(pa.string())))
        known = len(self.words)
        coded = pa.concat_arrays([self.words, split.flatten()]).dictionary_encode()
        new = coded.dictionary.slice(known)
        ids = self.new_ids(new)
        placed = pa.concat_arrays([self.ids, ids]).take(coded.indices.slice(known))
        self.remember(new, ids)
        _, offsets, data = placed.buffers()
        ends = np.frombuffer(offsets, np.int64)[placed.offset :][split.offsets.to_numpy()].tolist()
        out = memoryview(data or b"")
        return [bytes(out[a:b]) for a, b in zip(ends, ends[1:], strict=False)]


def by_bytes(docs: list[bytes], most: int):
    """The texts in groups of about so many bytes, so that memory doesn't follow their lengths."""
    held, size = [], 0
    for d in docs:
        held.append(d)
        size += len(d)
        if size >= most:
            yield held
            held, size = [], 0
    if held:
        yield held


def encoder(path: str) -> Encoder:
    """One per worker process."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def ids_of(raw: bytes, n_tokens: int) -> np.ndarray:
    """Ids from their stored form; the number of tokens tells its width."""
    return np.frombuffer(raw, "<u2" if len(raw) == 2 * n_tokens else "<u4")


def tokenize(docs: DataFrame, path: str, end_id: int, *, id_col="doc_id", text_col="text", by_word=True) -> DataFrame:
    """Rows (doc_id, ids, n_tokens): ids as little-endian unsigned integers of 2 or 4 bytes, end id last."""
    source = pick(docs, id_col, text_col)

    def run(batches: Iterator[pa.RecordBatch]):
        coder = encoder(path)
        end = np.array([end_id], coder.kind).tobytes()
        for part in slices(batches, 2000):
            raw = texts(part)
            coded = (x for held in by_bytes(raw, BATCH_BYTES) for x in coder.by_word(held)) if by_word else coder.whole([t.decode() for t in raw])
            ids = [x + end for x in coded]
            n = [len(x) // len(end) for x in ids]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(ids, pa.binary()), pa.array(n, pa.int64())], ["doc_id", "ids", "n_tokens"])

    kind = source.schema["doc_id"].dataType.simpleString()
    return source.mapInArrow(run, f"doc_id {kind}, ids binary, n_tokens long")


def count_ids(tokens: DataFrame) -> DataFrame:
    """Rows (symbol, n) over all documents; each task sends one row per symbol it has seen."""

    def run(batches):
        total = np.zeros(0, np.int64)
        for part in slices(batches, 300):
            if part.num_rows:
                n = np.bincount(np.concatenate([ids_of(*x) for x in zip(part.column("ids").to_pylist(), part.column("n_tokens").to_pylist(), strict=True)]))
                total, n = (total, n) if len(total) >= len(n) else (n, total)
                total[: len(n)] += n
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.int64()), pa.array(total[seen], pa.int64())], ["symbol", "n"])

    return tokens.select("ids", "n_tokens").mapInArrow(run, "symbol long, n long").groupBy("symbol").agg(F.sum("n").alias("n"))


def code_lengths(counts: np.ndarray, limit: int) -> np.ndarray:
    """Optimal code lengths of at most ``limit`` bits for positive counts, by package-merge.

    Coins are merged level by level, with only the order of coins and packages kept; the symbols among the
    cheapest 2n-2 items of the last level, then of the levels below, each gain one bit.
    """
    n = len(counts)
    if n <= 1:
        return np.ones(n, np.int64)
    if n > 1 << limit:
        raise ValueError(f"{n} symbols don't fit codes of {limit} bits")
    order = np.lexsort((np.arange(n), counts))
    coins = counts[order].astype(np.float64)
    level, kinds = coins, [np.ones(n, bool)]
    for _ in range(limit - 1):
        pairs = level[: len(level) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([coins, pairs])
        by = np.argsort(both, kind="stable")
        level = both[by]
        kinds.append(by < n)
    lengths, take = np.zeros(n, np.int64), 2 * n - 2
    for kind in reversed(kinds):
        own = int(kind[:take].sum())
        lengths[:own] += 1
        take = 2 * (take - own)
    out = np.empty(n, np.int64)
    out[order] = lengths
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes of symbols that are sorted by (length, symbol)."""
    if not len(lengths):
        return np.zeros(0, np.uint64)
    steps = 1 << (int(lengths[-1]) - lengths)
    return ((np.cumsum(steps) - steps) >> (int(lengths[-1]) - lengths)).astype(np.uint64)


class Codebook:
    """Encoding arrays and the decoding table of one set of (symbol, length) rows."""

    def __init__(self, symbols, lengths):
        symbols, lengths = np.asarray(symbols, np.int64), np.asarray(lengths, np.int64)
        by = np.lexsort((symbols, lengths))
        self.symbols, self.lengths = symbols[by], lengths[by]
        self.codes = canonical(self.lengths)
        self.width = int(self.lengths[-1]) if len(by) else 1

    def encoder(self):
        size = int(self.symbols.max()) + 1 if len(self.symbols) else 1
        code, length = np.zeros(size, np.uint64), np.zeros(size, np.int64)
        code[self.symbols], length[self.symbols] = self.codes, self.lengths
        return code, length

    def table(self):
        """Symbol * 32 + length for every ``width`` bits that a code may start."""
        runs = 1 << (self.width - self.lengths)
        symbol, length = np.repeat(self.symbols, runs), np.repeat(self.lengths, runs)
        spare = (1 << self.width) - len(symbol)
        return np.concatenate([symbol << 5 | length, np.ones(spare, np.int64)]).astype(np.uint32)


def pack(ids: np.ndarray, code: np.ndarray, length: np.ndarray) -> tuple[bytes, np.ndarray, int]:
    """Payload, bit offsets of every STRIDE-th token, number of bits."""
    bits = length[ids]
    ends = np.cumsum(bits)
    at = ends - bits
    total = int(ends[-1])
    word = code[ids] << (64 - bits - (at & 31)).astype(np.uint64)
    place, n = at >> 5, total // 32 + 2
    # Codes don't overlap, so sums are unions; sums of 32 bits are exact in doubles.
    out = np.bincount(place, (word >> np.uint64(32)).astype(np.float64), n) + np.bincount(place + 1, (word & np.uint64(0xFFFFFFFF)).astype(np.float64), n)
    return out.astype(np.uint64).astype(">u4").tobytes()[: (total + 7) // 8], at[::STRIDE].astype("<u4"), total


def unpack(payload: bytes, marks: np.ndarray, n: int, width: int, table: np.ndarray) -> np.ndarray:
    """Ids of a block. Every bit-offset checkpoint starts a lane of its own; all lanes advance one token a step."""
    raw = np.frombuffer(payload + bytes(8), np.uint8).astype(np.uint32)
    words = raw[:-3] << 24 | raw[1:-2] << 16 | raw[2:-1] << 8 | raw[3:]
    at = marks.astype(np.uint32)
    out = np.empty((STRIDE, len(at)), np.uint32)
    shift = np.uint32(32 - width)
    for step in range(STRIDE):
        got = table[(words.take(at >> 3, mode="clip") << (at & 7)) >> shift]
        out[step] = got >> 5
        at += got & 31
    return out.T.reshape(-1)[:n]


_BLOCK = "shard int, block int, first long, n_tokens int, n_bits long, marks binary, payload binary, doc_id array<{kind}>, n array<int>, before array<long>, after array<long>"


def write_store(docs: DataFrame, out: str, path: str, end_id: int, *, id_col="doc_id", text_col="text", by_word=True, max_vocabulary=2_000_000) -> str:
    """Encode ``docs`` in ascending doc_id order to the store ``out``.

    Only the codebook (bounded by ``max_vocabulary``) passes through the driver and the broadcast.
    """
    spark = docs.sparkSession
    tokens = materialize(tokenize(docs, path, end_id, id_col=id_col, text_col=text_col, by_word=by_word), "tokens")
    counted = sorted((r.symbol, r.n) for r in checked_rows(count_ids(tokens), max_vocabulary, "vocabulary"))
    symbols = [s for s, _ in counted]
    lengths = code_lengths(np.array([n for _, n in counted], np.int64), MAX_LENGTH).tolist()
    spark.createDataFrame(list(zip(symbols, lengths, strict=True)), "symbol long, length int").coalesce(1).write.parquet(f"{out}/codebook")
    book = spark.sparkContext.broadcast((symbols, lengths))

    def run(batches):
        code, length = Codebook(*book.value).encoder()
        shard, block, first = TaskContext.get().partitionId(), 0, 0
        held, pieces, size = [], [], 0

        def emit():
            nonlocal held, pieces, size, block, first
            ids = np.concatenate(held)
            payload, marks, bits = pack(ids, code, length)
            row = {"shard": shard, "block": block, "first": first, "n_tokens": len(ids), "n_bits": bits, "marks": marks.tobytes(), "payload": payload}
            row |= {k: [p[i] for p in pieces] for i, k in enumerate(("doc_id", "n", "before", "after"))}
            block, first, held, pieces, size = block + 1, first + len(ids), [], [], 0
            return row

        for batch in slices(batches, 300):
            rows = []
            for doc, raw, n_tokens in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "ids", "n_tokens")), strict=True):
                ids, at = ids_of(raw, n_tokens), 0
                while at < len(ids):
                    part = ids[at : at + BLOCK - size]
                    held.append(part)
                    pieces.append((doc, len(part), at, len(ids) - at - len(part)))
                    at, size = at + len(part), size + len(part)
                    if size == BLOCK:
                        rows.append(emit())
            if rows:
                yield from pa.Table.from_pylist(rows, schema).to_batches()
        if held:
            yield from pa.Table.from_pylist([emit()], schema).to_batches()

    spec = _BLOCK.format(kind=tokens.schema["doc_id"].dataType.simpleString())
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = to_arrow_schema(spark.createDataFrame([], spec).schema)
    n = partitions(spark)
    ordered = tokens.withColumn("tie", F.xxhash64("ids")).repartitionByRange(n, "doc_id", "tie").sortWithinPartitions("doc_id", "tie")
    ordered.select("doc_id", "ids", "n_tokens").mapInArrow(run, spec).write.parquet(f"{out}/blocks")
    drop(tokens)
    sizes = spark.read.parquet(f"{out}/blocks").groupBy("shard").agg(F.sum("n_tokens").alias("n"))
    sums, total = [], 0
    # Sorted here: of an ordered table with a limit, every task sets up an array of twice the limit.
    for r in sorted(checked_rows(sizes, 10_000_000, "shards"), key=lambda r: r.shard):
        sums.append((r.shard, total))
        total += r.n
    spark.createDataFrame(sums, "shard int, offset long").coalesce(1).write.parquet(f"{out}/shards")
    return out


def shift_crc(crc: int, n_bytes: int) -> int:
    """CRC-32 after ``n_bytes`` zero bytes more, without its pre- and post-conditioning: powers of one GF(2) matrix."""

    if not n_bytes:
        return crc

    def times(m, v):
        out, i = 0, 0
        while v:
            if v & 1:
                out ^= m[i]
            v, i = v >> 1, i + 1
        return out

    bit = [0xEDB88320] + [1 << k for k in range(31)]  # one zero bit
    step = bit
    for _ in range(3):
        step = [times(step, x) for x in step]
    while n_bytes:
        if n_bytes & 1:
            crc = times(step, crc)
        n_bytes >>= 1
        if n_bytes:
            step = [times(step, x) for x in step]
    return crc


def read_pieces(spark: SparkSession, store: str, with_ids: bool = False) -> DataFrame:
    """Decoded pieces of documents: doc_id, start (of the document), before, n, crc part and, if asked for, ids."""
    book = spark.sparkContext.broadcast(tuple(zip(*((r.symbol, r.length) for r in checked_rows(spark.read.parquet(f"{store}/codebook"), 2_000_000, "codebook")), strict=True)) or ((), ()))
    blocks = spark.read.parquet(f"{store}/blocks").join(F.broadcast(spark.read.parquet(f"{store}/shards")), "shard")
    kind = blocks.schema["doc_id"].dataType.elementType.simpleString()

    def run(batches):
        codes = Codebook(*book.value)
        lookup = codes.table()
        for batch in slices(batches, 4):
            for b in range(batch.num_rows):
                r = {c: batch.column(c)[b].as_py() for c in batch.schema.names}
                ids = unpack(r["payload"], np.frombuffer(r["marks"], "<u4"), r["n_tokens"], codes.width, lookup)
                ends = np.cumsum(r["n"])
                starts = ends - r["n"]
                raw = ids.astype("<u4").tobytes()
                crc = [shift_crc(zlib.crc32(raw[4 * s : 4 * e]), 4 * after) for s, e, after in zip(starts.tolist(), ends.tolist(), r["after"], strict=True)]
                begin = r["offset"] + r["first"] + starts - np.array(r["before"], np.int64)
                cols = [pa.array(r["doc_id"], batch.schema.field("doc_id").type.value_type), pa.array(begin, pa.int64()), pa.array(r["before"], pa.int64()), pa.array(r["n"], pa.int64()), pa.array(crc, pa.int64())]
                if with_ids:
                    cols.append(pa.array([raw[4 * s : 4 * e] for s, e in zip(starts.tolist(), ends.tolist(), strict=True)], pa.binary()))
                yield pa.RecordBatch.from_arrays(cols, names)

    names = ["doc_id", "start", "before", "n", "crc", *["ids"] * with_ids]
    return blocks.drop("block", "n_bits", "shard").mapInArrow(run, f"doc_id {kind}, start long, before long, n long, crc long" + ", ids binary" * with_ids)


def read_documents(spark: SparkSession, store: str) -> DataFrame:
    """Per document of a store: doc_id, start, n_tokens, ids_crc32. CRCs of pieces are shifted, so they add by xor."""
    pieces = read_pieces(spark, store)
    return pieces.groupBy("start", "doc_id").agg(F.sum("n").alias("n_tokens"), F.expr("bit_xor(crc)").alias("ids_crc32")).select("doc_id", "start", "n_tokens", "ids_crc32")


def roundtrip(docs: DataFrame, path: str, end_id: int, **options) -> DataFrame:
    """Write a store of ``docs`` in the shared folder and read its documents back."""
    spark = docs.sparkSession
    return read_documents(spark, write_store(docs, new_path(spark, "store"), path, end_id, **options))
