"""Exact byte-pair token counts of every prefix of a text, by dynamic programming over prefixes.

For byte-pair encoding the ids of a prefix are the ids of a shorter prefix plus one last token, and that last token
is the only vocabulary entry ending there that stays apart from the token before it. So one pass keeps, for every
prefix, its last token and its count. Pieces between pre-tokeniser cuts are independent and repeat, so a worker
keeps the counts of the pieces it has met. A stored row then answers truncation and budget questions by lookup.

A prefix is cut between code points. Its own pre-tokenisation can differ from the whole text's at three places,
which get counts of their own: the end of a white-space run, inside a contraction, inside a special string.

Null and empty texts have no tokens and one prefix, the empty one; rows that repeat are counted each; an empty table
gives no rows.
"""

from __future__ import annotations

import json
from array import array

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from chronorank.llm.store import pick, slices, texts

MEMO_PIECES = 500_000
#: Code points of older blocks, on whose classes all Unicode versions agree; other texts are cut by the library.
SETTLED = regex.compile(r"[^\u0000-ԯ -⁯぀-ゖ゠-ヿ一-龿가-힣]")
#: The pattern and contractions of byte-level byte-pair encoding.
PATTERN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
LONG_CONTRACTIONS = ("'re", "'ve", "'ll")
RUN = regex.compile(r"\s{2,}(?=\S)")

_MODELS: dict[str, PrefixCounter] = {}


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of byte-level vocabularies: visible Latin-1 bytes stand for themselves, the rest follow from U+0100."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(rest)}


class PrefixCounter:
    """Prefix counts under one byte-level vocabulary file of the tokenizers library."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        own = byte_alphabet()
        raw = {t: bytes(own[c] for c in t) for t in spec["model"]["vocab"] if all(c in own for c in t)}
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in spec["model"]["merges"]]
        self.special = [t["content"] for t in spec["added_tokens"]]
        self.library = Tokenizer.from_file(path)
        base = {b: i for i, b in enumerate(sorted({bytes([x]) for x in own.values()}))}
        self.token = dict(base)  # bytes -> rank; a merge's rank is its place in the list, after the single bytes
        self.merge: dict[tuple[int, int], int] = {}
        parts: list[tuple[int, int] | None] = [None] * len(base)
        for left, right in merges:
            a, b, rank = self.token[raw[left]], self.token[raw[right]], len(parts)
            self.merge[a, b] = rank
            self.token[raw[left] + raw[right]] = rank
            parts.append((a, b))
        self.longest = max(map(len, self.token))
        self.left, self.right = ([self._spine(t, parts, side) for t in range(len(parts))] for side in (0, 1))
        self.apart: dict[int, bool] = {}  # key: left token * number of tokens + right token
        self.memo: dict[str, bytes] = {}

    @staticmethod
    def _spine(token: int, parts, side: int) -> list[tuple[int, int]]:
        """The tokens at one edge of ``token`` while it forms, each with the rank of the merge that ends it."""
        out, until = [], 1 << 60
        while True:
            out.append((token, until))
            if parts[token] is None:
                return out
            token, until = parts[token][side], token

    def stays_apart(self, a: int, b: int) -> bool:
        """No merge across the cut comes before the merges that use up its two ends; equal ranks go left first."""
        merge = self.merge.get
        for x, x_end in self.right[a]:
            for y, y_end in self.left[b]:
                rank = merge((x, y))
                if rank is not None and rank < x_end and rank <= y_end:
                    return False
        return True

    def piece(self, text: str) -> bytes:
        """Token counts, as unsigned 32-bit integers, of the prefixes of one piece that end after each code point."""
        s = text.encode()
        n, token, apart, size, longest = len(s), self.token.get, self.apart, len(self.left), self.longest
        if len(apart) > 2 * MEMO_PIECES:
            apart.clear()
        last, count = [0] * (n + 1), [0] * (n + 1)
        for i in range(1, n + 1):
            for j in range(i - 1, i - longest - 1 if i > longest else -1, -1):
                t = token(s[j:i])
                if t is not None:
                    if j:
                        key = last[j] * size + t
                        known = apart.get(key)
                        if known is None:
                            known = apart[key] = self.stays_apart(last[j], t)
                        if not known:
                            continue
                    last[i], count[i] = t, count[j] + 1
                    break
        if text.isascii():
            counts = count[1:]
            if text in LONG_CONTRACTIONS:
                counts[1] = 2
            return array("I", counts).tobytes()
        ends = [i for i in range(1, n + 1) if i == n or s[i] & 0xC0 != 0x80]
        return array("I", [count[i] for i in ends]).tobytes()

    def cut(self, text: str) -> list[str]:
        if SETTLED.search(text):
            return [text[a:b] for _, (a, b) in self.library.pre_tokenizer.pre_tokenize_str(text)]
        return PATTERN.findall(text)

    def _segment(self, text: str) -> np.ndarray:
        """Counts of all prefixes of a text without special strings, the empty prefix first."""
        pieces = self.cut(text)
        memo = self.memo
        counts = list(map(memo.get, pieces))
        for i, known in enumerate(counts):
            if known is None:
                counts[i] = known = self.piece(pieces[i])
                if len(memo) < MEMO_PIECES:
                    memo[pieces[i]] = known
        within = np.frombuffer(b"".join(counts), "<u4").astype(np.int64)
        size = np.fromiter(map(len, pieces), np.int64, len(pieces))
        total = within[np.cumsum(size) - 1]
        out = np.concatenate([[0], within + np.repeat(np.cumsum(total) - total, size)])
        for run in RUN.finditer(text):
            whole = memo.get(run[0]) or self.piece(run[0])
            out[run.end()] = out[run.start()] + int.from_bytes(whole[-4:], "little")
        return out

    def prefixes(self, text: str) -> np.ndarray:
        """Counts of text[:0], text[:1], ..., text."""
        out, at = [np.zeros(1, np.int64)], 0
        while True:
            hits = [(k, s) for s in self.special if (k := text.find(s, at)) >= 0]
            if not hits:
                out.append(self._segment(text[at:])[1:] + out[-1][-1])
                return np.concatenate(out)
            k, s = min(hits)
            inside = self._segment(text[at : k + len(s) - 1]) + out[-1][-1]
            out += [inside[1:], inside[k - at : k - at + 1] + 1]
            at = k + len(s)


def counter(path: str) -> PrefixCounter:
    if path not in _MODELS:
        _MODELS[path] = PrefixCounter(path)
    return _MODELS[path]


def prefix_counts(docs: DataFrame, path: str, limit: int, *, id_col="doc_id", text_col="text", store=False) -> DataFrame:
    """Per document: doc_id, n_bytes, n_tokens, over_limit, and cut_chars, the longest prefix of at most ``limit`` tokens.

    ``store`` adds ``prefixes``, the count of every prefix as little-endian unsigned 32-bit integers; ``within`` and
    ``tokens_at`` answer later questions from it without encoding again.
    """
    source = pick(docs, id_col, text_col)

    def run(batches):
        model = counter(path)
        for part in slices(batches, 500):
            raw = texts(part)
            rows = [model.prefixes(t.decode()) for t in raw]
            total = [int(r[-1]) for r in rows]
            cut = [len(r) - 1 if n <= limit else int(np.flatnonzero(r <= limit)[-1]) for r, n in zip(rows, total, strict=True)]
            cols = [part.column("doc_id"), pa.array(map(len, raw), pa.int64()), pa.array(total, pa.int64()), pa.array([n > limit for n in total]), pa.array(cut, pa.int64())]
            if store:
                cols.append(pa.array([r.astype("<u4").tobytes() for r in rows], pa.binary()))
            yield pa.RecordBatch.from_arrays(cols, names)

    names = ["doc_id", "n_bytes", "n_tokens", "over_limit", "cut_chars", *["prefixes"] * store]
    kind = source.schema["doc_id"].dataType.simpleString()
    return source.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_tokens long, over_limit boolean, cut_chars long" + ", prefixes binary" * store)


def tokens_at(stored: bytes, n_chars: int) -> int:
    """Tokens of the first ``n_chars`` code points."""
    return int(np.frombuffer(stored, "<u4")[n_chars])


def within(stored: bytes, budget: int) -> int:
    """Code points of the longest prefix of at most ``budget`` tokens."""
    return int(np.flatnonzero(np.frombuffer(stored, "<u4") <= budget)[-1])
