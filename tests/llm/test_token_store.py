import zlib

import numpy as np
from chronorank import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from chronorank.llm import token_store as ts

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def brute(rows):
    tok, start, out = Tokenizer.from_file(PATH), 0, []
    for doc, text in rows:
        ids = [*tok.encode(text or "", add_special_tokens=False).ids, 2]
        out.append((doc, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    return out


def test_matches_library(docs):
    got = sorted(map(tuple, ts.roundtrip(docs, PATH, 2).collect()))
    assert got == brute(sorted((r.doc_id, r.text) for r in docs.collect()))


def test_odd_rows(odd, nothing):
    got = ts.roundtrip(odd, PATH, 2).orderBy("start").collect()
    want = {(d, n, c) for d, _, n, c in brute([(r.doc_id, r.text) for r in odd.collect()])}
    assert {(r.doc_id, r.n_tokens, r.ids_crc32) for r in got} == want and len(got) == odd.count()
    assert [r.start for r in got] == list(np.cumsum([0] + [r.n_tokens for r in got[:-1]]))
    assert [r.doc_id for r in got] == [None, 1, 3, 3, 7, 9, 9, 12, 20, 21]
    assert ts.roundtrip(nothing, PATH, 2).collect() == []


def test_by_word_equals_whole_texts(odd):
    by_word, whole = (sorted((str(r.doc_id), r.n_tokens, bytes(r.ids)) for r in ts.tokenize(odd, PATH, 2, by_word=b).collect()) for b in (True, False))
    assert by_word == whole


def test_long_document_spans_blocks(spark, tmp_path, monkeypatch):
    rows = [(i, "word " * n) for i, n in enumerate((5, 150_000, 3))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, ts.roundtrip(df, PATH, 2).collect())) == brute(rows)


@pytest.mark.parametrize("seed", range(6))
def test_code_lengths_are_optimal_and_bounded(seed):
    rng = np.random.default_rng(seed)
    n = int(rng.integers(2, 300))
    counts = np.maximum(1, (rng.pareto(0.4, n) * 3).astype(np.int64))
    limit = 10
    lengths = ts.code_lengths(counts, limit)
    assert lengths.max() <= limit and abs(sum(2.0**-lengths) - 1) < 1e-12
    free = ts.code_lengths(counts, 60)
    import heapq

    heap, cost = [int(c) for c in counts], 0
    heapq.heapify(heap)
    while len(heap) > 1:
        x = heapq.heappop(heap) + heapq.heappop(heap)
        cost += x
        heapq.heappush(heap, x)
    assert int((free * counts).sum()) == cost <= int((lengths * counts).sum())


def test_limited_lengths_worked_example():
    assert sorted(ts.code_lengths(np.array([1, 1, 2, 4, 8, 16]), 3).tolist()) == [2, 2, 3, 3, 3, 3]


@pytest.mark.parametrize("n", [1, 2, 127, 128, 129, 5000])
def test_pack_unpack(n):
    rng = np.random.default_rng(n)
    ids = np.minimum(rng.pareto(0.6, n) * 9, 60_000).astype(np.int64)
    symbols, counts = np.unique(ids, return_counts=True)
    book = ts.Codebook(symbols, ts.code_lengths(counts, ts.MAX_LENGTH))
    payload, marks, bits = ts.pack(ids, *book.encoder())
    assert len(payload) == (bits + 7) // 8
    assert ts.unpack(payload, marks, n, book.width, book.table()).tolist() == ids.tolist()


def test_shift_crc():
    a, b = b"first part", b"and the second one"
    assert ts.shift_crc(zlib.crc32(a), len(b)) ^ zlib.crc32(b) == zlib.crc32(a + b)


def test_plain_words_equal_the_library():
    from hypothesis import given, settings
    from hypothesis import strategies as st

    coder, tok = ts.Encoder(PATH), Tokenizer.from_file(PATH)

    @settings(max_examples=400, deadline=None)
    @given(
        st.one_of(
            st.text(alphabet=st.one_of(st.sampled_from("abzABZéÉßÿµªº.,;:!?|'’19<>[]_`~@#% \n"), st.characters(codec="utf-8")), max_size=25),
            st.lists(st.sampled_from(["<|endoftext|>", "a1b", "x.y", "it's", "%%%", "12,5", "Straße", "<|", "|>", " "]), max_size=7).map("".join),
        )
    )
    def check(text):
        got = coder.by_word([text.encode()])[0]
        assert np.frombuffer(got, coder.kind).tolist() == tok.encode(text, add_special_tokens=False).ids

    check()


def test_words_of_one_batch_leave_the_memo_small():
    coder = ts.Encoder(PATH)
    tok = Tokenizer.from_file(PATH)
    for k in range(3):
        text = "common words here " + " ".join(f"w{k}x{i}" for i in range(2000))
        assert np.frombuffer(coder.by_word([text.encode()])[0], coder.kind).tolist() == tok.encode(text, add_special_tokens=False).ids
    assert {"common", "words", "here"} <= set(map(str, coder.words)) and len(coder.words) < 100


def test_no_task_sets_up_room_for_the_bound(spark, monkeypatch):
    """Of an ordered table with a limit, every task would hold an array of twice the limit, whatever the table's size."""
    from chronorank.llm import decontaminate, mixing, store

    plans = []

    def watched(df, bound, what):
        plans.append((what, df.limit(bound + 1)._jdf.queryExecution().executedPlan().toString()))
        return store.checked_rows(df, bound, what)

    for module in (ts, mixing, decontaminate):
        monkeypatch.setattr(module, "checked_rows", watched)
    rows = [(i, f"{i} words of text number {i}", "ba"[i % 2]) for i in range(5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    assert sorted(map(tuple, ts.roundtrip(df, PATH, 2).collect())) == brute([r[:2] for r in rows])
    assert mixing.mix(df).count() == 5
    decontaminate.Phrases.load(df.withColumnRenamed("doc_id", "item_id"), 10)
    assert {"shards", "sources", "benchmark items"} <= {what for what, _ in plans}
    assert [what for what, plan in plans if "TakeOrdered" in plan] == []


def test_lettered_words_equal_the_library():
    import pyarrow as pa

    coder, tok = ts.Encoder(PATH), Tokenizer.from_file(PATH)
    words = ["Straße,", "ÉCOLE", "a", "it's", "ÿþ...", "x,y", "The", "the", "THE.", "ab1", "a\x01b", "<|endoftext|>", "日本", "İx", "word" * 50 + "!", "don't,", "ªb", "é"]
    calls = []
    coder.whole = lambda docs, whole=coder.whole: calls.append(docs) or whole(docs)
    got = coder.new_ids(pa.array(words, pa.string())).to_pylist()
    assert [np.frombuffer(x, coder.kind).tolist() for x in got] == [tok.encode(w, add_special_tokens=False).ids for w in words]
    assert coder.spelling and not {w for docs in calls for w in docs} & {"Straße,", "ÉCOLE", "a", "The", "THE."}


def test_a_tokenizer_that_cuts_words_has_no_spelling(tmp_path):
    from tokenizers import Regex, pre_tokenizers

    tok = Tokenizer.from_file(PATH)
    tok.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.Split(Regex(r"\p{L}|[^\s\p{L}]+"), "removed", invert=True), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
    tok.save(str(tmp_path / "cut.json"))
    coder, text = ts.Encoder(str(tmp_path / "cut.json")), "Some words, of letters. And more"
    assert coder.spelling is None
    assert np.frombuffer(coder.by_word([text.encode()])[0], coder.kind).tolist() == tok.encode(text, add_special_tokens=False).ids
