import re

import pytest

from chronorank.llm import decontaminate as dc
from chronorank.llm.store import new_path


def cut(text):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def brute(docs, items, window=10):
    wins = {}
    for item, text in items:
        ws = cut(text)
        if ws:
            n = min(window, len(ws))
            for i in range(len(ws) - n + 1):
                wins.setdefault(tuple(ws[i : i + n]), set()).add(str(item))
    sizes = {len(w) for w in wins}
    out = []
    for doc, text in docs:
        ws, hit, found = cut(text), set(), set()
        for n in sizes:
            for i in range(len(ws) - n + 1):
                if (own := wins.get(tuple(ws[i : i + n]))) is not None:
                    hit.update(range(i, i + n))
                    found |= own
        out.append((doc, len(ws), len(hit), sorted(found)))
    return sorted(out, key=str)


def result(df):
    return sorted(((r.doc_id, r.n_words, r.n_hit, r["items"]) for r in df.collect()), key=str)


@pytest.mark.parametrize("segment, chunk", [(1 << 18, 1 << 21), (700, 50)])
def test_matches_brute_force(spark, sf, docs, monkeypatch, segment, chunk):
    monkeypatch.setattr(dc, "SEGMENT_WORDS", segment)
    monkeypatch.setattr(dc, "CANDIDATES", chunk)
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    want = brute([(r.doc_id, r.text) for r in docs.collect()], [(r.item_id, r.text) for r in bench.collect()])
    assert any(x[2] for x in want) and result(dc.scan(docs, bench)) == want


def test_odd_rows(spark, odd, nothing):
    items = [(1, "three four"), (2, None), (3, ""), (4, "Three FOUR"), (5, "don t end of text"), (6, "long " * 11), (10, "a"), (None, "words enough")]
    bench = spark.createDataFrame([(*x, "clash") for x in items], "item_id long, text string, doc_id string")
    want = brute([(r.doc_id, r.text) for r in odd.collect()], items)
    assert result(dc.scan(odd, bench)) == want
    assert dc.scan(nothing, bench).collect() == []
    assert all(r.n_hit == 0 for r in dc.scan(odd, bench.limit(0)).collect())


def test_proximity(spark):
    docs = spark.createDataFrame([(1, "red x green blue"), (2, "blue green red"), (3, "red y y y y green blue"), (4, "red green"), (5, "blue")], "doc_id long, text string")
    items = spark.createDataFrame([("p", "red green blue")], "item_id string, text string")
    phrases = spark.sparkContext.broadcast(dc.Phrases.load(items, 10))
    index = dc.build_index(docs, phrases, new_path(spark, "postings"))
    found = lambda slop: sorted((r.doc_id, r.word) for r in dc.matches(index, phrases, slop).collect())
    assert found(None) == [] and found(0) == [(2, 0)] and found(1) == [(1, 0), (2, 0)]
    assert found(4) == [(1, 0), (2, 0), (3, 0)]


def near_brute(docs, items, slop, window=10):
    """Items all of whose words of some window lie in a span of its length plus ``slop`` words of a document."""
    wins = {}
    for item, text in items:
        ws = cut(text)
        if ws:
            n = min(window, len(ws))
            for i in range(len(ws) - n + 1):
                wins.setdefault(tuple(ws[i : i + n]), set()).add(str(item))
    out = {}
    for doc, text in docs:
        ws = cut(text)
        out[doc] = sorted({i for w, own in wins.items() if set(w) <= set(ws) for i in own if any(ws[s] in w and set(w) <= set(ws[s : s + len(w) + slop]) for s in range(len(ws)))})
    return out


def test_proximity_against_brute_force(spark):
    import random

    rng = random.Random(11)
    words = "abcdefghijklmnop"
    docs_ = [(i, " ".join(rng.choice(words) for _ in range(rng.randint(0, 60)))) for i in range(60)]
    items = [(f"i{j}", " ".join(rng.sample(words, rng.randint(1, 6)))) for j in range(12)]
    docs_ += [(100 + j, " ".join(rng.sample(t.split(), len(t.split())))) for j, (_, t) in enumerate(items)]
    docs = spark.createDataFrame(docs_, "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id string, text string")
    phrases = spark.sparkContext.broadcast(dc.Phrases.load(bench, 10))
    index = dc.build_index(docs, None, new_path(spark, "postings"))
    for slop in (0, 2):
        got = {r.doc_id: r.near_items for r in dc.contamination(index, phrases, slop).collect()}
        want = near_brute(docs_, items, slop)
        assert got == want and any(want.values())


def test_one_index_serves_any_benchmark(spark, sf, docs):
    index = dc.build_index(docs, None, new_path(spark, "postings"))
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    for items in ([("x", rows[3][1])], [("y", " ".join(cut(rows[7][1])[5:40])), ("z", "not there at all in any text")]):
        phrases = spark.sparkContext.broadcast(dc.Phrases.load(spark.createDataFrame(items, "item_id string, text string"), 10))
        got = sorted(((r.doc_id, r.n_words, r.n_hit, r["items"]) for r in dc.contamination(index, phrases).collect()), key=str)
        assert got == brute(rows, items) and any(x[2] for x in got)
