import hashlib
from collections import Counter

import numpy as np
import pytest

from chronorank.llm import suffix_dedup as sd


def brute(rows, length=sd.LENGTH):
    raw = [(t or "").encode() for _, t in rows]
    n = Counter(d[i : i + length] for d in raw for i in range(len(d) - length + 1))
    out = []
    for (doc, _), d in zip(rows, raw, strict=True):
        gone = np.zeros(len(d), bool)
        for i in range(len(d) - length + 1):
            if n[d[i : i + length]] > 1:
                gone[i : i + length] = True
        kept = np.frombuffer(d, np.uint8)[~gone].tobytes()
        spans = int((np.diff(np.concatenate([[False], gone]).astype(int)) == 1).sum())
        out.append((doc, len(d), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def result(df):
    return sorted(((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in df.collect()), key=str)


def test_matches_brute_force(docs):
    want = brute([(r.doc_id, r.text) for r in docs.collect()])
    assert any(x[2] for x in want) and result(sd.dedup(docs)) == want


@pytest.mark.parametrize("hot, shard, segment", [(50_000, 10_000, 1 << 19), (1, 10_000, 1 << 19), (50_000, 2, 1 << 19), (50_000, 10_000, 700)])
def test_edges(spark, monkeypatch, hot, shard, segment):
    monkeypatch.setattr(sd, "SEGMENT", segment)
    monkeypatch.setattr(sd, "HOT", hot)
    monkeypatch.setattr(sd, "SHARD", shard)
    rng = np.random.default_rng(3)
    word = lambda n: "".join(rng.choice(list("abcdefgh "), n))
    base, common = word(1500), word(430)
    rows = [base, word(90) + base[100:700] + word(50), base[:399], base[:400], base[1:401], word(30) + base[800:1201] + "é" + word(10), base[:600] + "X" + base[601:]]
    rows += [word(int(rng.integers(0, 40))) + common[: int(rng.integers(395, 430))] + word(int(rng.integers(0, 40))) for _ in range(25)]
    rows += ["ab" * 600, "q" * 1000, "zz" + "ab" * 210, base[250:650] * 2, word(3000), None, "", word(399)]
    table = list(enumerate(rows))
    df = spark.createDataFrame(table, "doc_id long, text string")
    assert result(sd.dedup(df)) == brute(table)


def test_odd_rows(odd, nothing):
    assert result(sd.dedup(odd)) == brute([(r.doc_id, r.text) for r in odd.collect()])
    assert sd.dedup(nothing).collect() == []


@pytest.mark.parametrize("shard", [1, 3, 7, 100])
def test_merged_transforms_equal_sorting(shard):
    rng = np.random.default_rng(shard)
    s = rng.integers(1, 4, (23, 12)).astype(np.uint16)
    s[:, -1] = 0
    s[rng.random(s.shape) < 0.05] = 0
    for depth in (1, 3, 6, 11):
        seen = Counter(tuple(r[j : j + depth]) for r in s.tolist() for j in range(12 - depth + 1) if 0 not in r[j : j + depth])
        want = [[j + depth <= 12 and 0 not in r[j : j + depth] and seen[tuple(r[j : j + depth])] > 1 for j in range(12)] for r in s.tolist()]
        assert sd.repeated_suffixes(s, depth, shard).reshape(s.shape).tolist() == want


def test_merge_gives_the_transform_of_the_union():
    rng = np.random.default_rng(9)
    s = np.concatenate([rng.integers(1, 3, (14, 9)), np.zeros((14, 1), int)], axis=1).astype(np.uint16)
    (a, _), (b, _), (both, _) = (sd.shard_transform(x) for x in (s[:6], s[6:], s))
    z, lcp = sd.merge(a, b, 6, 8, 10)
    got = np.empty(len(both), both.dtype)
    got[z == 0], got[z == 1] = a, b
    assert got.tolist() == both.tolist()


def test_least_at():
    rng = np.random.default_rng(1)
    v = rng.integers(0, 5, 200).astype(np.uint64)
    assert sd.least_at(v, 17).tolist() == [i + int(np.argmin(v[i : i + 17])) for i in range(184)]
