import math
from collections import defaultdict

import pytest

from chronorank.llm import mixing


def check(df):
    got = mixing.mix(df, keep=("source",)).collect()
    again = mixing.mix(df.repartition(3), keep=("source",)).collect()
    assert sorted(map(str, got)) == sorted(map(str, again)) and len(got) == df.count()
    sizes, largest = defaultdict(int), defaultdict(int)
    for r in df.collect():
        n = len((r.text or "").encode().split())
        sizes[r.source] += n
        largest[r.source] = max(largest[r.source], n)
    taken, by = defaultdict(int), {}
    for r in got:
        assert 0 <= r.taken <= 2 * r.size and r.taken == r.copies * r.size
        taken[r.source] += r.taken
        by[r.source] = r
    order = sorted((s for s in sizes if s is not None), key=lambda s: s.encode()) + [None] * (None in sizes)
    want = mixing.targets([sizes[s] for s in order], [(5, 2, 1)[i % 3] for i in range(len(order))], 1.5, 2.0)
    for s, t in zip(order, want, strict=True):
        assert by[s].source_size == sizes[s] and math.isclose(by[s].target, t)
        assert abs(taken[s] - t) <= largest[s] + 1
    return got


def test_documents(docs):
    check(docs)


def test_rates_tilt_exponentially_with_size(docs):
    got = [r for r in mixing.mix(docs, keep=("source",)).collect() if 0 < r.rate < 2 and r.size]
    slope = defaultdict(set)
    for r in got:
        slope[r.source].add(round(math.log(r.rate) / r.size, 8))
    assert slope and all(len(s) == 1 for s in slope.values())


def test_entropy_is_least(docs):
    """Moving words between two documents of a source, at equal total, never lowers the divergence from rate 1."""
    rows = [r for r in mixing.mix(docs, keep=("source",)).collect() if r.source == "src3" and 0.01 < r.rate < 1.99 and r.size]
    cost = lambda x: x * math.log(x) - x
    for a, b in zip(rows, rows[1:], strict=False):
        for e in (1e-3, -1e-3):
            moved = cost(a.rate + e / a.size) + cost(b.rate - e / b.size)
            assert moved >= cost(a.rate) + cost(b.rate) - 1e-12


def test_odd_rows(odd, nothing):
    check(odd)
    assert mixing.mix(nothing).collect() == []


@pytest.mark.parametrize("sizes", [[10, 10, 10], [1, 100, 1000], [0, 5, 0], [1000, 1, 1, 1], [7]])
def test_targets(sizes):
    weights = [(5, 2, 1)[i % 3] for i in range(len(sizes))]
    t = mixing.targets(sizes, weights, 1.5, 2.0)
    assert math.isclose(sum(t), 1.5 * sum(sizes)) and all(x <= 2 * s + 1e-9 for x, s in zip(t, sizes, strict=True))
    free = [x / w for x, w, s in zip(t, weights, sizes, strict=True) if x < 2 * s - 1e-9]
    assert all(math.isclose(x, free[0]) for x in free)
    assert all(x / w <= free[0] + 1e-9 for x, w in zip(t, weights, strict=True)) if free else True


def test_sources_meet_their_targets(spark, sf):
    """At sf0.01: 50 documents a source. One source has only large documents left to turn."""
    docs = spark.read.parquet(f"{sf.replace('sf0.001', 'sf0.01')}/documents.parquet")
    got = mixing.mix(docs, keep=("source",)).collect()
    taken, target = defaultdict(int), {}
    for r in got:
        taken[r.source] += r.taken
        target[r.source] = r.target
        assert r.copies in (math.floor(r.rate), math.ceil(r.rate))
    off = sorted(abs(taken[s] - t) / t for s, t in target.items())
    assert off[-1] < 0.03 and off[-2] < 0.01
