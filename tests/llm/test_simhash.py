import re

import numpy as np
import pytest
import xxhash

from chronorank.llm import graph, simhash


def plain_fingerprint(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    grams = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    hs = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def plain_components(items, distance):
    roots = list(range(len(items)))

    def find(x):
        while roots[x] != x:
            x = roots[x]
        return x

    for i in range(len(items)):
        for j in range(i):
            if (items[i][1] ^ items[j][1]).bit_count() <= distance:
                roots[find(i)] = find(j)
    low = {}
    for i, (d, _) in enumerate(items):
        r = find(i)
        low[r] = d if low.get(r) is None else low[r] if d is None else min(d, low[r])
    return [low[find(i)] for i in range(len(items))]


def check(df):
    items = [(r.doc_id, plain_fingerprint(r.text)) for r in df.collect()]
    want = sorted(((str(d), f, c) for (d, f), c in zip(items, plain_components(items, 4))), key=str)
    got = sorted(((str(r.doc_id), r.fp & (2**64 - 1), r.component_id) for r in simhash.near_duplicates(df).collect()), key=str)
    assert got == want


def test_matches_brute_force(docs):
    check(docs)


def test_odd_rows(odd, nothing):
    check(odd)
    assert simhash.near_duplicates(nothing).collect() == []


@pytest.mark.parametrize("hot", [50_000, 20])
def test_no_link_is_lost(spark, monkeypatch, hot):
    monkeypatch.setattr(simhash, "HOT_BUCKET", hot)
    rng = np.random.default_rng(hot)
    base = rng.integers(0, 2**64, 40, dtype=np.uint64)
    fps = {int(b) for b in base}
    for b in base:
        for _ in range(30):
            flips = rng.choice(64, int(rng.integers(1, 5)), replace=False)
            fps.add(int(b) ^ sum(1 << int(k) for k in flips))
    fps = sorted(fps)
    df = spark.createDataFrame([(int(np.uint64(x).view(np.int64)),) for x in fps], "fp long")
    got = {r.node & (2**64 - 1): r.root for r in graph.components(simhash.links(df, 4)).collect()}
    want = plain_components([(i, f) for i, f in enumerate(fps)], 4)
    groups = lambda labels: sorted(sorted(g) for g in {k: [f for f, c in zip(fps, labels) if c == k] for k in labels}.values())
    assert groups(want) == groups([got.get(f, ("own", f)) for f in fps])


def test_components_of_a_path(spark):
    n = 300
    edges = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(1000, 1001), (5000, 5000)], "a long, b long")
    got = {r.node: r.root for r in graph.components(edges).collect()}
    assert got == {i: 0 for i in range(n + 1)} | {1000: 1000, 1001: 1000}


def test_hot_keys_after_the_last_choice_of_blocks(spark, monkeypatch):
    monkeypatch.setattr(simhash, "HOT_BUCKET", 12)
    rng = np.random.default_rng(6)
    fps = sorted({sum(1 << int(k) for k in rng.choice(8, int(rng.integers(0, 9)), replace=False)) for _ in range(200)})  # all differ in the low byte only
    df = spark.createDataFrame([(x,) for x in fps], "fp long")
    got = {r.node: r.root for r in graph.components(simhash.links(df, 2)).collect()}
    assert set(got) == set(fps) and set(got.values()) == {min(fps)}


def test_repeated_and_missing_ids_name_components_alike(spark):
    text = " ".join(f"w{i}" for i in range(50))
    for ids in ([5, 9, 2], [5, 5, 2], [None, 9, 2]):
        check(spark.createDataFrame([(i, t) for i, t in zip(ids, (text, text + " more", "else entirely other words"), strict=True)], "doc_id long, text string"))
