import numpy as np
import pytest

from chronorank.llm import fuzzy_lines as fl


def brute(rows):
    """Removed (doc index, unit) when every pair of distinct lines is compared."""
    places = {}
    for i, (doc, text) in enumerate(rows):
        for k, raw in enumerate((text or "").split("\n") if text is not None else []):
            ws = raw.casefold().split()
            if len(ws) >= fl.MIN_WORDS:
                places.setdefault(" ".join(ws), []).append((doc is not None, doc or 0, i, k))
    keys = list(places)
    sets, root = [fl.shingles(k) for k in keys], list(range(len(keys)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(keys)):
        for b in range(a):
            small, large = sorted((len(sets[a]), len(sets[b])))
            if small / large >= 0.8 and len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.8:
                root[find(a)] = find(b)
    groups = {}
    for i, k in enumerate(keys):
        groups.setdefault(find(i), []).extend(places[k])
    return sum(len(g) - 1 for g in groups.values()), {(p[2], p[3]) for g in groups.values() for p in sorted(g)[1:]}


def test_recall_and_precision(docs):
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    total, gone = brute(rows)
    got = {(r.doc_id, s.unit) for r in fl.report(docs).collect() for s in r.removed or ()}
    want = {(rows[i][0], k) for i, k in gone}
    assert total and got <= want and len(got) >= 0.99 * len(want)


@pytest.mark.parametrize("hot", [10_000, 7])
def test_planted_groups(spark, monkeypatch, hot):
    monkeypatch.setattr(fl, "HOT", hot)
    rng = np.random.default_rng(5)
    word = lambda: "".join(rng.choice(list("abcdefghij"), 6))
    rows = []
    for _ in range(12):
        base = [word() for _ in range(40)]
        for _ in range(15):
            own = list(base)
            own[int(rng.integers(40))] = word()
            rows.append((len(rows), " ".join(own).upper() if rng.random() < 0.2 else "  ".join(own)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    _, gone = brute(rows)
    assert len(gone) == 12 * 14
    assert {(r.doc_id, s.unit) for r in fl.report(df).collect() for s in r.removed or ()} == gone


def test_odd_rows(odd, nothing):
    got = fl.report(odd).collect()
    assert len(got) == odd.count() and sum(r.n_removed for r in got) == 1
    assert [r.removed[0].first_doc_id for r in got if r.n_removed] == [1]
    assert fl.report(nothing).collect() == []


def test_similar_is_exact_at_the_bound():
    a = frozenset(map(str, range(10)))
    assert fl.similar(a, frozenset(list(a)[:8])) and not fl.similar(a, frozenset(list(a)[:7]))
    assert fl.similar(a, frozenset(list(a)[:9]) | {"x"}) is (9 / 11 >= 0.8)


def test_few_words_and_unspaced_lines_count(spark):
    long = "".join(chr(0x4E00 + 7 * i) for i in range(120))
    rows = [(1, "Share this\n" + long), (2, "share  THIS\n" + long[:-1] + "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {(r.doc_id, s.unit) for r in fl.report(df).collect() for s in r.removed or ()} == {(2, 0), (2, 1)}


def test_repeated_rows_and_null_ids_count(spark):
    line = "the same line of several words in every row"
    rows = [(None, line), (4, line), (4, line), (2, line + "\nanother line that differs from all of the others"), (9, None), (9, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = [(r.doc_id, r.n_removed) for r in fl.report(df).collect()]
    assert sorted(got, key=str) == sorted([(None, 0), (4, 1), (4, 1), (2, 1), (9, 0), (9, 0)], key=str)


def test_short_lines_against_brute_force(spark):
    rng = np.random.default_rng(8)
    word = lambda: "".join(rng.choice(list("abc"), int(rng.integers(1, 5))))
    rows = [(i, "\n".join(" ".join(word() for _ in range(int(rng.integers(1, 4)))) for _ in range(4))) for i in range(60)]
    rows += [(90, "é" * 9), (91, "é" * 9 + "e"), (92, "漢" * 30), (93, "漢" * 31), (94, "aé" * 12), (95, "aé" * 13)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    _, gone = brute(rows)
    got = {(r.doc_id, s.unit) for r in fl.report(df).collect() for s in r.removed or ()}
    want = {(rows[i][0], k) for i, k in gone}
    assert got <= want and len(got) >= 0.99 * len(want)


def test_whole_numbers_tell_what_sets_tell():
    rng = np.random.default_rng(2)
    line = lambda: "".join(rng.choice(list("ab cdé"), int(rng.integers(1, 40))))
    for _ in range(300):
        a = line()
        b = a[: int(rng.integers(0, len(a) + 1))] + line()[:3]
        for x, y in ((a, b), (a, b + "漢")):
            want = fl.similar(fl.shingles(x), fl.shingles(y))
            assert fl.similar_sets(fl.line_set(x), fl.line_set(y)) == want and fl.similar_line(fl.line_set(x), y) == want


def test_common_ends_decide_as_sets_do():
    rng = np.random.default_rng(4)
    seen = set()
    for _ in range(600):
        base = "".join(rng.choice(list("abcd "), int(rng.integers(5, 90))))
        at, n = int(rng.integers(0, len(base))), int(rng.integers(0, 9))
        other = base[:at] + "".join(rng.choice(list("abcdxyz"), int(rng.integers(0, 9)))) + base[at + n :]
        want = fl.similar(fl.shingles(base), fl.shingles(other))
        seen.add(want)
        assert fl.similar_line(fl.line_set(base), other) == want == fl.similar_line(fl.line_set(other), base)
    assert seen == {True, False}


def test_bands_reach_the_recall_they_plan():
    for n in (1000, 10**6, 10**9, 10**12):
        bands, rows = fl.plan_bands(n)
        assert (1 - 0.8**rows) ** bands <= fl.MISS and bands * n * fl.BACKGROUND**rows <= fl.CHANCE


def test_listed_equals_to_pylist():
    import pyarrow as pa

    from chronorank.llm.store import listed

    for x in (pa.array(["", "a\0b", "日本", "x"]), pa.array([1 << 62, -5, 0]), pa.array([], pa.string())):
        assert listed(x) == x.to_pylist() and [*map(type, listed(x))] == [*map(type, x.to_pylist())]


def test_packed_keys_come_back_by_cell():
    rng = np.random.default_rng(6)
    key, ln = rng.integers(-(2**63), 2**63 - 1, 5000), rng.integers(0, 1 << 40, 5000)
    for bits in (1, 7, 20):
        rows = fl.pack(key, ln, bits)
        back = [fl.unpack(x.as_buffer()) for x in rows.column("packed")]
        assert sorted(zip(*map(np.ndarray.tolist, map(np.concatenate, zip(*back))))) == sorted(zip(key.tolist(), ln.tolist()))
        assert all(set((k.view(np.uint64) >> np.uint64(64 - bits)).tolist()) == {c} for (k, _), c in zip(back, rows.column("cell").to_pylist()))


def test_meetings_in_parts_lose_no_pair_and_turn_none():
    rng = np.random.default_rng(7)
    key, ln = rng.integers(0, 60, 400) << 8, rng.permutation(400)
    key[:150] = 5 << 8
    large, left, pairs, members = {}, (key[:0], ln[:0]), set(), set()
    for at in range(0, 400, 80):
        k, n = (np.concatenate([x, y[at : at + 80]]) for x, y in zip(left, (key, ln)))
        out, *left = fl.meetings(k, n, large, at == 320)
        for bucket, a, b in out:
            (members if b is None else pairs).update(zip(a.tolist(), (np.broadcast_to(bucket, len(a)) if b is None else b).tolist()))
    assert all(a > b for a, b in pairs)
    for x in set((key >> 8).tolist()):
        own = set(ln[key >> 8 == x].tolist())
        if x in large:
            assert {n for n, bucket in members if bucket == x} == own and len({p for p in pairs if set(p) <= own}) == len(own) - 1
        else:
            assert {p for p in pairs if set(p) <= own} == {(a, b) for a in own for b in own if a > b}
    assert 5 in large


def test_sets_of_many_lines_equal_those_of_one():
    rng = np.random.default_rng(9)
    many = ["".join(rng.choice(list("ab cdé漢\0"), int(rng.integers(0, 40)))) for _ in range(300)] + ["", "abcd", "abcde"]
    for (x, got), (y, want) in zip(fl.line_sets(many), map(fl.line_set, many), strict=True):
        assert x == y and (got is want if want is None else got.tolist() == want.tolist())
    assert fl.line_sets([]) == []


@pytest.mark.parametrize("given", [200_000, 1])
def test_every_unit_has_its_text_and_first(spark, monkeypatch, given):
    monkeypatch.setattr(fl, "GIVEN", given)
    rows = [(i, "\n".join(f"line {(i * k) % 7}" for k in range(5))) for i in range(40)] + [(None, "line 3\nonce")]
    df = fl.keyed(spark.createDataFrame(rows, "doc_id long, text string").repartition(5)).localCheckpoint()
    got = fl.placed_lines(df, "line", 1).collect()
    text, texts = {r.row: r.text for r in df.collect()}, {r.ln: r.line for r in got if r.line is not None}
    assert len(got) == 202 and sorted(texts.values()) == sorted([*(f"line {k}" for k in range(7)), "once"]) and len([r for r in got if r.line is not None]) == 8
    rank = lambda r: (r.rank is not None, r.rank or 0, r.row, r.unit)
    for ln, line in texts.items():
        own = sorted((r for r in got if r.ln == ln), key=rank)
        assert [r.head for r in own] == [True] + [False] * (len(own) - 1) and {r.first for r in own} == {own[0].row}
        assert all(text[r.row].split("\n")[r.unit] == line for r in own)
