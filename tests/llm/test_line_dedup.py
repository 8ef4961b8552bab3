import pytest

from chronorank.llm import line_dedup as ld


def brute(rows, unit, min_words=ld.MIN_WORDS):
    """Rows (doc_id, text) in rank order."""
    seen, out = {}, []
    for doc, text in rows:
        if text is None:
            out.append((doc, None, 0))
            continue
        raw = text.encode()
        spans = ld.split_units(raw, unit)
        ends = [b for b, _ in spans[1:]] + [len(raw)]
        kept, n = b"", 0
        for (a, b), e in zip(spans, ends, strict=True):
            ws = raw[a:b].decode().casefold().split()
            if len(ws) >= min_words and " ".join(ws) in seen:
                n += 1
                continue
            seen.setdefault(" ".join(ws), doc)
            kept += raw[a:e]
        out.append((doc, kept.decode(), n))
    return sorted(out, key=str)


def result(df):
    return sorted(((r.doc_id, r.text, r.n_removed) for r in df.collect()), key=str)


@pytest.mark.parametrize("unit", ["line", "paragraph"])
def test_matches_brute_force(docs, unit):
    want = brute(sorted((r.doc_id, r.text) for r in docs.collect()), unit)
    got = ld.dedup(docs, unit)
    assert result(got) == want


def test_removed_spans_are_offsets_in_the_original(docs):
    text = {r.doc_id: r.text.encode() for r in docs.collect()}
    n = 0
    for r in ld.dedup(docs).collect():
        for s in r.removed:
            n += 1
            raw = text[r.doc_id][s.start : s.stop]
            assert b"\n" not in raw and ld.digest(raw, 5) in {ld.digest(x, 5) for x in text[s.first_doc_id].split(b"\n")}
            assert s.first_doc_id <= r.doc_id
    assert n


def test_odd_rows(spark, odd, nothing):
    got = ld.dedup(odd).collect()
    assert len(got) == odd.count() and ld.dedup(nothing).collect() == []
    by = {}
    for r in got:
        by.setdefault(r.doc_id, []).append(r)
    assert by[7][0].text == "" and by[1][0].n_removed == 0 and by[None][0].text.startswith("no id")
    assert {r.text for r in by[3]} == {None, ""} and by[20][0].text.endswith("end of it")


def test_paragraphs():
    assert ld.split_units(b"a\nb\n\n c\n  \nd", "paragraph") == [(0, 3), (6, 7), (11, 12)]


@pytest.mark.parametrize("unit,gap", [("line", "\n"), ("paragraph", "\n\n")])
def test_short_and_unspaced_units_go(spark, unit, gap):
    rows = [(1, gap.join(["Share this", "x", "这是一行没有空格的文字，重复出现。", "own"])), (2, gap.join(["这是一行没有空格的文字，重复出现。", "", "share  THIS", "x", "more"]))]
    got = ld.dedup(spark.createDataFrame(rows, "doc_id long, text string"), unit)
    assert result(got) == brute(rows, unit, 1)
    assert [r[2] for r in result(got)] == [0, 3]
