from chronorank.llm import licences as lc


def brute(rows):
    ready = {k: set(lc.bigrams(lc.normal_words(v))) for k, v in lc.TEMPLATES.items()}
    out = []
    for doc, text in rows:
        if text is None:
            continue
        for unit, t in [(-1, text), *enumerate(text.split("\n"))]:
            b = set(lc.bigrams(lc.normal_words(t)))
            for k, v in ready.items():
                d = 2 * len(b & v) / (len(b) + len(v)) if b else 0
                if d >= lc.THRESHOLD:
                    out.append((doc, unit, k, round(d, 9)))
    return sorted(out, key=str)


def result(df):
    return sorted(((r.doc_id, r.unit, r.licence, round(r.dice, 9)) for r in df.collect()), key=str)


def test_matches_brute_force(docs):
    want = brute([(r.doc_id, r.text) for r in docs.collect()])
    assert want and result(lc.scan(docs)) == want


def test_odd_rows(spark, odd, nothing):
    texts = [lc.TEMPLATES["MIT"], lc.TEMPLATES["MIT"].upper().replace("SUBLICENSE", "relicense"), "x\n" + lc.TEMPLATES["ISC"] + "\ny", "of the of the " * 30]
    more = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    df = odd.select("doc_id", "text").union(more)
    want = brute([(r.doc_id, r.text) for r in df.collect()])
    assert len(want) >= 4 and result(lc.scan(df)) == want
    assert lc.scan(nothing).collect() == []


def test_native_plan(docs):
    plan = lc.scan(docs)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Exchange"))


def test_blocks_of_lines(spark):
    """Every block of at least two lines with words, compared one by one; the best of a text and template counts."""
    import textwrap

    wrapped = "\n".join(textwrap.wrap(lc.TEMPLATES["MIT"], 78))
    varied = "\n".join(f"word{i} some{i} of the text{i % 7} and other{i}" for i in range(60))
    notice = "Licensed under the\n\nApache License, Version 2.0."
    rows = [(1, wrapped + "\n" + varied), (2, varied), (3, "a\n" + notice + "\nb c d"), (4, None), (5, ""), (6, wrapped.replace("SOFTWARE", "PROGRAM")), (6, wrapped)]
    found = {}
    for at, (doc, text) in enumerate(rows):
        ls = [(i, w) for i, x in enumerate((text or "").split("\n")) if (w := lc.normal_words(x))]
        for k, t in lc.TEMPLATES.items():
            tb, tw = set(lc.bigrams(lc.normal_words(t))), set(lc.normal_words(t))
            lo, hi = lc.block_bounds(len(tb), lc.THRESHOLD)
            for i in range(len(ls)):
                for j in range(i + 1, len(ls)):
                    ws = [w for _, x in ls[i : j + 1] for w in x]
                    if lo <= len(ws) <= hi and tw & set(ls[i][1]) and tw & set(ls[j][1]):
                        b = set(lc.bigrams(ws))
                        d = 2 * len(b & tb) / (len(b) + len(tb))
                        if d >= lc.THRESHOLD:
                            found[at, k] = max(found.get((at, k), (0,)), (d, -ls[i][0], -ls[j][0], doc))
    want = sorted((doc, -a, -z, k, round(d, 9)) for (_, k), (d, a, z, doc) in found.items())
    got = sorted((r.doc_id, r.unit, r.last, r.licence, round(r.dice, 9)) for r in lc.blocks(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == want and {x[0] for x in got} == {1, 3, 6}
