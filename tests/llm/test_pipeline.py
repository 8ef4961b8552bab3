import random

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def test_stages(spark, sf, docs):
    from chronorank.llm import decontaminate, mixing, quality, simhash

    d, seen = docs, {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, d = d, stage(spark, d, sf)
        assert d.columns == docs.columns, name
        seen[name] = [(before.count(), d.count())]
        if name == "quality rules":
            good = {r.doc_id for r in quality.report(before).where("failed_rule is null").collect()}
            assert {r.doc_id for r in d.collect()} == good
        elif name.startswith("SimHash"):
            roots = {r.component_id for r in simhash.near_duplicates(before).collect()}
            assert sorted(r.doc_id for r in d.collect()) == sorted(roots)
        elif name.startswith("benchmark"):
            clean = {r.doc_id for r in decontaminate.scan(before, spark.read.parquet(f"{sf}/benchmark.parquet")).where("n_hit = 0").collect()}
            assert {r.doc_id for r in d.collect()} == clean
        else:
            got = {r.doc_id: r["count"] for r in d.groupBy("doc_id").count().collect()}
            assert set(got.values()) <= {1, 2} and 0 < mixing.mix(before).where("copies > 0").count() == len(got)
    assert all(b > 0 and a > 0 for v in seen.values() for a, b in v)
    out = corpus_pipeline.run(spark, sf)
    assert out.columns == ["doc_id", "start", "n_tokens", "ids_crc32"] and out.count() > 0


def test_odd_rows(spark, sf, odd, nothing):
    for rows in (odd, nothing):
        d = rows.select("doc_id", "text", "source")
        for _, stage in corpus_pipeline.STAGES[1:]:
            d = stage(spark, d, sf)
        assert d.count() <= 2 * rows.count()


def test_near_copies_of_similarity_0_8(spark, sf):
    rng = random.Random(3)
    word = lambda: "".join(rng.choices("abcdefghij", k=6))
    rows = []
    for g in range(10):
        base = [word() for _ in range(300)]
        own = list(base)
        for at in rng.sample(range(20, 280, 10), 6):  # six of 300 words: 266 of 326 shingles are shared
            own[at] = word()
        far = list(base)
        for at in range(20, 280, 20):
            far[at] = word()
        rows += [(3 * g, " ".join(base), "x"), (3 * g + 1, " ".join(own), "x"), (3 * g + 2, " ".join(far), "x")]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r.doc_id for r in corpus_pipeline.simhash_near_dedup(spark, d, sf).collect()}
    assert got == {i for i, _, _ in rows if i % 3 != 1}


def plain_quality(text):
    """Whether the text passes every rule, worked out without Spark."""
    import re

    text = text or ""
    ws = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    at = {}
    for i in range(len(ws) - 2):
        at.setdefault(tuple(ws[i : i + 3]), []).append(i)
    again = {k for v in at.values() if len(v) > 1 for i in v for k in (i, i + 1, i + 2)}
    n, chars = len(ws), sum(map(len, ws))
    symbols = len(re.findall(r"[#*$%&|<>]", text))
    letters = sum(any(c.isalpha() for c in w) for w in ws)
    bullets = sum(bool(re.match(r"[ \t]*[-*•‣▪]", x)) for x in lines)
    dots = sum(bool(re.search(r"(\.\.\.|…)[ \t]*$", x)) for x in lines)
    dup = len(lines) - len(set(lines))
    return not (n < 50 or 100 * len(again) > 50 * n or 10 * symbols > n or chars < 2 * n or chars > 15 * n or 10 * dup > 3 * len(lines) or 10 * letters < 8 * n or 10 * bullets > 9 * len(lines) or 10 * dots > 3 * len(lines))


def plain_copies(rows):
    """The first document of every component of Jaccard similarity 0.8 over five-word shingles, from all pairs."""
    def grams(t):
        w = t.encode().lower().split()
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}

    sets, root = [grams(r["text"] or "") for r in rows], list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if 5 * both >= 4 * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((find(a), find(b)), key=lambda i: rows[i]["doc_id"])
                root[y] = x
    return [r for i, r in enumerate(rows) if find(i) == i]


def plain_clean(rows, items):
    import re

    cut = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    wins = {tuple(w[i : i + min(10, len(w))]) for t in items if (w := cut(t)) for i in range(max(1, len(w) - 9))}
    sizes = {len(w) for w in wins}
    return [r for r in rows if not any(tuple(w[i : i + n]) in wins for w in [cut(r["text"])] for n in sizes for i in range(len(w) - n + 1))]


def plain_mix(rows):
    """Copies of every document: rates by bisection on each source's multiplier, rounded along sizes as running sums."""
    import math
    import re
    import struct

    import xxhash

    size = {r["doc_id"]: len(re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "")) for r in rows}
    names = sorted({r["source"] for r in rows}, key=lambda s: (s is None, s or ""))
    total = {s: sum(size[r["doc_id"]] for r in rows if r["source"] == s) for s in names}
    left, open_, goal = 1.5 * sum(total.values()), list(range(len(names))), {}
    weight = [(5.0, 2.0, 1.0)[i % 3] for i in range(len(names))]
    while open_:
        whole = sum(weight[i] for i in open_)
        full = [i for i in open_ if left * weight[i] / whole > 2 * total[names[i]]]
        if not full:
            goal.update({i: left * weight[i] / whole for i in open_})
            break
        goal.update({i: 2.0 * total[names[i]] for i in full})
        left -= sum(goal[i] for i in full)
        open_ = [i for i in open_ if i not in full]
    out = {}
    for i, s in enumerate(names):
        mine = [r["doc_id"] for r in rows if r["source"] == s]
        scale = sum(size[d] ** 2 for d in mine) / total[s] if total[s] else 1.0
        rate = lambda m, d: min(2.0, math.exp(m * size[d] / scale)) if size[d] else 0.0  # noqa: B023, E731
        low, high = -60.0, 60.0
        for _ in range(200):
            mid = (low + high) / 2
            low, high = (mid, high) if sum(rate(mid, d) * size[d] for d in mine) < goal[i] else (low, mid)
        m = math.inf if goal[i] >= 2.0 * total[s] else low
        key = lambda d: (size[d], struct.unpack("<q", struct.pack("<Q", xxhash.xxh64_intdigest(struct.pack("<q", i), xxhash.xxh64_intdigest(struct.pack("<q", d), 42))))[0], d)  # noqa: B023, E731
        run, up, spare = 0, {}, {}
        for d in sorted(mine, key=key):
            r = 2.0 if m == math.inf and size[d] else 0.0 if m == math.inf else rate(m, d)
            part = round((r - math.floor(r)) * (1 << 24))
            up[d] = (run + part + (1 << 23) >> 24) - (run + (1 << 23) >> 24)
            out[d] = math.floor(r) + up[d]
            run += part
            if part and size[d]:
                spare.setdefault((size[d].bit_length(), up[d]), []).append(d)
        gap = goal[i] - sum(out[d] * size[d] for d in mine)
        able = [(-size[d], u, j, d) for (_, u), ds in spare.items() for j, d in enumerate(ds[:8])]
        for n, u, _, d in sorted(able):
            turn = n if u else -n
            if abs(gap - turn) < abs(gap):
                gap -= turn
                out[d] += 1 - 2 * u
    return out


def test_the_whole_pipeline_against_plain_python(spark, sf, docs):
    """Stage by stage in plain Python, each on the one before; then the last stage's rows from the library itself."""
    import zlib

    import numpy as np
    from chronorank import _tokenizer_assets
    from tokenizers import Tokenizer

    rows = sorted((r.asDict() for r in docs.collect()), key=lambda r: r["doc_id"])
    rows = [r for r in rows if plain_quality(r["text"])]
    rows = plain_copies(rows)
    rows = plain_clean(rows, [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()])
    copies = plain_mix(rows)
    tok, start, want = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")), 0, []
    for r in rows:
        ids = [*tok.encode(r["text"] or "", add_special_tokens=False).ids, 2]
        for _ in range(copies[r["doc_id"]]):
            want.append((r["doc_id"], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
            start += len(ids)
    got = sorted(map(tuple, corpus_pipeline.run(spark, sf).collect()), key=lambda r: r[1])
    assert want and got == want


def test_clashing_columns_pass(spark, sf):
    text = " ".join(f"word{i}" for i in range(60))
    rows = [(1, text, "x", 7, 8, 9), (2, text, "x", 7, 8, 9), (3, text + " more words at the end of it all " * 9, None, 1, 2, 3)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string, _row int, _copy int, _copies int")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        d = stage(spark, d, sf)
        assert d.columns == ["doc_id", "text", "source", "_row", "_copy", "_copies"], name
    assert {tuple(r)[3:] for r in d.collect()} <= {(7, 8, 9), (1, 2, 3)}
