import re

from chronorank.llm import quality


def plain(text):
    text = text or ""
    ws = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    at = {}
    for i in range(len(ws) - 2):
        at.setdefault(tuple(ws[i : i + 3]), []).append(i)
    hit = {k for v in at.values() if len(v) > 1 for i in v for k in (i, i + 1, i + 2)}
    return {
        "n_words": len(ws),
        "word_chars": sum(map(len, ws)),
        "n_symbols": len(re.findall(r"[#*$%&|<>]", text)),
        "n_lines": len(lines),
        "n_dup_lines": len(lines) - len(set(lines)),
        "n_repeat_words": len(hit),
    }


def fails(m):
    for rule in quality.RULES:
        if eval(rule.fails, {}, m):
            yield rule.name


def check(df):
    got = sorted(quality.report(df).collect(), key=lambda r: str(r.asDict()))
    want = {}
    for r in df.collect():
        m = plain(r.text)
        want.setdefault((r.doc_id, *m.values()), []).append(set(fails(m)))
    assert len(got) == df.count()
    for r in got:
        m = [r[c] for c in plain("")]
        bad = want[(r.doc_id, *m)][0]
        assert r.failed_rule in bad if bad else r.failed_rule is None


def test_metrics(docs):
    check(docs)


def test_odd_rows(odd, nothing):
    check(odd)
    assert quality.report(nothing).collect() == [] and quality.keep_good(nothing).collect() == []


def test_repeated_windows(spark):
    lines = ["a b c a b c a b c", "x y z " * 40, "p q r s p q r t p q", " ".join(f"w{i % 37}" for i in range(400)), "a a a a", "one two three one two", " ".join(f"k{i}" for i in range(50)) + " k1 k2 k3"]
    check(spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string"))


def test_cascade_keeps_the_same_rows_in_any_order(docs):
    want = {r.doc_id for r in docs.collect() if not list(fails(plain(r.text)))}
    kept = quality.keep_good(docs)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == want
    for rules in (quality.RULES, quality.RULES[::-1]):
        assert {r.doc_id for r in quality.cascade(docs, rules).where("failed_rule is null").collect()} == want


def test_native_plan(docs):
    plan = quality.cascade(docs, quality.RULES)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


def test_further_rules(spark):
    body = " ".join(f"word{i} thing{i}" for i in range(40))
    rows = [
        (1, body, None),
        (2, " ".join(f"{i}.{i}" for i in range(80)), "few_letters"),
        (3, "\n".join(f"- item{i} with some other{i} words{i}" for i in range(20)), "bullet_lines"),
        (4, "\n".join(f"  • item{i} with some other{i} words{i}" for i in range(20)), "bullet_lines"),
        (5, "\n".join(f"item{i} with some other{i} words{i}" + (" ..." if i % 2 else "…") for i in range(20)), "ellipsis_lines"),
        (6, "\n".join(f"item{i} with some other{i} words{i}" + (" ..." if i < 6 else "") for i in range(20)), None),
        (7, "чисто русский текст и слова " + " ".join(f"слово{chr(0x430 + i % 32)}{chr(0x430 + i // 2 % 32)}а{i}" for i in range(60)), None),
    ]
    df = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    assert {r.doc_id: r.failed_rule for r in quality.report(df).collect()} == {i: f for i, _, f in rows}
    assert {r.doc_id for r in quality.keep_good(df).collect()} == {i for i, _, f in rows if f is None}


def test_the_order_changes_the_work(docs):
    """A step runs on the rows that earlier rules have left, and on no others."""
    few, again = quality.RULES[:2]
    n = docs.count()
    measured = lambda order: quality.cascade(docs, order).where("n_repeat_words is not null").count()
    short = quality.cascade(docs, [few]).where("failed_rule is not null").count()
    assert 0 < short and measured([few, again]) == n - short and measured([again, few]) == n


def test_order_is_greedy_on_conditional_selectivity():
    a, b, c = (quality.Rule(x, (x,), "true") for x in ("words", "symbols", "lines"))
    costs = {"words": 1.0, "symbols": 1.0, "lines": 4.0}
    # a rejects 50 rows; b rejects 45 of the same and 5 others; c rejects 40 others: after a, c is worth more for its cost.
    verdicts = [(0b001, 5), (0b011, 45), (0b010, 5), (0b100, 40), (0b000, 5)]
    assert [r.name for r, _, _ in quality.greedy([a, b, c], costs, verdicts)] == ["words", "lines", "symbols"]
    got = quality.greedy([a, b, c], costs, verdicts)
    assert [round(s, 3) for _, _, s in got] == [0.5, 0.8, 0.5]
    # Steps that are paid for anyway cost nothing, so their rules lead.
    assert [r.name for r, _, _ in quality.greedy([a, c], costs, verdicts, paid=("lines",))][0] == "lines"


def test_costs_leave_out_what_steps_share(docs):
    costs = {r.name: c for r, c, _ in quality.plan(docs, quality.RULES)}
    assert costs["too_few_words"] >= 0 and len(costs) == len(quality.RULES)
