"""Quality rules as a short-circuit cascade, in DataFrame functions only.

Each rule needs some metric steps. A sample tells what every step costs beyond the steps it builds on (the least of
several timings, less that of a run without it) and which rules reject which rows. The order is then chosen greedily:
next comes the rule with the most rejections, among rows that no earlier rule has rejected, for the cost of the
steps that only it still needs. Steps are computed on texts that no earlier rule has rejected: for the rest the text
is masked to null, so nothing is split or sorted for it. The order changes the work and the name of the first rule
that rejects, never the verdict.

Null and empty texts have no words and fail the word count; repeated rows are judged each; a text's length changes
nothing but the work; rules with equal rates go in the order of the list; extra columns are kept if no metric has
their name, and names in the input that metrics use are set aside by the operator; an empty table gives no rows.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chronorank.llm.store import drop, materialize

#: ASCII white space, and the symbols that count.
SPACE = r"[ \t\n\x0B\f\r]+"
SYMBOLS = r"[#*$%&|<>]"
SAMPLE_ROWS = 2_000
#: Timings of a step on the sample, of which the least counts; cost below which a step counts as free, in seconds.
TIMINGS, FREE = 3, 1e-3
LETTERS = r"\p{L}[^ \t\n\x0B\f\r]*"
BULLET, ELLIPSIS = r"^[ \t]*[-*\u2022\u2023\u25AA]", r"(\.\.\.|\u2026)[ \t]*$"
#: Up to so many different repeated windows, membership is tested one by one; beyond, positions are sorted.
FEW = 12


def words(df: DataFrame, text: Column) -> DataFrame:
    w = F.filter(F.split(text, SPACE), lambda x: x != "")
    return df.withColumn("_words", w).withColumn("n_words", F.size("_words").cast("long"))


def word_chars(df: DataFrame, text: Column) -> DataFrame:
    return df.withColumn("word_chars", F.length(F.array_join("_words", "")).cast("long"))


def symbols(df: DataFrame, text: Column) -> DataFrame:
    return df.withColumn("n_symbols", F.regexp_count(text, F.lit(SYMBOLS)).cast("long"))


def lines(df: DataFrame, text: Column) -> DataFrame:
    """n_lines: lines with a word; n_dup_lines: those among them that equal an earlier one."""
    has_word = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^ \t\n\x0B\f\r]"))
    df = df.withColumn("_lines", has_word).withColumn("n_lines", F.size("_lines").cast("long"))
    return df.withColumn("n_dup_lines", (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"))


def repeats(df: DataFrame, text: Column) -> DataFrame:
    """n_repeat_words: words inside three-word windows that occur twice or more in the text, the first included.

    Windows become 64-bit hashes; sorting them shows which repeat; each covered word counts once, since a window
    adds only the words that its nearest repeated predecessor has not covered.
    """
    df = df.withColumn(
        "_hash",
        F.expr("case when n_words >= 3 then transform(sequence(0, size(_words) - 3), i -> xxhash64(_words[i], _words[i + 1], _words[i + 2])) else cast(array() as array<bigint>) end"),
    )
    df = df.withColumn("_sorted", F.sort_array("_hash"))
    df = df.withColumn("_twice", F.expr("array_distinct(filter(_sorted, (x, i) -> i > 0 and x = _sorted[i - 1]))"))
    df = df.withColumn(
        "_pairs",
        F.expr(f"case when size(_twice) > {FEW} then sort_array(transform(_hash, (h, i) -> struct(h, i))) end"),
    )
    df = df.withColumn(
        "_at",
        F.expr(
            f"""case when size(_twice) = 0 then cast(array() as array<int>)
                when size(_twice) <= {FEW} then filter(transform(_hash, (h, i) -> case when array_contains(_twice, h) then i end), i -> i is not null)
                else sort_array(filter(transform(_pairs, (p, j) -> case
                    when j > 0 and _pairs[j - 1].h = p.h then p.i
                    when j < size(_pairs) - 1 and _pairs[j + 1].h = p.h then p.i end), i -> i is not null)) end"""
        ),
    )
    return df.withColumn(
        "n_repeat_words",
        F.expr("case when n_words is null then null when size(_at) = 0 then 0L else aggregate(transform(_at, (p, j) -> case when j = 0 then 3 else least(3, p - _at[j - 1]) end), 0L, (s, x) -> s + x) end"),
    )


def letters(df: DataFrame, text: Column) -> DataFrame:
    """n_letter_words: words with a letter of any script."""
    return df.withColumn("n_letter_words", F.regexp_count(text, F.lit(LETTERS)).cast("long"))


def line_marks(df: DataFrame, text: Column) -> DataFrame:
    """Lines that begin as an item of a list, and lines that end in an ellipsis."""
    count = lambda p: F.size(F.filter("_lines", lambda x: x.rlike(p))).cast("long")
    return df.withColumn("n_bullet_lines", count(BULLET)).withColumn("n_ellipsis_lines", count(ELLIPSIS))


#: Each metric step: the columns it makes, the steps it needs.
STEPS: dict[str, tuple[Callable, tuple[str, ...], tuple[str, ...]]] = {
    "words": (words, ("n_words",), ()),
    "word_chars": (word_chars, ("word_chars",), ("words",)),
    "symbols": (symbols, ("n_symbols",), ()),
    "lines": (lines, ("n_lines", "n_dup_lines"), ()),
    "repeats": (repeats, ("n_repeat_words",), ("words",)),
    "letters": (letters, ("n_letter_words",), ()),
    "line_marks": (line_marks, ("n_bullet_lines", "n_ellipsis_lines"), ("lines",)),
}


@dataclass(frozen=True)
class Rule:
    name: str
    needs: tuple[str, ...]
    fails: str


RULES = (
    Rule("too_few_words", ("words",), "n_words < 50"),
    Rule("repeats_itself", ("repeats",), "100 * n_repeat_words > 50 * n_words"),
    Rule("symbols", ("words", "symbols"), "10 * n_symbols > n_words"),
    Rule("word_length", ("word_chars",), "word_chars < 2 * n_words or word_chars > 15 * n_words"),
    Rule("repeated_lines", ("lines",), "10 * n_dup_lines > 3 * n_lines"),
)
BASE = ("too_few_words", "repeats_itself")
#: Rules on further metrics, whose steps only rows that pass the others pay for.
FURTHER = (
    Rule("few_letters", ("words", "letters"), "10 * n_letter_words < 8 * n_words"),
    Rule("bullet_lines", ("line_marks",), "10 * n_bullet_lines > 9 * n_lines"),
    Rule("ellipsis_lines", ("line_marks",), "10 * n_ellipsis_lines > 3 * n_lines"),
)
#: Steps whose metrics ``report`` gives for every row.
REPORTED = ("words", "word_chars", "symbols", "lines", "repeats")


def needed(names) -> list[str]:
    """Steps with those that they build on, each after what it needs."""
    out: list[str] = []
    for s in names:
        out += [x for x in (*needed(STEPS[s][2]), s) if x not in out]
    return out


def steps_of(rule: Rule) -> list[str]:
    return needed(rule.needs)


def measure(df: DataFrame, text: Column, steps, done: set[str]) -> DataFrame:
    for s in steps:
        if s not in done:
            done.add(s)
            df = STEPS[s][0](df, text)
    return df


def greedy(rules, costs: dict[str, float], verdicts: list[tuple[int, int]], paid=()) -> list[tuple[Rule, float, float]]:
    """(rule, cost, selectivity) in the order to run them. ``verdicts``: (bits of the rules that reject, rows); selectivity is
    among the rows left, cost that of the steps not yet paid."""
    left, done, out = list(enumerate(rules)), set(paid), []
    rows = list(verdicts)
    while left:
        total = sum(n for _, n in rows) or 1
        scored = []
        for i, r in left:
            cost = sum(costs[s] for s in steps_of(r) if s not in done)
            share = sum(n for bits, n in rows if bits >> i & 1) / total
            scored.append((share / max(cost, FREE), -i, r, cost, share))
        _, i, rule, cost, share = max(scored, key=lambda x: x[:2])
        out.append((rule, cost, share))
        done |= set(steps_of(rule))
        left = [x for x in left if x[0] != -i]
        rows = [x for x in rows if not x[0] >> -i & 1]
    return out


def plan(docs: DataFrame, rules=RULES + FURTHER, text_col="text", sample_rows: int = SAMPLE_ROWS, paid=()) -> list[tuple[Rule, float, float]]:
    """(rule, cost, selectivity) in the order to run them; only this estimate uses a sample, of about ``sample_rows``.
    ``paid``: steps that are computed for every row anyway."""
    total = docs.count()
    share = min(1.0, sample_rows / max(1, total))
    sample = materialize(docs.select(F.col(text_col).alias("_text")).sample(share, seed=7), "sample")

    def seconds(steps) -> float:
        used = [c for s in steps for c in STEPS[s][1]]
        found = []
        for _ in range(TIMINGS):
            began = time.perf_counter()
            measure(sample, F.col("_text"), steps, set()).agg(F.count("_text"), *[F.max(c) for c in used]).first()
            found.append(time.perf_counter() - began)
        return min(found)

    steps = [s for s in needed([s for r in rules for s in steps_of(r)]) if s not in paid]
    spent = {(): seconds([])}
    for s in steps:
        for chain in (tuple(needed([s])[:-1]), tuple(needed([s]))):
            spent[chain] = spent.get(chain) or seconds(list(chain))
    costs = {s: max(0.0, spent[tuple(needed([s]))] - spent[tuple(needed([s])[:-1])]) for s in steps}
    bits = " + ".join(f"if(coalesce({r.fails}, false), {1 << i}, 0)" for i, r in enumerate(rules))
    judged = measure(sample, F.coalesce("_text", F.lit("")), needed([s for r in rules for s in steps_of(r)]), set())
    verdicts = [(r.bits, r.n) for r in judged.groupBy(F.expr(bits).alias("bits")).agg(F.count("*").alias("n")).collect()]  # 2 ** rules rows at most
    drop(sample)
    return greedy(rules, costs, verdicts, paid)


def cascade(docs: DataFrame, rules, text_col="text", mask=True, always=()) -> DataFrame:
    """Add ``failed_rule``: the first rule, in the given order, that rejects the text; null if none does.

    With ``mask`` a metric is null where an earlier rule has rejected the text; metrics of the steps ``always``, and
    without it all, hold everywhere.
    """
    df, done = docs.withColumn("failed_rule", F.lit(None).cast("string")), set()
    df = measure(df, F.coalesce(F.col(text_col), F.lit("")), needed(always), done)
    for rule in rules:
        if any(s not in done for s in steps_of(rule)):
            text = F.expr(f"case when failed_rule is null then coalesce(`{text_col}`, '') end") if mask else F.coalesce(F.col(text_col), F.lit(""))
            df = measure(df, text, steps_of(rule), done)
        verdict = F.expr(f"coalesce(failed_rule, case when {rule.fails} then '{rule.name}' end)")
        df = df.withColumn("failed_rule", verdict)
    # The row number, always true, keeps filters on the verdict above it: pushed down, they would repeat every metric.
    df = df.withColumn("failed_rule", F.when(F.monotonically_increasing_id() >= 0, F.col("failed_rule")))
    return df.drop(*[c for c in df.columns if c.startswith("_") and c not in docs.columns])


def keep_good(docs: DataFrame, rules=RULES + FURTHER, text_col="text") -> DataFrame:
    """The rows of ``docs`` that no rule rejects, with the columns of ``docs``."""
    own = docs.columns
    held = docs.select(F.struct(*[F.col(f"`{c}`") for c in own]).alias("_row"), F.col(f"`{text_col}`").alias("_t"))
    order = [r for r, _, _ in plan(docs, rules, text_col)]
    judged = cascade(held, order, "_t")
    return judged.where("failed_rule is null").select("_row.*")


def report(docs: DataFrame, rules=RULES + FURTHER, *, id_col="doc_id", text_col="text", always=REPORTED) -> DataFrame:
    """The metrics of the steps ``always`` for every document, those of the others where no earlier rule rejects, and the
    cascade's verdict."""
    held = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("_t"))
    order = [r for r, _, _ in plan(docs, rules, text_col, paid=always)]
    return cascade(held, order, "_t", always=always)
