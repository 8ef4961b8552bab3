"""The queries opN_<name> and their SQL, for ``__spark_entry__``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronorank.llm import decontaminate, fuzzy_lines, licences, line_dedup, mixing, quality, simhash, suffix_dedup, token_counts, token_store


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_token_store(spark, sf_dir):
    from chronorank import _tokenizer_assets

    return token_store.roundtrip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), 2)


def op2_line_dedup(spark, sf_dir):
    return line_dedup.dedup(table(spark, sf_dir, "documents"))


def op3_suffix_dedup(spark, sf_dir):
    return suffix_dedup.dedup(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op4_simhash(spark, sf_dir):
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"), 4)
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op5_mixing(spark, sf_dir):
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op6_fuzzy_lines(spark, sf_dir):
    return fuzzy_lines.report(table(spark, sf_dir, "documents"))


def op7_licences(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    units = licences.scan(docs).withColumn("last", F.col("unit"))
    return units.unionByName(licences.blocks(docs)).select("doc_id", "unit", "last", "licence", F.round("dice", 6).alias("dice"))


def op8_token_counts(spark, sf_dir):
    from chronorank import _tokenizer_assets

    return token_counts.prefix_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), 1024)


def op9_quality(spark, sf_dir):
    found = quality.report(table(spark, sf_dir, "documents"))
    base = " or ".join(f"({r.fails})" for r in quality.RULES if r.name in quality.BASE)
    kept = F.expr("failed_rule is null").alias("kept")
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", F.expr(base).alias("base_failed"), kept)


def op10_decontamination(spark, sf_dir):
    found = decontaminate.scan(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), F.expr("n_hit > 0").alias("contaminated"), F.size("near_items").cast("long").alias("n_near")
    )


def queries():
    return {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}


def oracle_sql():
    return dict(ORACLES)


#: ``documents`` cut into numbered words, as several contracts cut them.
_WORDS = """w as (select doc_id, coalesce(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+'), []) ws, coalesce(text, '') t from documents)"""

def _licence_sql() -> str:
    t, low = licences.THRESHOLD, licences.THRESHOLD / (2 - licences.THRESHOLD)
    quote = lambda x: "'" + x.replace("'", "''") + "'"
    rows = [(k, licences.bigrams(licences.normal_words(v))) for k, v in licences.TEMPLATES.items()]
    values = ", ".join(f"({quote(k)}, [{', '.join(map(quote, b))}], [{', '.join(map(quote, sorted(set(licences.normal_words(licences.TEMPLATES[k])))))}], {', '.join(map(str, licences.block_bounds(len(b), t)))})" for k, b in rows)
    pairs = "list_distinct([ws[i] || ' ' || ws[i + 1] for i in range(1, len(ws))]) bi"
    return f"""
with ls as (select row_number() over () r, doc_id, text, string_split(text, chr(10)) ls from documents where text is not null),
u as (select r, doc_id, -1 unit, text t from ls union all select r, doc_id, cast(i - 1 as integer), ls[i] from (select *, unnest(range(1, len(ls) + 1)) i from ls)),
w as (select r, doc_id, unit, [x for x in string_split(trim(regexp_replace(lower(t), '[^a-z0-9]+', ' ', 'g')), ' ') if x <> ''] ws from u),
m(licence, tb, tw, lo, hi) as (values {values}),
b as (select doc_id, unit, {pairs} from w where len(ws) > 1),
s as (select doc_id, unit, unit "last", licence, 2.0 * len(list_intersect(bi, tb)) / (len(bi) + len(tb)) dice from b join m on len(bi) between {low} * len(tb) and len(tb) / {low}),
n as (select *, row_number() over (partition by r order by unit) p, sum(len(ws)) over (partition by r order by unit) upto from w where unit >= 0 and len(ws) > 0),
e as (select x.r, x.doc_id, licence, x.p p1, y.p p2, x.unit, y.unit "last", tb from m, n x join n y on x.r = y.r and y.p > x.p
  where y.upto - x.upto + len(x.ws) between lo and hi and len(list_intersect(x.ws, tw)) > 0 and len(list_intersect(y.ws, tw)) > 0),
f as (select e.r, e.doc_id, licence, e.unit, e."last", any_value(tb) tb, flatten(list(n.ws order by n.p)) ws from e join n on n.r = e.r and n.p between p1 and p2 group by e.r, e.doc_id, licence, e.unit, e."last", p1, p2),
g as (select r, doc_id, licence, unit, "last", 2.0 * len(list_intersect(bi, tb)) / (len(bi) + len(tb)) dice from (select *, {pairs} from f)),
best as (select doc_id, unit, "last", licence, dice from g where dice >= {t} qualify row_number() over (partition by r, licence order by dice desc, unit, "last") = 1)
select doc_id, unit, "last", licence, round(dice, 6) dice from (select * from s where dice >= {t} union all select * from best)"""


ORACLES: dict[str, str] = {
    "op7_licences": _licence_sql(),
    "op9_quality": f"""
with {_WORDS},
p as (select doc_id, ws, unnest(range(1, len(ws) - 1)) i from w where len(ws) >= 3),
g as (select doc_id, i, count(*) over (partition by doc_id, ws[i], ws[i + 1], ws[i + 2]) c from p),
r as (select doc_id, count(distinct k) n from (select doc_id, unnest([i, i + 1, i + 2]) k from g where c > 1) group by 1),
l as (select doc_id, [x for x in string_split(t, chr(10)) if regexp_matches(x, '[^\\x20\\x09-\\x0D]')] ls from w),
m as (select w.doc_id, cast(len(ws) as bigint) n_words, cast(length(array_to_string(ws, '')) as bigint) word_chars,
    cast(len(regexp_extract_all(t, '[#*$%&|<>]')) as bigint) n_symbols, cast(len(ls) as bigint) n_lines,
    cast(len(ls) - len(list_distinct(ls)) as bigint) n_dup_lines, coalesce(r.n, 0) n_repeat_words,
    len(regexp_extract_all(t, '\\p{{L}}[^\\x20\\x09-\\x0D]*')) n_letter_words,
    len([x for x in ls if regexp_matches(x, '^[ \\t]*[-*\\x{{2022}}\\x{{2023}}\\x{{25AA}}]')]) n_bullet_lines,
    len([x for x in ls if regexp_matches(x, '(\\.\\.\\.|\\x{{2026}})[ \\t]*$')]) n_ellipsis_lines
  from w join l using (doc_id) left join r using (doc_id))
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  n_words < 50 or 100 * n_repeat_words > 50 * n_words base_failed,
  not (n_words < 50 or 100 * n_repeat_words > 50 * n_words or 10 * n_symbols > n_words or word_chars < 2 * n_words
    or word_chars > 15 * n_words or 10 * n_dup_lines > 3 * n_lines
    or 10 * n_letter_words < 8 * n_words or 10 * n_bullet_lines > 9 * n_lines or 10 * n_ellipsis_lines > 3 * n_lines) kept
from m""",
    "op10_decontamination": """
with d as (select doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), []) ws from documents),
b as (select item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') ws from benchmark),
bw as (select item_id, least(10, len(ws)) n, unnest(range(1, greatest(2, len(ws) - 8))) i, ws from b where len(ws) > 0),
win as (select distinct item_id, n, array_to_string(ws[i:i + n - 1], ' ') g from bw),
dw as (select doc_id, ws, n, unnest(range(1, cast(len(ws) as bigint) - n + 2)) i from d, (select distinct n from win) where len(ws) >= n),
hit as (select doc_id, i, dw.n, item_id from dw join win on dw.n = win.n and win.g = array_to_string(ws[i:i + dw.n - 1], ' ')),
words as (select doc_id, count(distinct k) n_hit from (select distinct doc_id, unnest(range(i, i + n)) k from hit) group by 1),
items as (select doc_id, count(*) n_items, string_agg(item_id, ',' order by item_id) s from (select distinct doc_id, cast(item_id as varchar) item_id from hit) group by 1),
ph as (select g, n, list(distinct cast(item_id as varchar)) owners, string_split(g, ' ') ts from win group by 1, 2),
dn as (select row_number() over () r, doc_id, ws from d),
po as materialized (select r, unnest(range(1, len(ws) + 1)) i, unnest(ws) w from dn),
fr as (select w, count(*) c from po where w in (select distinct unnest(ts) from ph) group by 1),
ra as (select g, w from (select g, x.w, row_number() over (partition by g order by c, x.w) k from (select distinct g, unnest(ts) w from ph) x join fr using (w)) where k = 1 and g in
  (select g from (select distinct g, unnest(ts) w from ph) left join fr using (w) group by g having count(*) = count(c))),
st as (select distinct r, g, greatest(1, i - n - 1) + unnest(range(0, i - greatest(1, i - n - 1) + 1)) s from ra join ph using (g) join po using (w)),
ok as (select distinct r, g from st join ph using (g) join dn using (r) where list_contains(ts, ws[s]) and list_has_all(ws[s:s + n + 1], ts)),
near as (select r, count(distinct o) n_near from (select r, unnest(owners) o from ok join ph using (g)) group by 1)
select d.doc_id, cast(len(ws) as bigint) n_words, coalesce(n_hit, 0) n_hit, coalesce(n_items, 0) n_items, sha256(coalesce(s, '')) items_sha256, coalesce(n_hit, 0) > 0 contaminated, coalesce(n_near, 0) n_near
from dn d left join words using (doc_id) left join items using (doc_id) left join near using (r)""",
}
