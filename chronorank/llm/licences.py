"""Licence scan in DataFrame functions only: Dice coefficient over word bigrams against licence templates.

A unit (a line, or the whole text) is normalised to lower-case words and compared with every template whose size lets
the coefficient reach the threshold: with b bigrams in the template, a unit needs between t/(2-t)*b and (2-t)/t*b.
Units outside all these bounds are dropped before their bigrams are built. Templates are a literal of fixed size,
so nothing is broadcast.

A licence that is wrapped over lines inside a longer text is found in blocks of lines. A text can hold a template only
if some of its bigrams are there: words that touch more bigrams than may be missing serve as a sign, and texts without
any of them are passed over. In the others blocks of at least two lines with words are compared whose first and last line
share a word with the template and whose number of words is within the bounds; lines without words don't count.
The best block of a text and template is reported; ties go to the first and shortest. Only those rows are shuffled.

Null and empty texts match nothing; texts and rows that repeat match each; empty tables give no rows; a very long text's
blocks follow its number of lines, since a block's length is bounded by the template.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

THRESHOLD = 0.8

#: Notices and short licences in their public wording.
TEMPLATES = {
    "Apache-2.0 notice": "Licensed under the Apache License, Version 2.0.",
    "MIT notice": "Released under the MIT License.",
    "GPL-3.0 notice": "This work is licensed under the GNU General Public License, version 3.",
    "BSD-3-Clause notice": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "CC-BY-4.0 notice": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-SA-4.0 notice": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "MPL-2.0 notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "Apache-2.0 header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
}


def normal_words(text: str) -> list[str]:
    return re.sub("[^a-z0-9]+", " ", re.sub("[A-Z]", lambda m: m[0].lower(), text)).split()


def bigrams(words: list[str]) -> list[str]:
    return sorted({f"{a} {b}" for a, b in zip(words, words[1:], strict=False)})


def signs(words: list[str], threshold: float) -> list[str]:
    """Words, rarest within the template first, that touch more of its bigrams than a match may lack."""
    pairs = set(zip(words, words[1:], strict=False))
    low = threshold / (2 - threshold)
    spare = len(pairs) * (1 - threshold * (1 + low) / 2)
    out, touched = [], set()
    for w in sorted(set(words), key=lambda w: (words.count(w) + 100 * (len(w) < 4), -len(w), w)):
        if len(touched) > spare:
            break
        out.append(w)
        touched |= {p for p in pairs if w in p}
    return out


def block_bounds(bigrams_: int, threshold: float) -> tuple[int, int]:
    """Least and greatest number of words of a block."""
    low = threshold / (2 - threshold)
    return int(low * bigrams_) + 1, int(bigrams_ / low) + 2


def blocks(docs: DataFrame, threshold: float = THRESHOLD, templates: dict[str, str] = TEMPLATES, *, id_col="doc_id", text_col="text") -> DataFrame:
    """Rows (doc_id, unit, last, licence, dice): the best block of lines, from line ``unit`` to ``last``, of a text and template."""
    quote = lambda x: "'" + x.replace("'", "\\'") + "'"
    listed = lambda xs: f"array({', '.join(map(quote, xs))})"
    made = []
    for k, t in templates.items():
        ws = normal_words(t)
        bi = bigrams(ws)
        if bi:
            lo, hi = block_bounds(len(bi), threshold)
            made.append(f"struct({quote(k)} as licence, {listed(bi)} as bi, {listed(sorted(set(ws)))} as ws, {listed(signs(ws, threshold))} as signs, {lo} as lo, {hi} as hi)")
    spaced = lambda x: f"split(trim(regexp_replace(lower({x}), '[^a-z0-9]+', ' ')), ' ')"
    here = F.monotonically_increasing_id()
    text = F.col(text_col).cast("string")
    rows = docs.select(F.col(id_col).alias("doc_id"), text.alias("_text")).where("_text is not null and instr(_text, '\\n') > 0")
    whole = rows.select("doc_id", "_text", F.expr(spaced("_text")).alias("all"), here.alias("row"))
    marked = whole.select("doc_id", "_text", "row", F.expr(f"filter(array({', '.join(made)}), t -> arrays_overlap(t.signs, all))").alias("ts")).where("row >= 0 and size(ts) > 0")
    lined = F.expr(f"filter(transform(split(_text, '\\n'), (x, i) -> struct(i, filter({spaced('x')}, w -> w <> '') as ws)), l -> size(l.ws) > 0)")
    cut = marked.select("doc_id", "row", "ts", lined.alias("ls")).where("size(ls) > 1").select("doc_id", "row", "ls", F.explode("ts").alias("t"))
    begun = cut.select("doc_id", "row", "t", "ls", F.explode(F.expr("filter(sequence(1, size(ls) - 1), i -> arrays_overlap(ls[i - 1].ws, t.ws))")).alias("i"))
    begun = begun.select("doc_id", "row", "t", F.expr("slice(ls, i, t.hi)").alias("ls"))
    # Words up to each line of the slice: lines have a word each, so a block has at most t.hi lines.
    counted = begun.withColumn("upto", F.expr("aggregate(ls, array(0), (a, l) -> concat(a, array(element_at(a, -1) + size(l.ws))))"))
    ended = counted.select("doc_id", "row", "t", "ls", F.explode(F.expr("filter(sequence(2, greatest(2, size(ls))), k -> k <= size(ls) and upto[k] between t.lo and t.hi and arrays_overlap(ls[k - 1].ws, t.ws))")).alias("k"))
    words = ended.select("doc_id", "row", "t", F.expr("ls[0].i as first"), F.expr("ls[k - 1].i as last"), F.expr("flatten(transform(slice(ls, 1, k), l -> l.ws)) as ws"))
    paired = words.select("doc_id", "row", "t", "first", "last", F.expr("array_distinct(transform(slice(ws, 1, size(ws) - 1), (w, i) -> concat(w, ' ', ws[i + 1])))").alias("b"))
    scored = paired.select("doc_id", "row", F.col("t.licence").alias("licence"), "first", "last", F.expr("2.0D * size(array_intersect(b, t.bi)) / (size(b) + size(t.bi))").alias("dice"))
    best = scored.where(f"dice >= {threshold}").groupBy("row", "doc_id", "licence").agg(F.expr("max(struct(dice, -first, -last)) as b"))
    return best.select("doc_id", F.expr("-b.col2 as unit"), F.expr("-b.col3 as last"), "licence", "b.dice")


def scan(docs: DataFrame, threshold: float = THRESHOLD, templates: dict[str, str] = TEMPLATES, *, id_col="doc_id", text_col="text") -> DataFrame:
    """Rows (doc_id, unit, licence, dice): unit is a line's number from 0, or -1 for the whole text."""
    ready = {k: bigrams(normal_words(t)) for k, t in templates.items()}
    ready = {k: b for k, b in ready.items() if b}
    low = threshold / (2 - threshold)
    # A unit of w words has at most w - 1 different bigrams; repeats can only make it smaller, so words bound it below.
    least = min(low * len(b) for b in ready.values()) + 1
    bounds = " or ".join(f"size(bi) between {low * len(b)} and {len(b) / low}" for b in ready.values())
    text = F.col(text_col).cast("string")
    rows = docs.select(F.col(id_col).alias("doc_id"), text.alias("_text")).where("_text is not null")
    parts = F.expr("concat(array(struct(-1 as unit, _text as t)), transform(split(_text, '\\n'), (x, i) -> struct(i as unit, x as t)))")
    cut = rows.select("doc_id", F.explode(parts).alias("p")).select("doc_id", "p.unit", "p.t")
    spaced = "regexp_replace(lower(t), '[^a-z0-9]+', ' ')"
    # The row number keeps the filters above the arrays they test; pushed below, they would build them once per use.
    here = F.monotonically_increasing_id()
    words = cut.select("doc_id", "unit", F.expr(f"split(trim({spaced}), ' ')").alias("ws"), here.alias("at")).where(f"at >= 0 and size(ws) >= {least}")
    pairs = "array_distinct(transform(slice(ws, 1, size(ws) - 1), (w, i) -> concat(w, ' ', ws[i + 1])))"
    paired = words.select("doc_id", "unit", F.expr(pairs).alias("bi"), here.alias("at")).where(f"at >= 0 and ({bounds})")
    scores = F.array(
        *[
            F.when(
                F.expr(f"size(bi) between {low * len(b)} and {len(b) / low}"),
                F.struct(F.lit(k).alias("licence"), (2.0 * F.size(F.array_intersect("bi", F.array(*map(F.lit, b)))) / (F.size("bi") + len(b))).alias("dice")),
            )
            for k, b in ready.items()
        ]
    )
    found = paired.select("doc_id", "unit", F.explode(scores).alias("s")).select("doc_id", "unit", "s.licence", "s.dice")
    return found.where(f"dice >= {threshold}")
