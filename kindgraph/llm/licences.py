"""Licence scans by Dice coefficient over word bigrams (operator 6).

A unit of text (the whole text, each of its lines, and each run of lines) is lower-cased, and whatever is no letter or digit
separates its words. A run is as many lines, one after another, as have half of their bigrams in templates, or are one word of them; lines without words
neither end a run nor belong to it. So a notice that is wrapped, or a licence of several paragraphs, is one unit wherever in a text it stands. Its set of word bigrams A and a template's set B agree by 2 |A n B| / (|A| + |B|). A
coefficient of t needs |A| between |B| t / (2 - t) and |B| (2 - t) / t, so a template is a candidate only
within these bounds; and a unit needs at least the smallest overlap that any candidate could do with among bigrams of any template.
Only then are sets compared. Whatever is compared lies in one row, so nothing is shuffled or joined, and a
document's work grows with its length.

Templates are a parameter of bounded size. Null and empty texts, and units of fewer than two words, match nothing; of equal
coefficients the template first by name wins. Repeated rows and other columns pass through.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read_table

#: Texts and notices of public licences.
TEMPLATES = {
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "Apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "BSD-2-Clause-notice": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.",
    "CC-BY-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-NC-4.0-line": "Licensed under CC BY-NC 4.0.",
    "CC0-1.0-line": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "GPL-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>.",
    "GPL-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "MIT-line": "Released under the MIT License.",
    "Unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE. For more information, please refer to <https://unlicense.org>",
    "Unlicense-notice": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "Zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
}
#: What separates words.
NO_WORD = r"[^\p{L}\p{N}]+"


def template_bigrams(text: str) -> list[str]:
    words = re.findall(r"[^\W_]+", text.lower())
    return sorted({f"{a} {b}" for a, b in zip(words, words[1:])})


def words_of(unit):
    return F.filter(F.split(F.lower(unit), NO_WORD), lambda w: w != "")


def bigrams(words):
    """The word bigrams of an array column; a pair with a null is none."""
    return F.array_compact(F.zip_with(words, F.slice(words, 2, 1 << 30), lambda a, b: F.concat(a, F.lit(" "), b)))


def scanned(docs: DataFrame, templates: dict[str, str] | None = None, least: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, matches) of all documents: matches is an array of (unit, licence, dice) with unit 0 for the whole text, 1, 2, ... for lines, and numbers after those of lines for runs of two lines or more, best template of each unit that reaches `least`."""
    sets = {k: template_bigrams(v) for k, v in sorted((TEMPLATES if templates is None else templates).items())}
    if sum(map(len, sets.values())) > 200_000:
        raise ValueError("templates are a parameter of bounded size")
    low, high = least / (2 - least), (2 - least) / least
    vocabulary = sorted({b for x in sets.values() for b in x})
    # the least overlap of any match: |A| >= |B| low, so |A n B| >= |B| least (1 + low) / 2
    need = min((len(x) * least * (1 + low) / 2 for x in sets.values()), default=0)
    most = max(map(len, sets.values()), default=0) * high
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    common = sorted({w for b in vocabulary for w in b.split(" ")})

    def own(words):
        """A unit's bigrams that some template has; most words are in no template, so few pairs are made."""
        if not vocabulary:
            return F.array().cast("array<string>")
        return F.array_distinct(F.filter(bigrams(F.transform(words, lambda w: F.when(w.isin(common), w))), lambda b: b.isin(vocabulary)))

    def best(own, size):
        """own: a unit's bigrams that some template has; size: number of all its bigrams."""
        scored = [
            F.when((size >= len(x) * low - 1e-9) & (size <= len(x) * high + 1e-9), F.struct((F.lit(2.0) * F.size(F.array_intersect(own, F.array(*map(F.lit, x)))) / (size + len(x))).alias("dice"), F.lit(k).alias("licence")))
            for k, x in sets.items()
            if x
        ]
        if not scored:
            return F.lit(None).cast("struct<dice:double,licence:string>")
        found = F.filter(F.array(*scored), lambda s: s.isNotNull() & (s["dice"] >= least))
        return F.reduce(found, F.lit(None).cast("struct<dice:double,licence:string>"), lambda acc, s: F.when(acc.isNull() | (s["dice"] > acc["dice"]), s).otherwise(acc))

    def touched(s):
        """Whether a line with words belongs to a run."""
        hits, n = F.size(s["own"]), F.size(s["words"])
        one = F.get(s["words"], F.lit(0)).isin(common) if common else F.lit(False)
        return ((hits >= 1) & (2 * hits >= n - 1)) | ((n == 1) & one)

    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.transform(F.split(text, "\n"), words_of).alias("lines"))
    rows = rows.select("doc_id", F.transform("lines", lambda u, i: F.struct((i + 1).alias("unit"), u.alias("words"), own(u).alias("own"))).alias("lines"))
    full = rows.select("doc_id", "lines", F.filter("lines", lambda s: F.size(s["words"]) > 0).alias("full"))
    full = full.select("doc_id", "lines", "full", F.transform("full", touched).alias("on"))
    edge = lambda step: F.array_compact(F.transform("on", lambda f, i: F.when(f & ~F.coalesce(F.get("on", i + step), F.lit(False)), i)))
    full = full.select("doc_id", "lines", "full", F.zip_with(edge(-1), edge(1), lambda x, y: F.struct(x.alias("x"), y.alias("y"))).alias("runs"))
    full = full.select("doc_id", "lines", F.transform(F.filter("runs", lambda r: r["y"] > r["x"]), lambda r: F.flatten(F.transform(F.slice("full", r["x"] + 1, r["y"] - r["x"] + 1), lambda s: s["words"]))).alias("runs"))
    more = F.transform("runs", lambda u, i: F.struct((F.size("lines") + 1 + i).alias("unit"), u.alias("words"), own(u).alias("own")))
    whole = F.flatten(F.transform("lines", lambda s: s["words"]))
    rows = full.select("doc_id", "lines", whole.alias("whole"), more.alias("runs"))
    units = F.concat(F.array(F.struct(F.lit(0).alias("unit"), F.col("whole").alias("words"), own(F.col("whole")).alias("own"))), F.col("lines"), F.col("runs"))
    few = F.filter(units, lambda s: F.size(s["own"]) >= need)
    rows = rows.select("doc_id", F.transform(few, lambda s: F.struct(s["unit"].alias("unit"), s["own"].alias("own"), F.size(F.array_distinct(bigrams(s["words"]))).alias("size"))).alias("units"))
    rows = rows.select("doc_id", F.filter("units", lambda s: s["size"] <= most).alias("units"))
    # the few units left are compared with their candidates
    rows = rows.select("doc_id", F.transform("units", lambda s: F.struct(s["unit"].alias("unit"), best(s["own"], s["size"]).alias("b"))).alias("units"))
    return rows.select("doc_id", F.transform(F.filter("units", lambda s: s["b"].isNotNull()), lambda s: F.struct(s["unit"].alias("unit"), s["b"]["licence"].alias("licence"), s["b"]["dice"].alias("dice"))).alias("matches"))


def best(rows: DataFrame) -> DataFrame:
    """(doc_id, licence, dice, n_units): the best match of scanned's rows, the first by name of equals, and how many units match."""
    top = F.reduce("matches", F.lit(None).cast("struct<unit:int,licence:string,dice:double>"), lambda acc, m: F.when(acc.isNull() | (m["dice"] > acc["dice"]) | ((m["dice"] == acc["dice"]) & (m["licence"] < acc["licence"])), m).otherwise(acc))
    return rows.select("doc_id", top.alias("top"), F.size("matches").alias("n_units")).select("doc_id", F.col("top.licence").alias("licence"), F.round("top.dice", 9).alias("dice"), "n_units")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return best(scanned(read_table(spark, sf_dir, "documents")))


def sql(least: float = 0.8) -> str:
    """The same for DuckDB: every unit against every template."""
    quoted = ", ".join("('" + k.replace("'", "''") + "', '" + v.replace("'", "''") + "')" for k, v in sorted(TEMPLATES.items()))
    grams = r"list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]))"
    words = r"list_filter(string_split_regex(lower({0}), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '')"
    return f"""
WITH t AS (SELECT licence, {grams} AS g, w FROM (SELECT licence, {words.format('body')} AS w FROM (VALUES {quoted}) v(licence, body))),
vg AS (SELECT DISTINCT unnest(g) AS gram FROM t), vw AS (SELECT DISTINCT unnest(w) AS word FROM t WHERE len(w) > 1),
l AS (SELECT doc_id, unit, {words.format('x')} AS w FROM (
    SELECT doc_id, unnest(l) AS x, generate_subscripts(l, 1) AS unit FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents))),
h AS (SELECT doc_id, unit, count(*) AS hits FROM (SELECT doc_id, unit, unnest({grams}) AS gram FROM l) x SEMI JOIN vg ON x.gram = vg.gram GROUP BY 1, 2),
o AS (SELECT l.doc_id, l.unit, w, row_number() OVER (PARTITION BY l.doc_id ORDER BY l.unit) AS k, coalesce(hits, 0) >= 1 AND 2 * hits >= len(w) - 1 OR len(w) = 1 AND w[1] IN (SELECT word FROM vw) AS touched
  FROM l LEFT JOIN h ON l.doc_id = h.doc_id AND l.unit = h.unit WHERE len(w) > 0),
r AS (SELECT doc_id, -min(unit) AS unit, flatten(list(w ORDER BY k)) AS w FROM (SELECT *, k - row_number() OVER (PARTITION BY doc_id ORDER BY k) AS run FROM o WHERE touched) GROUP BY doc_id, run HAVING count(*) > 1),
u AS (SELECT doc_id, unit, {grams} AS g FROM (SELECT doc_id, unit, w FROM l UNION ALL SELECT * FROM r UNION ALL SELECT doc_id, 0, {words.format("coalesce(text, '')")} FROM documents)),
c AS (SELECT doc_id, unit, licence, 2.0::DOUBLE * len(list_intersect(u.g, t.g)) / (len(u.g) + len(t.g)) AS dice FROM u JOIN t ON len(u.g) <= 2 * len(t.g) AND len(t.g) <= 2 * len(u.g)),
b AS (SELECT *, row_number() OVER (PARTITION BY doc_id, unit ORDER BY dice DESC, licence) AS k FROM c WHERE dice >= {least}),
m AS (SELECT doc_id, count(*) AS n, min(struct_pack(d := -dice, l := licence)) AS top FROM b WHERE k = 1 GROUP BY 1)
SELECT d.doc_id, m.top.l AS licence, round(-m.top.d, 9) AS dice, CAST(coalesce(m.n, 0) AS INTEGER) AS n_units FROM documents d LEFT JOIN m USING (doc_id)
"""
