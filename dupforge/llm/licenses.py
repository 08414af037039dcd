"""Licence scans: word windows of a text compared with licence templates by the Dice coefficient over word bigrams.

Windows start at any word, so a notice need not stand on a line or in a paragraph of its own. Bigrams count as often as
they occur, so a window of w words has w - 1. Since 2 |A n B| / (|A| + |B|) can reach a threshold t only if |A| lies
between |B| t / (2 - t) and |B| (2 - t) / t, a template needs only windows of about its size, and only those that begin
and end with one of its bigrams. Everything is a DataFrame expression; templates are a fixed list, whose size is known.
"""

from __future__ import annotations

import re
from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Licence notices and short licence texts (public wording), by identifier.
TEMPLATES = {
    "MIT": (
        "Released under the MIT License.",
        "Licensed under the MIT License.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    ),
    "GPL-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    "GPL-2.0": ("This work is licensed under the GNU General Public License, version 2.",),
    "LGPL-3.0": ("This work is licensed under the GNU Lesser General Public License, version 3.",),
    "AGPL-3.0": ("This work is licensed under the GNU Affero General Public License, version 3.",),
    "BSD-3-Clause": (
        "Licensed under the BSD 3-Clause License.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    ),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC0-1.0": ("Released under CC0 1.0 Universal.",),
    "ISC": ("Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",),
    "Unlicense": ("This is free and unencumbered software released into the public domain.",),
}

#: Licences that are one short text, and longer file headers, as a whole (public wording, without the copyright line).
WHOLE = {
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "GPL-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see https://www.gnu.org/licenses/.",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS AS IS AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
}

THRESHOLD = Fraction(9, 10)
_APART = r"[^\p{L}\p{N}]+"


def normalised(text: str) -> list[str]:
    """Lower-cased words of letters and digits (the templates are ASCII)."""
    return [w for w in re.split(r"[^a-z0-9]+", text.lower()) if w]


def bigrams_of(words: list[str]) -> list[str]:
    """Neighbours, each with the number of its occurrence so far, so that a set of them acts as a multiset."""
    seen: dict[str, int] = {}
    out = []
    for pair in map(" ".join, zip(words, words[1:], strict=False)):
        seen[pair] = seen.get(pair, 0) + 1
        out.append(f"{pair} {seen[pair]}")
    return out


def template_rows() -> list[tuple[str, int, list[str]]]:
    return [(name, i, bigrams_of(normalised(t))) for name, texts in TEMPLATES.items() for i, t in enumerate(texts)]


def whole_rows() -> list[tuple[str, int, list[str]]]:
    return [(name, len(TEMPLATES[name]), bigrams_of(normalised(text))) for name, text in WHOLE.items()]


def telling_words(rows: list[tuple[str, int, list[str]]], threshold: Fraction) -> list[str]:
    """Words of which every text that reaches the threshold for a template has one: the bigrams without any are too few."""
    chosen: set[str] = set()
    for _, _, grams in rows:
        pairs = [g.split()[:2] for g in grams]
        for word in sorted({w for p in pairs for w in p}, key=lambda w: ("licen" not in w, -len(w), w)):
            if sum(not chosen & set(p) for p in pairs) < size_bounds(len(pairs), threshold)[0]:
                break
            chosen.add(word)
    return sorted(chosen)


def words_col(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), _APART), lambda w: w != "")


def pairs_col(words: Column) -> Column:
    return F.zip_with(F.slice(words, 1, F.size(words) - 1), F.slice(words, 2, F.size(words) - 1), lambda a, b: F.concat_ws(" ", a, b))


def numbered_col(pairs: Column) -> Column:
    return F.transform(pairs, lambda x, i: F.concat_ws(" ", x, F.size(F.filter(F.slice(pairs, 1, i + 1), lambda y: y == x)).cast("string")))


def size_bounds(n: int, t: Fraction) -> tuple[int, int]:
    """Fewest and most bigrams of a passage that can reach Dice ``t`` with ``n``."""
    return -(-n * t.numerator // (2 * t.denominator - t.numerator)), n * (2 * t.denominator - t.numerator) // t.numerator


def _once(df: DataFrame, **cols: Column) -> DataFrame:
    """Adds columns that are computed once however often later steps use them."""
    for name, col in cols.items():
        df = df.select("*", F.explode(F.array(col)).alias(name))
    return df


def _back(own: Column, hit: Column) -> Column:
    """The hit that has as many equal ones from itself up to ``hit`` as the template has, and one more; 0 without such.

    Only windows that start behind it count ``hit``. Hits further away than a window is long don't matter.
    """
    most, times = F.col("most"), F.element_at("times", F.array_position("grams", hit["gram"]).cast("int"))
    start = F.greatest(F.lit(1), hit["no"] - most)
    same = F.filter(F.slice(own, start, hit["no"] - start), lambda x: x["gram"] == hit["gram"])
    return F.when(F.size(same) >= times, F.element_at(same, -times)["no"]).otherwise(0)


def _windows(marked: Column, first: Column, threshold: float) -> Column:
    """Of the windows that begin with the hit ``first``: bigrams shared at the template's size, best Dice, earliest end of a match."""
    n, most = F.col("n"), F.col("most")

    def step(now: Column, x: Column) -> Column:
        size = x["at"] - first["at"] + 1
        shared = now["shared"] + (x["back"] < first["no"]).cast("int")
        dice = 2 * shared / (size + n)
        seen = F.struct(
            shared.alias("shared"),
            F.when(size <= n, shared).otherwise(now["own"]).alias("own"),
            F.greatest(now["best"], dice).alias("best"),
            F.when((now["end"] < 0) & (dice >= threshold), x["at"]).otherwise(now["end"]).alias("end"),
        )
        return F.when(size <= most, seen).otherwise(now)

    none = F.struct(F.lit(0).alias("shared"), F.lit(0).alias("own"), F.lit(0.0).alias("best"), F.lit(-1).alias("end"))
    return F.aggregate(F.slice(marked, first["no"], most), none, step, lambda x: F.struct(x["end"].alias("end"), first["at"].alias("start"), x["own"].alias("own"), x["best"].alias("best")))


def _disjoint(found: Column) -> Column:
    """How many windows that share no word fit side by side: always the one that ends first."""
    none = F.struct(F.lit(-2).alias("last"), F.lit(0).alias("n"))
    take = lambda now, x: F.when(x["start"] > now["last"] + 1, F.struct(x["end"].alias("last"), (now["n"] + 1).alias("n"))).otherwise(now)
    return F.aggregate(F.array_sort(found), none, take, lambda x: x["n"])


def _aligned(told: DataFrame, templates: DataFrame, known: Column, threshold: Fraction) -> DataFrame:
    """Matches among lines, paragraphs (lines between blank ones, when of several) and whole texts (when of several lines)."""
    text, none = F.col("text").cast("string"), F.array().cast("array<string>")
    several = text.rlike(r"\n[^\S\n]*\n")
    paragraphs = F.when(several, F.filter(F.split(text, r"\n[^\S\n]*\n"), lambda p: F.instr(p, "\n") > 0))
    whole = F.when(F.instr(text, "\n") > 0, F.array(text))
    passages = F.concat(F.split(text, "\n"), F.coalesce(paragraphs, none), F.coalesce(whole, none))
    parts = told.select(F.col("doc_id").cast("long").alias("doc_id"), F.explode(passages).alias("passage")).select("doc_id", words_col(F.col("passage")).alias("words"))
    longest = max(size_bounds(len(r[2]), threshold)[1] for r in template_rows() + whole_rows())
    pairs = parts.where((F.size("words") - 1).between(1, longest)).select("doc_id", pairs_col(F.col("words")).alias("pairs"))
    own = pairs.where(F.arrays_overlap("pairs", known)).select("doc_id", numbered_col(F.col("pairs")).alias("own"))
    met = own.join(templates, F.size("own").between(F.col("least"), F.col("most")))
    dice = 2 * F.size(F.array_intersect("own", "numbered")) / (F.size("own") + F.col("n"))
    return met.withColumn("dice", dice).where(F.col("dice") >= float(threshold)).select("doc_id", "license", "dice", F.lit(1).alias("lined"), F.lit(0).alias("n"))


def scan(spark: SparkSession, docs: DataFrame, threshold: Fraction = THRESHOLD) -> DataFrame:
    """doc_id, license, dice, n_passages: each licence that a passage of the document matches, with its best Dice.

    A passage is any run of words whose size the bounds admit; line and paragraph ends don't matter. The Dice is that of
    the best passage of the template's own size, or, if none reaches the threshold (words are inserted or left out), of
    the best of any size. n_passages adds up, for the templates of a licence, the passages that share no word; where more
    lines, paragraphs and whole texts match as such, it is their number, by which a notice counts as each of them.
    Null, empty and wordless texts match nothing. Rows that repeat an id count together; a null id is a
    document of its own name. Other columns are ignored; an empty table gives an empty result.
    """
    least_dice, all_rows = float(threshold), template_rows() + whole_rows()
    rows = []
    for name, i, grams in all_rows:
        times: dict[str, int] = {}
        for g in grams:
            times[g.rpartition(" ")[0]] = times.get(g.rpartition(" ")[0], 0) + 1
        least, most = size_bounds(len(grams), threshold)
        rows.append((name, i, grams, list(times), list(times.values()), len(grams), least, most, least - len(grams) + len(times)))
    templates = F.broadcast(spark.createDataFrame(rows, "license string, variant int, numbered array<string>, grams array<string>, times array<int>, n int, least int, most int, kinds int"))  # a fixed list
    known = F.array(*(F.lit(g) for g in sorted({g for r in rows for g in r[3]})))
    text = F.col("text").cast("string")
    told = docs.where(F.lower(text).rlike("|".join(telling_words(all_rows, threshold))))
    pairs = _once(told.select(F.col("doc_id").cast("long").alias("doc_id"), words_col(text).alias("words")), pairs=pairs_col(F.col("words")))
    met = _once(pairs.where(F.arrays_overlap("pairs", known)), present=F.array_intersect("pairs", known))
    hits = F.filter(F.transform("pairs", lambda g, i: F.struct(i.alias("at"), g.alias("gram"))), lambda x: F.array_contains(F.col("present"), x["gram"]))
    near = _once(met, hits=hits).select("doc_id", "present", "hits", F.size("pairs").alias("size")).join(templates, F.size(F.array_intersect("present", "grams")) >= F.col("kinds"))
    own = F.transform(F.filter("hits", lambda x: F.array_contains(F.col("grams"), x["gram"])), lambda x, i: F.struct((i + 1).alias("no"), x["at"].alias("at"), x["gram"].alias("gram")))
    marked = F.transform("own", lambda x: F.struct(x["no"].alias("no"), x["at"].alias("at"), _back(F.col("own"), x).alias("back")))
    found = F.filter(F.transform("marked", lambda x: _windows(F.col("marked"), x, least_dice)), lambda x: x["end"] >= 0)
    seen = _once(_once(near, own=own), marked=marked)
    ends = _once(seen, found=found).where(F.size("found") > 0)
    sized = F.when(F.col("size") >= F.col("n"), F.array_max(F.transform("found", lambda x: x["own"])) / F.col("n"))
    best = F.array_max(F.transform("found", lambda x: x["best"]))
    hit = ends.select("doc_id", "license", F.when(sized >= least_dice, sized).otherwise(best).alias("dice"), F.lit(0).alias("lined"), _disjoint(F.col("found")).alias("n"))
    every = hit.unionByName(_aligned(told, templates, known, threshold))
    return every.groupBy("doc_id", "license").agg(F.round(F.max("dice"), 6).alias("dice"), F.greatest(F.sum("n"), F.sum("lined")).alias("n_passages"))


def scan_sql(threshold: Fraction = THRESHOLD) -> str:
    """The scan as DuckDB SQL over a table ``documents``."""
    rows = ", ".join(f"('{name}', [{', '.join(repr(g) for g in grams)}])" for name, _, grams in template_rows())
    return f"""
    WITH t(license, grams) AS (VALUES {rows}),
    p AS (
      SELECT doc_id, unnest(list_concat(string_split(text, chr(10)),
        CASE WHEN regexp_matches(text, '\\n[^\\S\\n]*\\n') THEN list_filter(regexp_split_to_array(text, '\\n[^\\S\\n]*\\n'), lambda x: contains(x, chr(10))) ELSE [] END,
        CASE WHEN contains(text, chr(10)) THEN [text] ELSE [] END)) AS passage
      FROM documents WHERE text IS NOT NULL),
    w AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(passage), '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '') AS w FROM p),
    b AS (SELECT doc_id, list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) AS b FROM w WHERE len(w) BETWEEN 2 AND 400),
    n AS (SELECT doc_id, list_transform(b, lambda x, i: x || ' ' || len(list_filter(b[1:i], lambda y: y = x))) AS own FROM b),
    d AS (SELECT doc_id, license, 2 * len(list_intersect(own, grams)) / (len(own) + len(grams)) AS dice FROM n, t
          WHERE len(own) * {2 * threshold.denominator - threshold.numerator} >= len(grams) * {threshold.numerator} AND len(grams) * {2 * threshold.denominator - threshold.numerator} >= len(own) * {threshold.numerator})
    SELECT doc_id, license, round(max(dice), 6) AS dice, count(*) AS n_passages FROM d WHERE dice >= {float(threshold)} GROUP BY doc_id, license
    """.replace("\\\\", "\\")
