"""Licence scan: Dice coefficient over word bigrams against licence templates.

A text is lower-cased (A-Z) and everything but letters and digits of ASCII becomes a gap.  Its
units are its lines, the whole text, and windows of words: as wide as a template, beginning at
every eighth part of its width and at the last place, for templates that no line and not the
whole text matched (a notice wrapped over lines above other text).  Of a template's windows the
best counts, of equal ones the first.

Two size bounds prune.  With t the least coefficient, the numbers of distinct bigrams may differ
by a factor of (2 - t) / t at most; and a unit within t of a template holds t / (2 - t) of the
template's bigrams at least, so a template of which the whole text holds fewer matches none of
its units.  Most texts keep no template and none of their units is read.  DataFrame functions
only; the templates are a fixed handful of literals, so nothing is joined or shuffled.

Defined results: a null or empty text has no units and matches nothing; ties go to the
template named first in the alphabet; repeated lines match once each; a null id stays null;
an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWER, UPPER, null_safe_text

LEAST_DICE = 0.75

#: Notices and short licence texts as published by their stewards.
TEMPLATES = {
    "apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-notice": (
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in "
        "compliance with the License. You may obtain a copy of the License at "
        "http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, "
        "software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR "
        "CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing "
        "permissions and limitations under the License."
    ),
    "bsd-3-clause-line": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "bsd-2-clause-text": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that "
        "the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, "
        "this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the "
        "above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other "
        "materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "
        "\"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF "
        "MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR "
        "CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES "
        "(INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR "
        "BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, "
        "OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED "
        "OF THE POSSIBILITY OF SUCH DAMAGE."
    ),
    "cc-by-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-nc-4.0-line": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0-line": "Licensed under CC BY-SA 4.0.",
    "gpl-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0-notice": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General "
        "Public License as published by the Free Software Foundation, either version 3 of the License, or (at your "
        "option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY "
        "WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the "
        "GNU General Public License for more details."
    ),
    "isc-text": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is "
        "hereby granted, provided that the above copyright notice and this permission notice appear in all copies. "
        "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE "
        "INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR "
        "ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF "
        "USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF "
        "OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
    ),
    "mit-line": "Released under the MIT License.",
    "mit-text": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated "
        "documentation files (the \"Software\"), to deal in the Software without restriction, including without "
        "limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of "
        "the Software, and to permit persons to whom the Software is furnished to do so, subject to the following "
        "conditions: The above copyright notice and this permission notice shall be included in all copies or "
        "substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, "
        "EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR "
        "PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, "
        "DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN "
        "CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
    ),
    "mpl-2.0-notice": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was "
        "not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/."
    ),
}


def normal_words(text: str) -> list[str]:
    low = text.translate(str.maketrans(UPPER, LOWER))
    return "".join(c if c.isascii() and c.isalnum() else " " for c in low).split()


def bigrams(words: list[str]) -> list[str]:
    return sorted({f"{a} {b}" for a, b in zip(words, words[1:])})


_KNOWN = "array<struct<i:int,g:array<string>,width:int,few:int>>"


def _bigrams_of(words: Column) -> Column:
    pairs = F.zip_with(
        F.slice(words, F.lit(1), F.greatest(F.size(words) - 1, F.lit(0))),
        F.slice(words, F.lit(2), F.greatest(F.size(words) - 1, F.lit(0))),
        lambda a, b: F.concat_ws(" ", a, b),
    )
    return F.array_distinct(pairs)


def _unit_bigrams(unit: Column) -> Column:
    return _bigrams_of(F.split(unit, " "))


def _once(df: DataFrame, name: str, value: Column) -> DataFrame:
    """`df` with a column that is worked out once per row, however often it is used later."""
    return df.select("doc_id", F.explode(F.array(value)).alias(name))


def _gaps_out(low: Column) -> Column:
    return F.trim(F.regexp_replace(low, "[^a-z0-9]+", " "))


def matches(
    docs: DataFrame, templates: dict[str, str] = TEMPLATES, least: float = LEAST_DICE,
    id_col: str = "doc_id", text_col: str = "text",
) -> DataFrame:
    """(doc_id, m): m holds (unit, template, dice) of each unit whose best template reaches `least`.

    `unit` is the line's number from 1, 0 for the whole text, and for a window less the number of
    its first word.
    """
    names, words_of = sorted(templates), [normal_words(templates[n]) for n in sorted(templates)]
    grams = [bigrams(w) for w in words_of]
    room = (2 - least) / least
    known = [
        F.struct(F.lit(-i).alias("i"), F.array(*map(F.lit, g)).alias("g"), F.lit(len(w)).alias("width"), F.lit(math.ceil(len(g) / room - 1e-9)).alias("few"))
        for i, (w, g) in enumerate(zip(words_of, grams))
    ]
    every = F.array(*map(F.lit, sorted({x for g in grams for x in g})))
    low = F.translate(null_safe_text(text_col), UPPER, LOWER)
    out = docs.select(F.col(id_col).cast("long").alias("doc_id"), low.alias("low"))
    out = out.select("doc_id", F.explode(F.array(F.struct("low", _gaps_out(F.col("low")).alias("flat")))).alias("t"))
    own = _unit_bigrams(F.col("t.flat"))
    out = out.select("doc_id", "t", F.explode(F.array(F.struct(own.alias("all"), F.array_intersect(own, every).alias("hits")))).alias("g"))
    asked = F.filter(F.array(*known), lambda t: F.size(F.array_intersect(F.col("g.hits"), t["g"])) >= t["few"])
    asked = F.when(F.size("g.hits") >= min(math.ceil(len(g) / room - 1e-9) for g in grams), asked).otherwise(F.array().cast(_KNOWN))
    out = out.select("doc_id", "t", "g", F.explode(F.array(asked)).alias("asked"))
    some = F.size("asked") > 0

    def coefficient(mine: Column, t: Column) -> Column:
        n, its = F.size(mine), F.size(t["g"])
        fits = (n * F.lit(room) >= its) & (n <= its * F.lit(room))
        return F.when(fits, 2.0 * F.size(F.array_intersect(mine, t["g"])) / (n + its)).otherwise(F.lit(0.0))

    def top(mine: Column) -> Column:
        return F.array_max(F.transform("asked", lambda t: F.struct(coefficient(mine, t).alias("dice"), t["i"].alias("i"))))

    lines = F.transform(
        F.split("t.low", "\n"), lambda x, i: F.struct((i + 1).alias("unit"), top(_unit_bigrams(_gaps_out(x))).alias("top"))
    )
    whole = F.array(F.struct(F.lit(0).alias("unit"), top(F.col("g.all")).alias("top")))
    units = F.filter(F.concat(whole, lines), lambda m: m["top"]["dice"] >= F.lit(least))
    none = F.array().cast("array<struct<unit:int,top:struct<dice:double,i:int>>>")
    out = out.select("doc_id", "t", "asked", F.explode(F.array(F.when(some, units).otherwise(none))).alias("units"))
    missed = F.filter("asked", lambda t: ~F.exists("units", lambda m: m["top"]["i"] == t["i"]))
    out = out.select("doc_id", "units", F.explode(F.array(F.struct(F.split("t.flat", " ").alias("words"), missed.alias("missed")))).alias("w"))

    def window(t: Column) -> Column:
        """(dice, -first word from 1) of the template's best window."""
        last = F.greatest(F.size("w.words") - t["width"], F.lit(0)) + 1
        starts = F.concat(F.sequence(F.lit(1), last, F.greatest(F.lit(1), F.floor(t["width"] / F.lit(8)).cast("int"))), F.array(last))
        dice = lambda at: coefficient(_bigrams_of(F.slice("w.words", at, t["width"])), t)
        return F.array_max(F.transform(starts, lambda at: F.struct(dice(at).alias("dice"), (-at).alias("unit"))))

    windows = F.transform("w.missed", lambda t: F.struct(window(t).alias("best"), t["i"].alias("i")))
    windows = F.transform(windows, lambda m: F.struct(m["best"]["unit"].alias("unit"), F.struct(m["best"]["dice"].alias("dice"), m["i"].alias("i")).alias("top")))
    windows = F.filter(windows, lambda m: m["top"]["dice"] >= F.lit(least))
    found = F.concat("units", F.when(F.size("w.missed") > 0, windows).otherwise(none))
    name = lambda i: F.element_at(F.array(*map(F.lit, names)), 1 - i)
    return _once(out, "m", F.transform(
        found, lambda m: F.struct(m["unit"], name(m["top"]["i"]).alias("template"), F.round(m["top"]["dice"], 6).alias("dice"))
    ))


def scan(
    docs: DataFrame, templates: dict[str, str] = TEMPLATES, least: float = LEAST_DICE,
    id_col: str = "doc_id", text_col: str = "text",
) -> DataFrame:
    """One row per document: its matches, their number and the best template."""
    found = matches(docs, templates, least, id_col, text_col)
    ranked = F.array_sort(F.transform("m", lambda m: F.struct((-m["dice"]).alias("d"), m["template"].alias("t"))))
    written = F.array_join(F.transform(F.array_sort("m"), lambda m: F.concat_ws(":", m["unit"].cast("string"), m["template"])), ",")
    return found.select(
        "doc_id",
        F.size("m").cast("long").alias("n_matches"),
        F.when(F.size("m") > 0, ranked[0]["t"]).alias("license"),
        F.when(F.size("m") > 0, -ranked[0]["d"]).alias("dice"),
        written.alias("matches"),
    )


def oracle(templates: dict[str, str] = TEMPLATES, least: float = LEAST_DICE) -> str:
    rows = ", ".join(
        "('{}', {}, [{}])".format(name, len(normal_words(t)), ", ".join(f"'{g}'" for g in bigrams(normal_words(t)))) for name, t in sorted(templates.items())
    )
    room = (2 - least) / least
    grams = "list_distinct([p[1] || ' ' || p[2] for p in list_zip(ws[:-2], ws[2:])])"
    return rf"""
WITH templates(template, width, tg) AS (VALUES {rows}),
low AS (SELECT doc_id, translate(coalesce(text, ''), '{UPPER}', '{LOWER}') AS t FROM documents),
flat AS (SELECT doc_id, string_split(trim(regexp_replace(t, '[^a-z0-9]+', ' ', 'g')), ' ') AS ws FROM low),
lines AS (SELECT doc_id, string_split(t, chr(10)) AS l FROM low),
units AS (
  SELECT doc_id, 0 AS unit, ws FROM flat UNION ALL
  SELECT doc_id, u AS unit, string_split(trim(regexp_replace(l[u], '[^a-z0-9]+', ' ', 'g')), ' ') AS ws
  FROM (SELECT doc_id, l, unnest(range(1, len(l) + 1)) AS u FROM lines)),
grams AS (SELECT doc_id, unit, {grams} AS g FROM units WHERE len(ws) >= 2),
scored AS (
  SELECT doc_id, unit, template, 2.0 * len(list_intersect(g, tg)) / (len(g) + len(tg)) AS dice FROM grams, templates
  WHERE len(g) * {room} >= len(tg) AND len(g) <= len(tg) * {room}),
best AS (
  SELECT doc_id, unit, template, dice FROM scored WHERE dice >= {least}
  QUALIFY row_number() OVER (PARTITION BY doc_id, unit ORDER BY dice DESC, template) = 1),
missed AS (
  SELECT f.doc_id, f.ws, t.* FROM (SELECT f.doc_id, f.ws, g.g FROM flat f JOIN grams g ON f.doc_id = g.doc_id AND g.unit = 0) f, templates t
  WHERE len(list_intersect(f.g, t.tg)) >= ceil(len(t.tg) / {room} - 1e-9)
    AND NOT EXISTS (SELECT 1 FROM best b WHERE b.doc_id = f.doc_id AND b.template = t.template)),
starts AS (
  SELECT *, unnest(list_append(range(1, greatest(len(ws) - width, 0) + 2, greatest(1, width // 8)), greatest(len(ws) - width, 0) + 1)) AS a FROM missed),
windows AS (SELECT doc_id, template, tg, a, ws[a : a + width - 1] AS ws FROM starts),
window_scores AS (
  SELECT doc_id, -a AS unit, template, 2.0 * len(list_intersect(g, tg)) / (len(g) + len(tg)) AS dice
  FROM (SELECT doc_id, template, tg, a, {grams} AS g FROM windows)
  WHERE len(g) * {room} >= len(tg) AND len(g) <= len(tg) * {room}),
all_best AS (
  SELECT * FROM best UNION ALL
  SELECT * FROM window_scores WHERE dice >= {least} QUALIFY row_number() OVER (PARTITION BY doc_id, template ORDER BY dice DESC, unit DESC) = 1),
per_doc AS (
  SELECT doc_id, count(*) AS n, arg_min(template, (-round(dice, 6), template)) AS license, max(round(dice, 6)) AS dice,
         string_agg(unit || ':' || template, ',' ORDER BY unit, template) AS matches FROM all_best GROUP BY doc_id)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_matches, license, dice, coalesce(matches, '') AS matches
FROM documents d LEFT JOIN per_doc p ON d.doc_id = p.doc_id
"""
