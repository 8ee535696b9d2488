"""Licence scan: normalised text against licence templates by the Dice coefficient of word bigrams.

Text is lower-cased and everything but ASCII letters and digits separates words, so line ends, comment marks and
punctuation don't matter. A unit is any run of consecutive words of a document. With a and b distinct bigrams in unit
and template, c of them in both, Dice is 2 c / (a + b); a template's score is that of its best unit, and it is found if
that reaches T. Bounds prune, and lose nothing:

1. c must reach b T / (2 - T), so a document must hold one of a few telling words that cover more of each template's
   bigrams than may be missing (most documents end there, unsplit), and that many of its bigrams at all.
2. A unit has at most b (2 - T) / T bigrams; units with repeats are cut at that length, repeats counted.
3. The best unit starts and ends with a bigram of the template, since any other end only adds to a. A start counts only
   if enough of the template's bigrams follow within that length; from there one pass over the unit's bigrams gives all
   ends.

DataFrame functions only, row by row, without a shuffle; the templates are literals of the plan.

Of the templates found, the one with most bigrams in common wins (a notice rather than the sentence it opens with), then
the first by name; of a template's units with equal scores the one that starts first, then the shorter one. Null and
empty texts match nothing; every row gives a result row; repeated rows give one each; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import math
import re
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplescout.llm.common import whole_text

LEAST = 0.8

#: Notices and licence texts as their publishers word them.
TEMPLATES = {
    "apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "bsd": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "cc-by-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0": "Licensed under CC BY-SA 4.0.",
    "gpl-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "mit": "Released under the MIT License.",
    "mit-text": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "proprietary": "All rights reserved.",
}


#: Words too common to tell a licence by.
COMMON = frozenset("a and any at be by for in is it may not of on or that the this to was with you".split())


def words_of(text: str) -> list[str]:
    return re.findall(r"[a-z0-9]+", "".join(c.lower() if c.isascii() else " " for c in text))


def bigrams_of(text: str) -> list[str]:
    w = words_of(text)
    return [f"{a} {b}" for a, b in zip(w, w[1:])]


def telling_words(templates: dict[str, str], least: float) -> list[str]:
    """Words, long ones first, so that each template has more bigrams with one of them than a match may lack."""
    chosen: list[str] = []
    for text in templates.values():
        grams = set(bigrams_of(text))
        for w in sorted(set(words_of(text)), key=lambda w: (w not in chosen, w in COMMON, -len(w), w)):
            covered = {g for g in grams if set(g.split(" ")) & set(chosen)}
            if len(grams) - len(covered) < least / (2 - least) * len(grams) - 1e-9:
                break
            chosen += [w] * (w not in chosen)
    return sorted(set(chosen))


def _words(c: Column) -> Column:
    lowered = F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.filter(F.split(lowered, "[^a-z0-9]+"), lambda w: w != "")


def _found(k: int, name: str, grams: list[str], least: float) -> Column:
    """Over the arrays `grams` and `common` (distinct ones of any template) of a row: the best unit's struct for one template, or null."""
    b, mine = len(grams), F.array(*map(F.lit, grams))
    need, most = math.ceil(b * least / (2 - least) - 1e-9), math.floor(b * (2 - least) / least + 1e-9)
    hits = F.filter(F.transform("grams", lambda g, i: F.when(F.array_contains(mine, g), i + 1)), lambda i: i.isNotNull())

    def best_from(start: Column) -> Column:
        run = F.slice("grams", start, most)
        # n: distinct bigrams so far, c: of them in the template, then the best Dice, its common bigrams and all its bigrams
        state = lambda n, c, dice, common, size: F.struct(n.alias("n"), c.alias("c"), dice.alias("dice"), common.alias("common"), size.alias("size"))

        def step(s: Column, x: Column) -> Column:
            n = s["n"] + F.when(x["fresh"], 1).otherwise(0)
            c = s["c"] + F.when(x["fresh"] & x["hit"], 1).otherwise(0)
            dice = F.lit(2.0) * c / (n + b)
            better = x["hit"] & (dice > s["dice"])
            return state(n, c, *(F.when(better, new).otherwise(s[old]) for new, old in ((dice, "dice"), (c, "common"), (x["at"] + 1, "size"))))

        seen = F.transform(run, lambda g, i: F.struct(i.alias("at"), (F.array_position(run, g) == i + 1).alias("fresh"), F.array_contains(mine, g).alias("hit")))
        done = F.aggregate(seen, state(F.lit(0), F.lit(0), F.lit(0.0), F.lit(0), F.lit(0)), step)
        return F.struct(done["dice"].alias("dice"), (-start).alias("start"), (-done["size"]).alias("size"), done["common"].alias("common"))

    dense = F.transform(hits, lambda p, i: F.struct(p.alias("p"), F.get(hits, i + need - 1).alias("q")))
    starts = F.transform(F.filter(dense, lambda x: x["q"] - x["p"] < most), lambda x: x["p"])
    units = F.filter(F.transform(starts, best_from), lambda u: u["dice"] >= least)
    best = F.transform(F.slice(F.sort_array(units, asc=False), 1, 1), lambda u: F.struct(u["common"].alias("common"), F.lit(-k).alias("rank"), u["dice"].alias("dice"), u["start"].alias("start"), u["size"].alias("size")))
    return F.when(F.size(F.array_intersect("common", mine)) >= need, F.get(best, F.lit(0)))


def licence_scan(docs: DataFrame, templates: dict[str, str] = TEMPLATES, least: float = LEAST) -> DataFrame:
    """doc_id, licence (null: none), dice (of the best unit, 0.0 if none reaches `least`), first_word (from 1) and n_words of that unit."""
    known = {n: list(dict.fromkeys(bigrams_of(t))) for n, t in sorted(templates.items())}
    rows = docs.select("doc_id", whole_text().alias("text"), F.lower(whole_text()).alias("lowered"))
    telling = reduce(Column.__or__, [F.col("lowered").contains(w) for w in telling_words(templates, least)])
    rows = rows.select("doc_id", F.when(telling, _words(F.col("text"))).alias("words"))
    n = F.greatest(F.size("words") - 1, F.lit(0))
    rows = rows.select("doc_id", F.zip_with(F.slice("words", 1, n), F.slice("words", 2, n), lambda x, y: F.concat_ws(" ", x, y)).alias("grams"))
    every = F.array(*[F.lit(g) for g in dict.fromkeys(g for grams in known.values() for g in grams)])
    rows = rows.select("doc_id", "grams", F.array_intersect("grams", every).alias("common"))
    scores = [_found(k, name, grams, least) for k, (name, grams) in enumerate(known.items())]
    rows = rows.select("doc_id", F.when(F.col("grams").isNotNull(), F.greatest(*scores) if len(scores) > 1 else scores[0]).alias("b"))
    names = F.array(*map(F.lit, known))
    return rows.select(
        "doc_id", F.when(F.col("b").isNotNull(), F.get(names, -F.col("b.rank"))).alias("licence"),
        F.round(F.coalesce(F.col("b.dice"), F.lit(0.0)), 6).alias("dice"), (-F.col("b.start")).cast("int").alias("first_word"),
        (1 - F.col("b.size")).cast("int").alias("n_words"))


def oracle(templates: dict[str, str] = TEMPLATES, least: float = LEAST) -> str:
    """Every pair of a start and an end within a template's longest unit, where the document holds enough of its bigrams."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    values = ", ".join(f"({quote(n)}, {k}, {quote(t)})" for k, (n, t) in enumerate(sorted(templates.items())))
    words = "list_filter(string_split_regex(translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^a-z0-9]+'), lambda x: x <> '')"
    return f"""
WITH t AS (SELECT name, k, unnest(list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]))) AS g
           FROM (SELECT name, k, {words.format('body')} AS w FROM (VALUES {values}) v(name, k, body))),
size AS (SELECT name, k, count(*) AS b FROM t GROUP BY ALL),
d AS (SELECT DISTINCT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT row_number() OVER () AS row, doc_id, text, {words.format('text')} AS w FROM d),
g AS (SELECT row, i, w[i] || ' ' || w[i + 1] AS g FROM (SELECT row, w, unnest(range(1, len(w))) AS i FROM w)),
hit AS (SELECT row, name, k, i, g FROM g JOIN t USING (g)),
may AS (SELECT row, name, k, b FROM hit JOIN size USING (name, k) GROUP BY ALL HAVING count(DISTINCT g) >= b * {least} / {2 - least} - 1e-9),
run AS (SELECT m.row, m.name, m.k, b, x.i AS a, y.i AS z FROM may m JOIN hit x USING (row, k) JOIN hit y USING (row, k)
        WHERE y.i >= x.i AND y.i - x.i + 1 <= b * {2 - least} / {least} + 1e-9),
one AS (SELECT run.row, run.name, run.k, a, z, count(DISTINCT CASE WHEN t.g IS NOT NULL THEN g.g END) AS c, 2.0::DOUBLE * c / (count(DISTINCT g.g) + any_value(b)) AS dice
        FROM run JOIN g ON g.row = run.row AND g.i BETWEEN a AND z LEFT JOIN t ON t.k = run.k AND t.g = g.g GROUP BY run.row, run.name, run.k, a, z),
unit AS (SELECT *, row_number() OVER (PARTITION BY row, k ORDER BY dice DESC, a, z) AS r FROM one WHERE dice >= {least}),
best AS (SELECT * EXCLUDE r, row_number() OVER (PARTITION BY row ORDER BY c DESC, k) AS r FROM unit WHERE r = 1),
found AS (SELECT w.doc_id, w.text, b.name, b.dice, b.a, b.z FROM w LEFT JOIN best b ON b.row = w.row AND b.r = 1)
SELECT o.doc_id, name AS licence, round(coalesce(dice, 0), 6) AS dice, CAST(a AS INTEGER) AS first_word, CAST(z - a + 2 AS INTEGER) AS n_words
FROM documents o JOIN found f ON f.doc_id IS NOT DISTINCT FROM o.doc_id AND f.text = coalesce(o.text, '')"""
