"""Licence statements in documents, by the Dice coefficient of word bigrams.

A text is normalised to words of a-z and 0-9, so line ends and comment marks play no part, and is compared
with licence templates wherever one could stand: at each place of a pivot, in a window as long as the
template that has the pivot where the template has it.  With A and B the bigram sets, Dice is
2 |A & B| / (|A| + |B|), so a value of t needs |A| of at least |B| t / (2 - t) and at most
|B| (2 - t) / t: by these size bounds, templates that are too long for a text and windows that say too
little or too much are pruned before they are compared.  A match also shares at least |B| t / (2 - t)
bigrams, so of any larger remainder of B at least one is in A.  The longest words' bigrams of that many
are the template's pivots: texts without any are dropped after one pass over their words.

Everything is a column expression on one row: no shuffle, no Python.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .workspace import set_aside

DICE = 0.8

# Statements by which works name their licence, and short licences in full.
TEMPLATES = [
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "This project is licensed under the terms of the MIT License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction"),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>."),
    ("LGPL-3.0", "This library is licensed under the GNU Lesser General Public License, version 3."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("BSD-3-Clause", "Released under the 3-Clause BSD License."),
    ("BSD-2-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("Zlib", "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely"),
    ("Unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-NC-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-SA-4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
]

#: More than the words of any text.
STARTS = 1 << 40
FOUND = ("first_word", "n_words", "licence", "template", "dice")
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words_of(text: str) -> list[str]:
    return re.sub("[^a-z0-9]+", " ", text.translate(str.maketrans(_UPPER, _LOWER))).split()


def bigrams_of(words: list[str]) -> list[str]:
    """Distinct word bigrams in order of first place."""
    return list(dict.fromkeys(f"{a} {b}" for a, b in zip(words, words[1:], strict=False)))


def least_size(size: int, dice: float) -> int:
    """The fewest distinct bigrams of a text that reaches the value with a template of ``size``."""
    return math.ceil(round(size * dice / (2 - dice), 9))


def most_size(size: int, dice: float) -> int:
    return math.floor(round(size * (2 - dice) / dice, 9))


def pivots(grams: list[str], dice: float) -> list[str]:
    """Bigrams of which a text that matches has at least one: the longest, as they are rarest."""
    return sorted(grams, key=lambda g: (-len(g), g))[: len(grams) - least_size(len(grams), dice) + 1]


def known_templates(templates: list[tuple[str, str]] | None, dice: float) -> tuple[list, list]:
    """(number, licence, words, distinct bigrams) of each template of two words or more; and (bigram,
    template, place in it) of all pivots of any template, in all templates that have them."""
    known = [(i, name, words, bigrams_of(words)) for i, (name, text) in enumerate(TEMPLATES if templates is None else templates) if len(words := words_of(text)) > 1]
    seeds = {g for _, _, _, grams in known for g in pivots(grams, dice)}
    return known, [(g, i, at) for i, _, words, _ in known for at, g in enumerate(f"{a} {b}" for a, b in zip(words, words[1:], strict=False)) if g in seeds]


def normalised(text: Column) -> Column:
    return F.trim(F.regexp_replace(F.translate(text, _UPPER, _LOWER), "[^a-z0-9]+", " "))


def _let(value: Column, of) -> Column:
    """``of(value)`` with the value computed once a row."""
    return F.transform(F.array(value), of)[0]


def scan(docs: DataFrame, text_col: str = "text", templates: list[tuple[str, str]] | None = None, dice: float = DICE) -> DataFrame:
    """One row per match of a document: the columns of ``docs`` without the text, ``first_word`` (from 0),
    ``n_words``, ``licence``, ``template`` (its number) and ``dice``.

    Each place of a pivot names windows: for each template that has the bigram, that many words from where
    the template would begin, moved into the text at its ends, or the whole of a shorter text.  Of those
    that reach ``dice``, the match is the one that shares most bigrams with its template, then the one of
    the largest value, the first template, the first window.  So a licence in full is not taken for the
    statement it begins with.  Windows found from several places are one match.

    Null and empty texts, and texts of under two words, match nothing; long texts count whole.  Repeated
    rows match each for itself; an empty table gives an empty result.  Columns of the five names are
    replaced, all others stay.
    """
    kept, back = set_aside(docs, text_col, *FOUND)
    known, places = known_templates(templates, dice)
    if not known:
        empty = [F.lit(None).cast(kind).alias(name) for name, kind in zip(FOUND, ("long", "long", "string", "long", "double"), strict=True)]
        return docs.where("1 = 0").select(kept.alias("kept")).select(*back, *empty)
    seeds = sorted({g for g, _, _ in places})
    firsts = sorted({g.split(" ")[0] for g in seeds})
    low = min(least_size(len(grams), dice) for _, _, _, grams in known)
    table = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(k).cast("long").alias("k"), F.lit(name).alias("name"), F.lit(len(words)).alias("words"), F.lit(least_size(len(grams), dice)).alias("least"), F.lit(most_size(len(grams), dice)).alias("most"), F.lit(grams).alias("grams")) for k, (i, name, words, grams) in enumerate(known)])
    slots = F.array(*[F.struct(F.lit(g).alias("g"), F.lit(next(k for k, t in enumerate(known) if t[0] == i)).alias("t"), F.lit(at).alias("at")) for g, i, at in places])

    rows = docs.select(F.split(normalised(F.col(text_col).cast("string")), " ").alias("words"), kept.alias("kept")).where(F.size("words") > low)
    pair = lambda w, i: F.concat(F.get(w, i), F.lit(" "), F.get(w, i + 1))
    hits = _let(F.col("words"), lambda w: F.filter(F.sequence(F.lit(0), F.size(w) - 2), lambda i: F.get(w, i).isin(firsts) & pair(w, i).isin(seeds)))
    rows = rows.withColumn("hits", hits).where(F.size("hits") > 0)

    def judged(w: Column, t: Column, start: Column) -> Column:
        n = F.least(t.words, F.size(w) - start)
        own = F.array_distinct(F.transform(F.sequence(start, start + n - 2), lambda i: pair(w, i)))
        value = lambda a, both: 2.0 * both / (F.size(a) + F.size(t.grams))
        both = lambda a: F.when(F.size(a).between(t.least, t.most), F.size(F.array_intersect(a, t.grams)))
        marked = _let(own, lambda a: _let(both(a), lambda b: F.when(value(a, b) >= dice, F.struct(b.alias("both"), value(a, b).alias("dice")))))
        return F.struct(marked.alias("marked"), (-t.i).alias("i"), (-start).alias("start"), n.alias("n"), t["name"].alias("name"), t.k.alias("k"))

    def best(w: Column, h: Column) -> Column:
        """Template and first word, in one number, of the best window that a hit names; null if it is no
        match."""
        fits = lambda g: F.filter(slots, lambda s: (s.g == g) & (F.size(w) > F.get(table, s.t).least))
        begin = lambda s: F.greatest(F.lit(0), F.least(h - s["at"], F.size(w) - F.get(table, s.t).words))
        top = F.array_max(F.transform(_let(pair(w, h), fits), lambda s: judged(w, F.get(table, s.t), begin(s))))
        return _let(top, lambda m: F.when(m.marked.isNotNull(), m.k * STARTS - m.start))

    matches = _let(F.col("words"), lambda w: F.transform(
        F.array_distinct(F.filter(F.transform("hits", lambda h: best(w, h)), lambda c: c.isNotNull())),
        lambda c: judged(w, F.get(table, (c / STARTS).cast("int")), (c % STARTS).cast("int")),
    ))
    found = rows.select("kept", matches.alias("matches")).select("kept", F.explode("matches").alias("m"))
    return found.select(*back, (-F.col("m.start")).cast("long").alias("first_word"), F.col("m.n").cast("long").alias("n_words"), F.col("m.name").alias("licence"), (-F.col("m.i")).cast("long").alias("template"), F.col("m.marked.dice").alias("dice"))


def oracle(table: str = "documents", dice: float = DICE) -> str:
    """The scan of ``doc_id`` and ``text`` in DuckDB's SQL, by relations: words in rows, windows in rows,
    and shared bigrams counted by a join."""
    known, places = known_templates(None, dice)
    templates = ", ".join(f"({i}, '{name}', {len(words)}, {len(grams)}, {least_size(len(grams), dice)}, {most_size(len(grams), dice)})" for i, name, words, grams in known)
    grams = ", ".join(f"({i}, '{g}')" for i, _, _, grams in known for g in grams)
    seeds = ", ".join(f"('{g}', {i}, {at})" for g, i, at in places)
    return f"""
WITH templates(template, licence, words, size, least, most) AS (VALUES {templates}),
tgrams(template, g) AS (VALUES {grams}), slots(g, template, place) AS (VALUES {seeds}),
docs AS (SELECT row_number() OVER () AS r, doc_id, string_split(trim(regexp_replace(translate(text, '{_UPPER}', '{_LOWER}'), '[^a-z0-9]+', ' ', 'g')), ' ') AS w FROM {table} WHERE text IS NOT NULL),
held AS (SELECT r, doc_id, w, len(w) AS n FROM docs WHERE len(w) > 1),
grams AS (SELECT r, n, p, w[p + 1] || ' ' || w[p + 2] AS g FROM (SELECT r, n, w, unnest(range(n - 1)) AS p FROM held)),
windows AS (
  SELECT g.r, g.p, s.template, greatest(0, least(g.p - s.place, g.n - t.words)) AS first, least(t.words, g.n) AS n
  FROM grams g JOIN slots s ON g.g = s.g JOIN templates t ON t.template = s.template WHERE g.n > t.least
),
spots AS (SELECT DISTINCT r, template, first, n FROM windows),
own AS (SELECT DISTINCT s.r, s.template, s.first, s.n, g.g FROM spots s JOIN grams g ON g.r = s.r AND g.p BETWEEN s.first AND s.first + s.n - 2),
shared AS (
  SELECT o.r, o.template, o.first, o.n, count(*) AS a, count(t.g) AS both FROM own o LEFT JOIN tgrams t ON t.template = o.template AND t.g = o.g GROUP BY 1, 2, 3, 4
),
judged AS (
  SELECT s.*, t.licence, 2.0::DOUBLE * s.both / (s.a + t.size) AS dice FROM shared s JOIN templates t ON t.template = s.template WHERE s.a BETWEEN t.least AND t.most AND 2.0::DOUBLE * s.both / (s.a + t.size) >= {dice}
),
best AS (
  SELECT w.r, j.first, j.n, j.licence, j.template, j.dice FROM windows w JOIN judged j ON j.r = w.r AND j.template = w.template AND j.first = w.first
  QUALIFY row_number() OVER (PARTITION BY w.r, w.p ORDER BY j.both DESC, j.dice DESC, j.template, j.first) = 1
)
SELECT DISTINCT ON (b.r, b.first, b.template) doc_id, CAST(b.first AS BIGINT) AS first_word, CAST(b.n AS BIGINT) AS n_words, b.licence, CAST(b.template AS BIGINT) AS template, b.dice
FROM best b JOIN held d ON d.r = b.r"""
