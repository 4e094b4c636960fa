"""Licence scans by the Dice coefficient of word bigrams (operator 10), with DataFrame functions only.

A text is looked at whole, by blocks between empty lines, by lines, by sentences, and by windows of as many words as a
template has, wherever one begins with a bigram of it, so a notice is found in the middle of other text and however its lines are
broken; each such unit is normalised (lower case, anything but letters and digits a space) and becomes
the set of its word bigrams. With A the unit's bigrams and B a template's, Dice is
2|A and B| / (|A| + |B|), at most 2 min / (|A| + |B|), so it can reach a threshold t only if
|A| lies between t/(2-t) |B| and (2-t)/t |B|; other templates are never compared. It must also
share t(|A| + |B|)/2 bigrams, and as a unit's bigrams are its text's, texts that share fewer
with every template, at the least |A|, are not cut up at all. The templates are a constant of the plan, so nothing is shuffled before units have matched.

Defined cases: a null text counts as empty; a text of under two words has no bigrams and matches
nothing; of templates that are equally near the one with more bigrams wins, then the first
by name; rows with one id are one document, and repeated rows count once; other columns are ignored; an empty table gives
no rows.
"""

from __future__ import annotations

import re
from math import ceil, floor

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagesieve.llm.packing import small_batches

THRESHOLD = 0.8
#: Notices and texts of public licences.
BSD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
    "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
    "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other "
    "materials provided with the distribution. {third}THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, "
    "BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE "
    "LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF "
    "USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) "
    "ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
TEMPLATES = {
    "agpl-3.0:notice": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by "
        "the Free Software Foundation, either version 3 of the License, or (at your option) any later version."
    ),
    "apache-2.0:line": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0:notice": (
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. "
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, "
        "software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. "
        "See the License for the specific language governing permissions and limitations under the License."
    ),
    "bsd-2-clause": BSD.format(third=""),
    "bsd-3-clause": BSD.format(
        third="3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software "
        "without specific prior written permission. "
    ),
    "cc-by-4.0:line": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-nc-4.0:line": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0:line": "Licensed under CC BY-SA 4.0.",
    "cc0-1.0:notice": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "gpl-2.0:notice": (
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by "
        "the Free Software Foundation; either version 2 of the License, or (at your option) any later version."
    ),
    "gpl-3.0:line": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0:notice": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by "
        "the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it "
        "will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. "
        "See the GNU General Public License for more details."
    ),
    "isc": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above "
        "copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO "
        "THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, "
        "OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER "
        "TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
    ),
    "lgpl-2.1:notice": (
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by "
        "the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version."
    ),
    "mit:line": "Released under the MIT License.",
    "mit:text": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal "
        "in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell "
        "copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice "
        "and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF "
        "ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO "
        "EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, "
        "ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
    ),
    "mpl-2.0:notice": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, "
        "You can obtain one at http://mozilla.org/MPL/2.0/."
    ),
    "unlicense:notice": (
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, "
        "either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."
    ),
    "zlib:notice": (
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. "
        "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:"
    ),
}
SENTENCE_END, LINE, BLOCK = r"(?<=[.!?])[ \t\r]+|\n", r"\n", r"\n[ \t\r]*\n"


def words_of(text: str) -> list[str]:
    return re.sub(r"[\W_]+", " ", text.lower()).split()


def bigrams_of(text: str) -> list[str]:
    words = words_of(text)
    return sorted({f"{a} {b}" for a, b in zip(words, words[1:], strict=False)})


def size_bounds(n: int, threshold: float) -> tuple[int, int]:
    """The fewest and most bigrams with which a set can reach the threshold against ``n``."""
    return ceil(threshold / (2 - threshold) * n - 1e-9), floor((2 - threshold) / threshold * n + 1e-9)


def _template_rows(templates: dict[str, str], threshold: float) -> Column:
    rows = []
    for name, text in sorted(templates.items()):
        grams = bigrams_of(text)
        if grams:
            low, high = size_bounds(len(grams), threshold)
            rows.append(F.struct(F.lit(name).alias("name"), F.lit(len(grams)).alias("n"), F.lit(low).alias("low"), F.lit(high).alias("high"), F.lit(shared_bound(len(grams), threshold)).alias("need"), F.lit(len(words_of(text))).alias("words"), F.array(*map(F.lit, grams)).alias("grams")))
    return F.array(*rows)


def shared_bound(n: int, threshold: float) -> int:
    """The fewest bigrams that a set must share with ``n`` to reach the threshold, whatever its size."""
    return ceil(threshold * (size_bounds(n, threshold)[0] + n) / 2 - 1e-9)


def _words(text: Column) -> Column:
    return F.split(F.trim(F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}]+", " ")), " ")


def _pairs(words: Column) -> Column:
    n = F.greatest(F.size(words) - 1, F.lit(0))
    return F.zip_with(F.slice(words, 1, n), F.slice(words, 2, n), lambda a, b: F.concat(a, F.lit(" "), b))


def _once(value: Column, condition) -> Column:
    """Rows whose ``value`` meets the condition; it is computed once, where a filter over a projection would do so twice."""
    return F.explode(F.filter(F.array(value), condition))


def _with_enough(texts: DataFrame, templates: dict[str, str], threshold: float, least: int) -> DataFrame:
    """Texts that share as many bigrams with a template as any of their units needs; a unit's bigrams are its text's."""
    grams = {name: g for name, t in templates.items() if (g := bigrams_of(t))}
    every = sorted({x for g in grams.values() for x in g})
    fewest = min(shared_bound(len(g), threshold) for g in grams.values())
    rows = texts.select("doc_id", "t", _once(_words(F.col("t")), lambda w: F.size(w) > least).alias("w"))
    shared = F.array_distinct(F.filter(_pairs(F.col("w")), lambda x: x.isin(every)))
    rows = rows.select("doc_id", "t", _once(shared, lambda s: F.size(s) >= fewest).alias("shared"))
    needs = F.array(*(F.struct(F.lit(shared_bound(len(g), threshold)).alias("need"), F.array(*map(F.lit, g)).alias("grams")) for g in grams.values()))
    return rows.where(F.exists(needs, lambda t: F.size(F.array_intersect("shared", t["grams"])) >= t["need"])).select("doc_id", "t")


def _best_windows(texts: DataFrame, held: Column, threshold: float) -> DataFrame:
    """doc_id, unit, dice, n, name: for each template the window of its number of words, beginning with a bigram of it, that is most like it."""
    rows = texts.select("doc_id", _once(_pairs(_words(F.col("t"))), lambda p: F.size(p) > 0).alias("p"))
    near = F.filter(held, lambda t: F.size(F.array_intersect(F.array_distinct("p"), t["grams"])) >= t["need"])
    rows = rows.select("doc_id", "p", F.explode(near).alias("t"))
    starts = F.filter(F.sequence(F.lit(1), F.size("p")), lambda i: F.array_contains("t.grams", F.element_at("p", i)))

    def dice(i):
        window = F.slice("p", i, F.col("t.words") - 1)
        return F.lit(2.0) * F.size(F.array_intersect(window, "t.grams")) / (F.size(F.array_distinct(window)) + F.col("t.n"))

    best = F.array_max(F.transform(starts, dice))
    return rows.select("doc_id", F.lit("window").alias("unit"), best.alias("dice"), F.col("t.n").alias("n"), F.col("t.name").alias("name")).where(F.col("dice") >= threshold)


def scan(docs: DataFrame, templates: dict[str, str] = TEMPLATES, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, license, dice, unit, n_matches: the nearest template of each document, null where none reaches the threshold."""
    small_batches(docs.sparkSession)
    sizes = [len(g) for t in templates.values() if (g := bigrams_of(t))]
    least = min((size_bounds(n, threshold)[0] for n in sizes), default=1)
    most = max((size_bounds(n, threshold)[1] for n in sizes), default=0)
    ids = docs.select(F.col(id_col).alias("doc_id"))
    if not sizes:
        return ids.distinct().select("doc_id", F.lit(None).cast("string").alias("license"), F.lit(None).cast("double").alias("dice"), F.lit(None).cast("string").alias("unit"), F.lit(0).cast("long").alias("n_matches"))
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    held = _template_rows(templates, threshold)
    texts = _with_enough(docs.select(F.col(id_col).alias("doc_id"), text.alias("t")), templates, threshold, least).distinct()
    cut = texts.select("doc_id", "t", F.split("t", SENTENCE_END).alias("s"), F.split("t", LINE).alias("l"), F.split("t", BLOCK).alias("b"))
    # where two ways of cutting give the same pieces, one is enough
    named = lambda c, kind: F.transform(c, lambda x: F.struct(F.lit(kind).alias("unit"), x.alias("x")))
    none = F.array().cast("array<struct<unit:string,x:string>>")
    units = F.concat(
        named(F.col("s"), "sentence"),
        F.when(F.size("l") != F.size("s"), named(F.col("l"), "line")).otherwise(none),
        F.when((F.size("b") != F.size("l")) & (F.size("b") > 1), named(F.col("b"), "block")).otherwise(none),
        F.when(F.size("s") > 1, named(F.array("t"), "document")).otherwise(none),
    )
    rows = cut.select("doc_id", F.explode(units).alias("u")).select("doc_id", "u.unit", _once(_words(F.col("u.x")), lambda w: F.size(w) > least).alias("w"))
    rows = rows.select("doc_id", "unit", _once(F.array_distinct(_pairs(F.col("w"))), lambda g: F.size(g).between(least, most)).alias("grams"))
    fits = F.filter(held, lambda t: F.size("grams").between(t["low"], t["high"]))
    rows = rows.select("doc_id", "unit", "grams", F.explode(fits).alias("t"))
    dice = F.lit(2.0) * F.size(F.array_intersect("grams", "t.grams")) / (F.size("grams") + F.col("t.n"))
    rows = rows.select("doc_id", "unit", dice.alias("dice"), F.col("t.n").alias("n"), F.col("t.name").alias("name")).where(F.col("dice") >= threshold)
    rows = rows.unionByName(_best_windows(texts, held, threshold))
    rank = F.struct(F.col("dice"), F.col("n"), F.translate("name", _FALLING[0], _FALLING[1]).alias("order"), "name", "unit")
    best = rows.groupBy("doc_id").agg(F.max(rank).alias("best"), F.count("*").alias("n_matches")).withColumnRenamed("doc_id", "_id")
    return ids.distinct().join(best, F.col("doc_id").eqNullSafe(F.col("_id")), "left").select(
        "doc_id", F.col("best.name").alias("license"), F.round("best.dice", 6).alias("dice"), F.col("best.unit").alias("unit"), F.coalesce("n_matches", F.lit(0)).cast("long").alias("n_matches")
    )


_SIGNS = "-.0123456789:abcdefghijklmnopqrstuvwxyz"
#: Turns a name into one that sorts the other way round.
_FALLING = (_SIGNS, _SIGNS[::-1])
