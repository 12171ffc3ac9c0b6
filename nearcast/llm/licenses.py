"""Licence scan: Dice coefficient over word bigrams, size bounds prune the templates.

A text is compared as a whole, by paragraph and by line. ``|A| + |B|`` bounds the coefficient,
so a unit of n bigrams meets only templates of between ``n t / (2 - t)`` and ``n (2 - t) / t``
bigrams, t being the threshold. A unit that reaches the threshold misses only a few of a
template's bigrams, so it has one of any larger choice of them (``markers``); one expression for
all of these clears texts before any unit is built, then units before any set is. Everything is one pass of DataFrame functions over the rows:
no shuffle, no Python on the executors. The templates ride in the plan as a literal; their
number and length are parameters, not data.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import documents, text_or_empty

THRESHOLD = 0.8
#: Licence notices, and whole short licences, as their stewards publish them.
TEMPLATES: list[tuple[str, str]] = [
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("GPL-2.0", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version."),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("BSD-2-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"),
    ("BSD-3-Clause", "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    ("CC0-1.0", "To the extent possible under law, the author has dedicated all copyright and related and neighboring rights to this work to the public domain worldwide."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-NC-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."),
    ("BSD-2-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."),
    ("Zlib", "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution."),
    ("Unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
]

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words_of(text: str) -> list[str]:
    return re.sub("[^a-z0-9]+", " ", text.translate(str.maketrans(UPPER, LOWER))).strip().split()


def bigrams_of(text: str) -> list[str]:
    w = words_of(text)
    return sorted({f"{x} {y}" for x, y in zip(w, w[1:], strict=False)})


def bounds(size: int, threshold: float) -> tuple[int, int]:
    """Sizes a set may have so that its Dice coefficient with one of ``size`` can reach the threshold."""
    return math.ceil(size * threshold / (2 - threshold) - 1e-9), math.floor(size * (2 - threshold) / threshold + 1e-9)


def markers(templates: list[tuple[str, str]], threshold: float) -> list[str]:
    """Bigrams of which every unit that matches a template has one.

    A unit of ``lo`` bigrams at least has ``t (lo + n) / 2`` of a template's n, so it misses no more
    than the others; of one bigram more than that it has at least one. Bigrams with long words,
    which are rarer, are chosen.
    """
    chosen = set()
    for _, text in templates:
        grams = bigrams_of(text)
        lo, _ = bounds(len(grams), threshold)
        misses = len(grams) - math.ceil(threshold * (max(lo, 1) + len(grams)) / 2 - 1e-9)
        chosen |= set(sorted(grams, key=lambda g: (-max(map(len, g.split())), g))[: misses + 1])
    return sorted(chosen)


def marker_pattern(templates: list[tuple[str, str]], threshold: float) -> str:
    """One expression for all markers, tried at the start of a word only and letter by letter first."""
    tree: dict[str, dict[str, list[str]]] = {}
    for gram in markers(templates, threshold):
        a, b = gram.split()
        tree.setdefault(a[0], {}).setdefault(a[1:], []).append(b)
    first = [x + "(?:" + "|".join(f"{rest}[^a-z0-9]+(?:{'|'.join(b)})" for rest, b in sorted(more.items())) + ")" for x, more in sorted(tree.items())]
    return "(?<![a-z0-9])(?:" + "|".join(first) + ")(?![a-z0-9])"


def _literal(templates: list[tuple[str, str]], threshold: float) -> Column:
    rows = []
    for name, text in templates:
        grams = bigrams_of(text)
        lo, hi = bounds(len(grams), threshold)
        rows.append(F.struct(F.lit(name).alias("name"), F.lit(lo).alias("lo"), F.lit(hi).alias("hi"), F.array(*map(F.lit, grams)).alias("grams")))
    return F.array(*rows)


def scan(docs: DataFrame, templates: list[tuple[str, str]] = TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """One row per row of ``docs``: doc_id, license, dice, n_matches, licenses.

    ``license`` is the template's name with the largest coefficient (ties: the smaller name),
    null if none reaches the threshold; ``licenses`` are all the names found, sorted;
    ``n_matches`` counts unit-template pairs over lines, paragraphs and the whole text, each
    distinct unit once. Null and empty texts have none. Extra columns are ignored.
    """
    table = _literal(templates, threshold)
    sizes = [bounds(len(bigrams_of(t)), threshold) for _, t in templates]
    # a unit of w words has at most w - 1 distinct bigrams; the fewest words of any match are exact, the most are not known
    least = min(lo for lo, _ in sizes) + 1
    lowered = F.translate(text_or_empty(), UPPER, LOWER)
    plain = F.trim(F.regexp_replace(F.regexp_replace(lowered, "[^a-z0-9\\n]+", " "), " *\\n *", "\n"))
    lines = F.split(plain, "\n")
    paragraphs = F.transform(F.split(plain, "\n{2,}"), lambda u: F.translate(u, "\n", " "))
    whole = F.array(F.trim(F.regexp_replace(plain, "\\n+", " ")))
    units = F.filter(F.array_distinct(F.concat(lines, paragraphs, whole)), lambda u: F.length(u) - F.length(F.replace(u, F.lit(" "), F.lit(""))) >= least - 1)

    def grams(unit: Column) -> Column:
        w = F.split(unit, " ")
        # repeated words make fewer bigrams than words; only very long units are dropped, by their distinct words
        pairs = F.zip_with(F.slice(w, F.lit(1), F.size(w) - 1), F.slice(w, F.lit(2), F.size(w) - 1), lambda x, y: F.concat_ws(" ", x, y))
        return F.array_distinct(pairs)

    most = max(hi for _, hi in sizes)
    # distinct words - 1 <= distinct bigrams: a cheap bound that clears running text before any pair is built
    marker = marker_pattern(templates, threshold)
    near = F.filter(units, lambda u: F.rlike(u, F.lit(marker)) & ((F.length(u) <= most * 4) | (F.size(F.array_distinct(F.split(u, " "))) - 1 <= most)))
    sets = F.transform(near, grams)
    hits = F.flatten(F.transform(sets, lambda s: F.transform(
        F.filter(F.col("__templates"), lambda t: (F.size(s) >= t["lo"]) & (F.size(s) <= t["hi"]) & (F.size(s) > 0)),
        lambda t: F.struct((F.lit(2.0) * F.size(F.array_intersect(s, t["grams"])) / (F.size(s) + F.size(t["grams"]))).alias("dice"), t["name"].alias("name")),
    )))
    found = docs.select("doc_id", text_or_empty().alias("text"), table.alias("__templates"))
    # lower() maps A-Z as the scan does; what else it maps can only let more texts through
    none = F.array().cast("array<struct<dice:double,name:string>>")
    good = F.filter(hits, lambda h: h["dice"] >= threshold - 1e-12)
    found = found.select("doc_id", F.when(F.lower("text").rlike(marker), good).otherwise(none).alias("hits"))
    best = F.array_min(F.transform("hits", lambda h: F.struct((-h["dice"]).alias("d"), h["name"].alias("name"))))
    return found.select(
        "doc_id", best["name"].alias("license"), F.round(-best["d"], 6).alias("dice"), F.size("hits").cast("long").alias("n_matches"),
        F.array_join(F.array_sort(F.array_distinct(F.transform("hits", lambda h: h["name"]))), ",").alias("licenses"),
    )


def op7_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir))


def _oracle() -> str:
    values = ", ".join("('" + n + "', [" + ", ".join(f"'{g}'" for g in bigrams_of(t)) + "])" for n, t in TEMPLATES)
    return f"""
WITH tpl(name, grams) AS (VALUES {values}),
base AS (SELECT doc_id, trim(regexp_replace(regexp_replace(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^a-z0-9\\n]+', ' ', 'g'), ' *\\n *', chr(10), 'g'), ' ') AS plain FROM documents),
units AS (
  SELECT DISTINCT doc_id, unnest(list_concat(string_split(plain, chr(10)),
    list_transform(string_split_regex(plain, '\\n{{2,}}'), lambda u: translate(u, chr(10), ' ')),
    [trim(regexp_replace(plain, '\\n+', ' ', 'g'), ' ')])) AS u FROM base),
sets AS (SELECT doc_id, u, list_distinct(list_transform(range(1, len(string_split(u, ' '))), lambda i: string_split(u, ' ')[i] || ' ' || string_split(u, ' ')[i + 1])) AS s
  FROM units),
hits AS (SELECT doc_id, name, 2.0 * len(list_intersect(s, grams)) / (len(s) + len(grams)) AS dice FROM sets, tpl WHERE len(s) > 0),
good AS (SELECT * FROM hits WHERE dice >= {THRESHOLD} - 1e-12),
agg AS (SELECT doc_id, round(max(dice), 6) AS dice, count(*) AS n_matches, string_agg(DISTINCT name, ',' ORDER BY name) AS licenses FROM good GROUP BY doc_id),
top AS (SELECT doc_id, name FROM good QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY dice DESC, name) = 1)
SELECT d.doc_id, top.name AS license, agg.dice AS dice, coalesce(n_matches, 0) AS n_matches, coalesce(licenses, '') AS licenses
FROM documents d LEFT JOIN agg USING (doc_id) LEFT JOIN top USING (doc_id)
"""


ORACLE = {"op7_licenses": _oracle()}
