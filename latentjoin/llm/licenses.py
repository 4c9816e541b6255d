"""Licence scans: normalised text against templates by the Dice coefficient over word bigrams, in DataFrame functions only."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latentjoin.llm.quality_rules import STOP_WORDS

#: Parts that several templates share.
_MIT_GRANT = (
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), "
    "to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, "
    "and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:"
)
_MIT_NOTICE = "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."
_MIT_WARRANTY = (
    "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, "
    "FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, "
    "WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
_BSD_HEAD = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"
_BSD_CLAUSES = (
    "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
    "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation "
    "and/or other materials provided with the distribution."
)
_BSD_THIRD = (
    "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software "
    "without specific prior written permission."
)
_BSD_WARRANTY = (
    "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, "
    "THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE "
    "FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; "
    "LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT "
    "(INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
_ISC_GRANT = (
    "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, "
    "provided that the above copyright notice and this permission notice appear in all copies."
)
_ISC_WARRANTY = (
    "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. "
    "IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, "
    "WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
)
#: Notices, clauses and whole bodies of public licences, by SPDX name. A part that several licences share word by word is no template.
TEMPLATES = (
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "This project is licensed under the terms of the MIT license."),
    ("MIT", _MIT_GRANT),
    ("MIT", _MIT_WARRANTY),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    (
        "Apache-2.0",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. "
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    ),
    (
        "Apache-2.0",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, "
        "WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    ),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is licensed under the GNU General Public License, version 3 or later."),
    (
        "GPL-3.0",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by "
        "the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    (
        "GPL-2.0",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by "
        "the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    ),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-NC-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    ("CC-BY-SA-4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    ("CC0-1.0", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."),
    ("ISC", _ISC_GRANT),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    (
        "LGPL-2.1",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by "
        "the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    ),
    (
        "LGPL-3.0",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by "
        "the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    (
        "AGPL-3.0",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by "
        "the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    ("LGPL-2.1", "This work is licensed under the GNU Lesser General Public License, version 2.1."),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    (
        "EPL-2.0",
        "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0/",
    ),
    ("Apache-2.0", "Released under the Apache License, Version 2.0."),
    ("BSD-3-Clause", "Released under the BSD 3-Clause License."),
    ("BSD-2-Clause", "Released under the BSD 2-Clause License."),
    ("ISC", "Released under the ISC License."),
    ("MPL-2.0", "Released under the Mozilla Public License 2.0."),
    # whole bodies
    ("MIT", _MIT_GRANT + " " + _MIT_NOTICE + " " + _MIT_WARRANTY),
    ("BSD-2-Clause", _BSD_HEAD + " " + _BSD_CLAUSES + " " + _BSD_WARRANTY),
    ("BSD-3-Clause", _BSD_HEAD + " " + _BSD_CLAUSES + " " + _BSD_THIRD + " " + _BSD_WARRANTY),
    ("ISC", _ISC_GRANT + " " + _ISC_WARRANTY),
    ("0BSD", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted. " + _ISC_WARRANTY),
    (
        "Zlib",
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. "
        "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: "
        "1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. "
        "2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    ),
    (
        "Unlicense",
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, "
        "either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    ),
    # clauses that tell relatives apart
    ("BSD-3-Clause", _BSD_THIRD),
)
#: Lengths of the windows of consecutive lines, so that a notice wrapped among other lines is found.
WINDOWS = (2, 3, 4, 6, 9, 13, 19, 27)


def normal_words(text: str) -> list[str]:
    """Lower-case runs of letters and digits; the Spark side does the same."""
    return re.sub(r"[\W_]+", " ", text.lower()).split()


def bigrams(words: list[str]) -> list[str]:
    """Distinct neighbours, in order of first sight."""
    return list(dict.fromkeys(f"{a} {b}" for a, b in zip(words, words[1:])))


def _templates(templates) -> Column:
    rows = [(name, bigrams(normal_words(text))) for name, text in templates]
    return F.array(*[F.struct(F.lit(name).alias("name"), F.lit(len(b)).alias("n"), F.array(*[F.lit(x) for x in b]).alias("b")) for name, b in rows])


def anchors(templates, least: int) -> list[str]:
    """Words, or pairs of neighbours, of which every text holds one that any template matches.

    A match shares at least ``least / (200 - least)`` of a template's bigrams (its own number of bigrams being as small as the
    bounds let it). So words are chosen, those in most templates first, until in each template fewer bigrams than that are left without one.
    """
    left = [set(bigrams(normal_words(t))) for _, t in templates]
    need = [len(b) * least / (200 - least) for b in left]
    chosen: list[str] = []
    while True:
        open_ = [b for b, n in zip(left, need, strict=True) if len(b) >= n and b]
        if not open_:
            return chosen
        score: dict[str, float] = {}
        for b in open_:
            for w in {w for x in b for w in (*x.split(), x)}:
                score[w] = score.get(w, 0) + sum(w in x for x in b) / len(b)
        # function words and short ones stand in most texts: rather two words that belong together
        useful = lambda w: 2 * (len(w) > 4 and w.isalpha() and w not in (*STOP_WORDS, "under")) + (" " in w)
        best = max(sorted(score), key=lambda w: (useful(w), score[w]))
        chosen.append(best)
        left = [{x for x in b if best not in x} for b in left]  # anchors are sought inside words, too


def scan(df: DataFrame, keep: list[str], text_col: str = "text", least: int = 80, templates=TEMPLATES, windows=WINDOWS) -> DataFrame:
    """``keep`` and ``n_lines, n_matches, license, dice, licenses``.

    The units of a text are its lines, its sentences (line ends are spaces there), windows of so many consecutive lines as ``windows`` says, its paragraphs (between
    blank lines) and the whole of it. A unit is compared
    with those templates alone whose number of distinct bigrams lies between ``least / (200 - least)`` of its own and the
    inverse: outside these bounds even a contained text stays below ``least`` percent. Texts and units without any of the ``anchors`` cannot match and are passed over.
    ``license`` is that of the best match (ties: that with more shared bigrams, then the first name), ``licenses`` all names matched, sorted; ``n_matches`` counts
    distinct units' matches. Without a match they are null, 0.0 and empty. Null and empty texts have no units; very long texts are judged whole. Rows are judged one by one, so
    repeats repeat and an empty table gives none. ``keep`` must not hold names of the results; other columns of ``df`` may have any name.
    """
    sizes = [len(bigrams(normal_words(t))) for _, t in templates]
    low, high = min(sizes) * least / (200 - least), max(sizes) * (200 - least) / least
    hint = "|".join(a.replace(" ", r"[^\p{L}\p{N}]+") for a in anchors(templates, least))
    raw = F.lower(F.coalesce(F.col(text_col), F.lit("")))
    plain = lambda x: F.regexp_replace(x, r"[^\p{L}\p{N}\n]+", " ")
    none = F.array().cast("array<string>")
    some = F.when(raw.rlike(hint), raw)
    text = plain(some)
    lines = F.split(text, "\n")
    at = F.sequence(F.lit(1), F.size("_l"))

    def grouped(n: int) -> Column:
        """Windows of ``n`` lines of which one holds an anchor."""
        inside = F.filter(at, lambda k: (k + (n - 1) <= F.size("_l")) & F.exists(F.slice("_a", k, n), lambda x: x))
        return F.transform(inside, lambda k: F.array_join(F.slice("_l", k, n), " "))

    units = F.concat(
        F.col("_l"), *map(grouped, windows),
        F.transform(F.split("_some", r"[.!?:;]\s+|\n\s*\n"), plain),
        F.filter(F.split("_text", r"\n\s*\n"), lambda x: x.contains("\n")),
        F.filter(F.array("_text"), lambda x: x.rlike(r"\n\s*\n")),
    )
    first = df.select(*keep, F.size(F.array_remove(F.split(plain(raw), "\n"), "")).alias("_lines"), lines.alias("_l"), some.alias("_some"), text.alias("_text"))
    first = first.withColumn("_a", F.transform("_l", lambda x: x.rlike(hint)))
    held = first.select(*keep, "_lines", F.when(F.col("_some").isNotNull(), units).alias("_units"))
    # words come by one space each, so counting spaces bounds the number of distinct bigrams from above
    words = F.filter(F.transform(F.filter("_units", lambda x: x.rlike(hint)), lambda x: F.trim(F.regexp_replace(x, r"\s+", " "))), lambda x: F.length(x) - F.length(F.replace(x, F.lit(" "))) >= low)
    grams = F.transform(
        F.transform(F.array_distinct(words), lambda x: F.split(x, " ")),
        lambda w: F.array_distinct(F.zip_with(F.slice(w, 1, F.size(w) - 1), F.slice(w, 2, F.size(w) - 1), lambda a, b: F.concat(a, F.lit(" "), b))),
    )
    one = held.select(*keep, "_lines", grams.alias("_grams"))
    one = one.withColumn("_grams", F.filter("_grams", lambda g: F.size(g) <= high)).withColumn("_templates", F.when(F.size("_grams") > 0, _templates(templates)))

    def dice(g: Column) -> Column:
        fits = F.filter("_templates", lambda t: (t["n"] * (200 - least) >= F.size(g) * least) & (F.size(g) * (200 - least) >= t["n"] * least))
        scored = F.transform(fits, lambda t: F.struct(F.size(F.array_intersect(g, t["b"])).alias("shared"), (F.size(g) + t["n"]).alias("both"), t["name"].alias("name")))
        return F.filter(scored, lambda s: s["shared"] * 200 >= s["both"] * least)

    found = one.withColumn("_found", F.when(F.size("_grams") > 0, F.flatten(F.transform("_grams", dice))))
    best = F.array_min(F.transform("_found", lambda s: F.struct((-(s["shared"] * 2 / s["both"])).alias("less"), (-s["shared"]).alias("fewer"), s["name"].alias("name"))))
    return found.select(
        *keep,
        F.col("_lines").cast("long").alias("n_lines"),
        F.coalesce(F.size("_found"), F.lit(0)).cast("long").alias("n_matches"),
        best["name"].alias("license"),
        F.coalesce(-best["less"], F.lit(0.0)).alias("dice"),
        F.coalesce(F.sort_array(F.array_distinct(F.transform("_found", lambda s: s["name"]))), none).alias("licenses"),
    )


def oracle(least: int = 80, templates=TEMPLATES, windows=WINDOWS) -> str:
    """DuckDB SQL of ``scan`` on ``documents``: every unit with every template, without pruning."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    rows = ", ".join(f"({quote(name)}, [{', '.join(map(quote, bigrams(normal_words(text))))}])" for name, text in templates)
    grouped = "".join(f", list_transform(range(1, len(l) - {n} + 2), lambda k: array_to_string(l[k:k + {n - 1}], ' '))" for n in windows)
    flat = "list_concat(" * (len(windows) + 3) + "l"
    parts = [*(x.strip() for x in grouped.split(", list_transform")[1:])]
    units = flat + "".join(f", list_transform{x})" for x in parts)
    return rf"""
WITH tpl(name, b) AS (VALUES {rows}),
d AS (SELECT doc_id, lower(coalesce(text, '')) AS r, regexp_replace(lower(coalesce(text, '')), '[^\p{{L}}\p{{N}}\n]+', ' ', 'g') AS t FROM documents),
e AS (SELECT doc_id, r, t, string_split(t, chr(10)) AS l FROM d),
u AS (SELECT doc_id, unnest({units},
    list_transform(regexp_split_to_array(r, '[.!?:;]\s+|\n\s*\n'), lambda x: regexp_replace(x, '[^\p{{L}}\p{{N}}\n]+', ' ', 'g'))),
    list_filter(regexp_split_to_array(t, '\n\s*\n'), lambda x: contains(x, chr(10)))), list_filter([t], lambda x: regexp_matches(x, '\n\s*\n')))) AS unit FROM e),
w AS (SELECT DISTINCT doc_id, list_filter(regexp_split_to_array(unit, '\s+'), lambda x: x <> '') AS ws FROM u),
g AS (SELECT doc_id, list_distinct(list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1])) AS g FROM w WHERE len(ws) > 1),
m AS (SELECT doc_id, name, len(list_intersect(g, b)) AS shared, len(g) + len(b) AS both_sizes FROM g JOIN tpl ON len(b) * {200 - least} >= len(g) * {least} AND len(g) * {200 - least} >= len(b) * {least}),
f AS (SELECT doc_id, count(*) AS n_matches, arg_min(name, (-(shared * 2 / both_sizes), -shared, name)) AS license, max(shared * 2 / both_sizes) AS dice, list_sort(list_distinct(list(name))) AS licenses FROM m WHERE shared * 200 >= both_sizes * {least} GROUP BY doc_id)
SELECT d.doc_id, len(list_filter(string_split(t, chr(10)), lambda x: x <> ''))::BIGINT AS n_lines, coalesce(n_matches, 0) AS n_matches, license,
       coalesce(dice, 0e0) AS dice, coalesce(licenses, []::VARCHAR[]) AS licenses
FROM d LEFT JOIN f USING (doc_id)"""
