"""Licence scans (DataFrame functions only).

Lines, paragraphs and whole texts are normalised to words and compared with licence
templates by Dice's coefficient over distinct word bigrams. For a threshold t,
2|A n B| / (|A| + |B|) >= t implies t/(2-t) <= |A|/|B| <= (2-t)/t, so a template is
looked at only within these size bounds. The templates are a constant of a few
kilobytes in the plan: no join and no exchange.

Defined cases: a null or empty text has no unit and no licence (dice 0.0, nulls for
the rest); ties go to the higher score, then the smaller template name, then the
earlier unit; repeated rows give repeated results; other columns pass through unless
an output has their name.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, hidden, replaced

# Public licence notices, and the text of short permissive licences without names and years.
_WARRANTY = 'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.'
_MIT = 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:'
_BSD = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_BSD_THIRD = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_END = 'THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.'
_ISC = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
_ISC_END = 'THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.'
TEMPLATES = {
    "apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-header": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "bsd-2-clause": "Released under the BSD 2-Clause License.",
    "bsd-3-clause": "Released under the BSD 3-Clause License.",
    "cc-by-4.0": "Licensed under CC BY 4.0.",
    "cc-by-4.0-notice": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0": "Licensed under CC BY-SA 4.0.",
    "cc-by-sa-4.0-notice": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "cc0-1.0": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "gpl-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "gpl-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "isc": f"{_ISC}, provided that the above copyright notice and this permission notice appear in all copies.",
    "isc-text": f"{_ISC}, provided that the above copyright notice and this permission notice appear in all copies. {_ISC_END}",
    "0bsd-text": f"{_ISC}. {_ISC_END}",
    "bsd-2-clause-text": f"{_BSD} {_BSD_END}",
    "bsd-3-clause-text": f"{_BSD} {_BSD_THIRD} {_BSD_END}",
    "mit-text": f"{_MIT} The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. {_WARRANTY}",
    "zlib-text": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "lgpl-3.0": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "mit": "Released under the MIT License.",
    "mit-grant": _MIT,
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "unlicense": "This is free and unencumbered software released into the public domain.",
    "all-rights-reserved": "All rights reserved.",
}


def template_bigrams(text: str) -> list[str]:
    """Distinct bigrams of a template, normalised like the texts; a single word stands for itself."""
    words = re.sub("[^0-9a-z\x80-\U0010ffff]+", " ", text.translate({c: c + 32 for c in range(65, 91)})).strip(" ").split(" ")
    return list(dict.fromkeys([f"{a} {b}" for a, b in zip(words, words[1:])] or words))


def anchor_words(grams: list[str], threshold: float) -> list[str]:
    """Words of a template of which every unit that reaches the threshold has one.

    With |A| in bounds, Dice >= t implies |A n B| >= t/(2-t) |B|, so a unit can miss
    |B| - ceil(t/(2-t) |B|) bigrams at most. The words taken, longest first, touch more
    bigrams than that.
    """
    spare = len(grams) + int(-(len(grams) * threshold / (2 - threshold) - 1e-9) // 1)
    anchors: list[str] = []
    for word in sorted({w for g in grams for w in g.split(" ")}, key=lambda w: (-len(w), w)):
        if sum(any(w in anchors for w in g.split(" ")) for g in grams) > spare:
            break
        anchors.append(word)
    return anchors


def normalised(text: Column) -> Column:
    """Words in lower case (A-Z) of ASCII letters, digits and other scripts, separated by one space."""
    return F.trim(F.regexp_replace(ascii_lower(text), "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+", " "))


def bigrams(words: Column) -> Column:
    """Distinct bigrams of an array of words; a single word stands for itself."""
    pairs = F.zip_with(F.slice(words, F.lit(1), F.size(words) - 1), F.slice(words, F.lit(2), F.size(words) - 1), lambda a, b: F.concat_ws(" ", a, b))
    return F.array_distinct(F.when(F.size(words) > 1, pairs).otherwise(words))


def size_bounds(n: int, threshold: float) -> tuple[int, int]:
    """The least and largest bigram count that a unit may have against a template of ``n``."""
    low, high = n * threshold / (2 - threshold), n * (2 - threshold) / threshold
    return -int(-(low - 1e-9) // 1), int(high + 1e-9)


BEST = "struct<dice:double,name:string,unit:int>"


def license_scan(docs: DataFrame, text: str = "text", threshold: float = 0.8, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """``docs`` with ``license``, ``dice``, ``license_unit`` (number of the line, then paragraph, then the whole
    text, in which it was found), ``n_licenses`` (distinct templates that reach the threshold)."""
    p = hidden(docs, "cm_")
    parts = {name: template_bigrams(body) for name, body in sorted(templates.items())}
    bounds = {name: size_bounds(len(b), threshold) for name, b in parts.items()}
    anchors = sorted({w for b in parts.values() for w in anchor_words(b, threshold)})
    low, high = min(a for a, _ in bounds.values()), max(b for _, b in bounds.values())
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    # Lines, blank-line paragraphs of several lines and the whole text. A unit of n words has n - 1 bigrams
    # at most; a single word stands for itself.
    paragraphs = F.filter(F.split(body, "\\n[\\x20\\t\\r]*\\n", -1), lambda x: x.contains("\n"))
    whole = F.when(body.contains("\n"), F.array(body)).otherwise(F.array().cast("array<string>"))
    units = F.concat(F.split(body, "\n", -1), paragraphs, whole)
    # So many words need so many characters; of longer units the words are counted.
    roomy = F.filter(
        F.transform(units, lambda x, i: F.struct(i.alias("unit"), x.alias("body"))),
        lambda x: F.char_length(x["body"]) >= (1 if low <= 1 else 2 * low + 1),
    )
    wordy = F.transform(roomy, lambda x: F.struct(x["unit"].alias("unit"), F.split(normalised(x["body"]), " ").alias("words")))
    anchored = lambda words: F.arrays_overlap(words, F.array(*map(F.lit, anchors)))
    sized = F.filter(wordy, lambda x: (F.size(x["words"]) > (0 if low <= 1 else low)) & anchored(x["words"]))
    grams = F.transform(sized, lambda x: F.struct(x["unit"].alias("unit"), bigrams(x["words"]).alias("grams")))
    near = F.filter(grams, lambda x: F.size(x["grams"]).between(low, high))

    def scored(x: Column) -> Column:
        n, hits = F.size(x["grams"]), []
        for name, own in parts.items():
            shared = F.size(F.array_intersect(x["grams"], F.array(*map(F.lit, own))))
            dice = F.when(n.between(*bounds[name]), 2.0 * shared / (n + len(own)))
            hits.append(F.struct(dice.alias("dice"), F.lit(name).alias("name"), x["unit"].alias("unit")))
        return F.filter(F.array(*hits), lambda h: h["dice"] >= threshold)

    some = anchored(F.split(normalised(body), " "))
    rows = docs.withColumn(f"{p}hits", F.when(some, F.flatten(F.transform(near, scored))).otherwise(F.array().cast(f"array<{BEST}>")))
    better = lambda a, b: (b["dice"] > a["dice"]) | ((b["dice"] == a["dice"]) & (b["name"] < a["name"]))
    first = F.struct(F.lit(0.0).alias("dice"), F.lit(None).cast("string").alias("name"), F.lit(None).cast("int").alias("unit"))
    best = F.aggregate(f"{p}hits", first, lambda a, b: F.when(better(a, b), b).otherwise(a))
    rows = rows.withColumn(f"{p}best", best)
    names = F.array_distinct(F.transform(f"{p}hits", lambda h: h["name"]))
    out = replaced(
        rows,
        license=F.col(f"{p}best")["name"],
        dice=F.col(f"{p}best")["dice"],
        license_unit=F.col(f"{p}best")["unit"],
        n_licenses=F.size(names).cast("long"),
    )
    return out.drop(*[c for c in out.columns if c.startswith(p)])
