"""Licence scans: sparse TF-IDF cosine to templates, then inheritance along directories.

Each text is read whole. Its units are lines, sentences of lines and runs of
comment lines; the file as a whole is a unit too. A unit is compared with the
templates by the cosine of sparse TF-IDF vectors, whose document frequencies are
those of the templates; terms of no template weigh as the rarest. Units without a
telling term are skipped, which is exact: telling terms are chosen so that the
rest of any template is too short a vector to reach the threshold.

Whole files are compared with whole texts too: those of short licences and the usual
headers of long ones. The full texts of long licences and wrapped headers inside
other text are known by forms: the words of a title, grant or header, found in the
words of the whole text whatever its line ends and comment marks. A form decides
for a file with a licence's name, where the first form in the text counts, and for
any other text whose units give no licence. Its score is 1.

A file that is a licence as a whole sets the licence of its directory. A file
without a licence of its own inherits that of its nearest ancestor directory, by
joins of distinct directories on their ancestors' paths.

Edge cases: null and empty texts have no licence of their own; a null path
inherits nothing; ties go to the first licence by name; repeated rows are scanned
alike; columns of the input, whatever their names, are kept but for the text and
``license``, ``origin`` and ``score``; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DoubleType, StringType, StructType

from .common import cut, join_skewed, pieces

#: Notices by licence, in words of our own where the usual notice is long.
TEMPLATES = {
    "AGPL-3.0": ["licensed under the GNU Affero General Public License version 3", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3"],
    "Apache-2.0": ["Licensed under the Apache License, Version 2.0", "Apache License Version 2.0", "SPDX-License-Identifier: Apache-2.0", "you may not use this file except in compliance with the Apache License Version 2.0"],
    "BSD-2-Clause": ["SPDX-License-Identifier: BSD-2-Clause", "licensed under the simplified BSD 2-Clause License"],
    "BSD-3-Clause": ["SPDX-License-Identifier: BSD-3-Clause", "licensed under the BSD 3-Clause License", "governed by a BSD-style license found in the LICENSE file", "Redistribution and use in source and binary forms with or without modification are permitted"],
    "CC-BY-4.0": ["licensed under CC BY 4.0", "licensed under a Creative Commons Attribution 4.0 International License"],
    "CC-BY-NC-4.0": ["licensed under CC BY-NC 4.0", "licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"],
    "CC-BY-SA-4.0": ["licensed under CC BY-SA 4.0", "licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"],
    "CC0-1.0": ["dedicated to the public domain under CC0 1.0 Universal", "SPDX-License-Identifier: CC0-1.0"],
    "GPL-2.0": ["licensed under the GNU General Public License, version 2", "SPDX-License-Identifier: GPL-2.0"],
    "GPL-3.0": ["licensed under the GNU General Public License, version 3", "SPDX-License-Identifier: GPL-3.0", "GNU GENERAL PUBLIC LICENSE Version 3"],
    "ISC": ["released under the ISC License", "SPDX-License-Identifier: ISC"],
    "LGPL-3.0": ["licensed under the GNU Lesser General Public License, version 3", "SPDX-License-Identifier: LGPL-3.0"],
    "MIT": ["Released under the MIT License", "Licensed under the MIT License", "SPDX-License-Identifier: MIT", "The MIT License", "Permission is hereby granted free of charge to any person obtaining a copy of this software"],
    "MPL-2.0": ["subject to the terms of the Mozilla Public License version 2.0", "SPDX-License-Identifier: MPL-2.0"],
    "Unlicense": ["free and unencumbered software released into the public domain", "SPDX-License-Identifier: Unlicense"],
}

_WARRANTY = """THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN
ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_BSD_HEAD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials
provided with the distribution."""
_BSD_TAIL = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED
WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT,
INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS
INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE
OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_GNU = """This program is free software: you can redistribute it and/or modify it under the terms of the GNU {kind}General Public License as published by the Free Software
Foundation, either version {v} of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY;
without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU {kind}General Public License for more details. You should have received a copy
of the GNU {kind}General Public License along with this program. If not, see www.gnu.org licenses."""
#: Fixed texts: whole licences that are short, and the usual headers of the long ones.
WHOLE = {
    "MIT": f"""MIT License Copyright (c) Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"),
to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software,
and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software. {_WARRANTY}""",
    "BSD-2-Clause": f"BSD 2-Clause License Copyright (c) All rights reserved. {_BSD_HEAD} {_BSD_TAIL}",
    "BSD-3-Clause": f"""BSD 3-Clause License Copyright (c) All rights reserved. {_BSD_HEAD} 3. Neither the name of the copyright holder nor the names of its contributors may be used to
endorse or promote products derived from this software without specific prior written permission. {_BSD_TAIL}""",
    "ISC": """ISC License Copyright (c) Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above
copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING
FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.""",
    "Unlicense": f"""This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either
in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this
software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and
successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. {_WARRANTY}""",
    "Zlib": """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this
software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following
restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in
the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution.""",
    "Apache-2.0": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at
www.apache.org licenses LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES
OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.""",
    "MPL-2.0": """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at
mozilla.org MPL 2.0.""",
    "GPL-2.0": _GNU.format(kind="", v="2"), "GPL-3.0": _GNU.format(kind="", v="3"), "LGPL-2.1": _GNU.format(kind="Lesser ", v="2.1"), "LGPL-3.0": _GNU.format(kind="Lesser ", v="3"),
    "AGPL-3.0": _GNU.format(kind="Affero ", v="3"),
}

#: Words of ordinary prose; they become telling terms only if the others do not suffice.
PLAIN = frozenset("a and any are by copy except file found free in into is may not of person public released source style subject terms the this to under use version with you general forms".split())
WORD = re.compile(r"[^\W_]+(?:\.[0-9]+)*")
COMMENT = re.compile(r"^\s*(?:#+|//+|/\*+|\*+/?|;+|--|<!--|%+|\"\"\")\s?")
SENTENCE = re.compile(r"(?<=[.;!?])\s+")
#: Names of licence files.
FILE_NAME = re.compile(r"(?:^|/)(?:un)?(?:licen[sc]e|copying|copyright|notice)[^/]*$", re.I)
#: Least cosine of a unit, and of a whole file that counts as a licence file: with such a name, and with another.
UNIT, FILE, NAMELESS = 0.6, 0.8, 0.95


#: Titles, grants and headers as words in order, {v} being a version; the name takes the version where it has a place for it.
FORMS = [
    ("AGPL-{v}", r"gnu affero general public license (?:as published by the free software foundation )?(?:(?:either|and only) )?version {v}"),
    ("LGPL-{v}", r"gnu (?:lesser|library) general public license (?:as published by the free software foundation )?(?:(?:either|and only) )?version {v}"),
    ("GPL-{v}", r"gnu general public license (?:as published by the free software foundation )?(?:(?:either|and only) )?version {v}"),
    ("AGPL-{v}", r"terms of version {v} of the gnu affero general public license"),
    ("LGPL-{v}", r"terms of version {v} of the gnu (?:lesser|library) general public license"),
    ("GPL-{v}", r"terms of version {v} of the gnu general public license"),
    ("GFDL-{v}", r"gnu free documentation license version {v}"),
    ("MPL-{v}", r"mozilla public license (?:v|version) ?{v}"),
    ("Apache-{v}", r"apache license version {v}"),
    ("CC0-1.0", r"cc0 1\.0 universal"),
    ("CC-BY-{v}", r"(?:creative commons )?attribution {v} international"),
    ("CC-BY-SA-{v}", r"(?:creative commons )?attribution sharealike {v} international"),
    ("CC-BY-NC-{v}", r"(?:creative commons )?attribution noncommercial {v} international"),
    ("MIT", r"permission is hereby granted free of charge to any person obtaining a copy"),
    ("ISC", r"permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee is hereby granted"),
    ("BSD", r"redistribution and use in source and binary forms with or without modification are permitted"),
    ("Zlib", r"permission is granted to anyone to use this software for any purpose"),
    ("Unlicense", r"free and unencumbered software released into the public domain"),
]
FORM = re.compile(r"\b(?:" + "|".join(f"(?P<f{k}>{p.replace('{v}', rf'(?P<v{k}>[0-9](?:[.][0-9])?)')})" for k, (_, p) in enumerate(FORMS)) + r")\b")
#: A text without any of these words has no form.
FORM_WORDS = ("license", "permission", "redistribution", "unencumbered", "attribution", "cc0")


def form(text: str) -> str | None:
    """The licence of the first title, grant or header in the text."""
    lower = text.lower()
    if not any(w in lower for w in FORM_WORDS):
        return None
    words = " ".join(WORD.findall(lower))
    m = FORM.search(words)
    if not m:
        return None
    k = next(k for k in range(len(FORMS)) if m[f"f{k}"])
    if FORMS[k][0] == "BSD":
        return "BSD-3-Clause" if re.search(r"\b(?:neither the names? of|names? of .{1,80} may not be used to endorse)\b", words[m.end() :]) else "BSD-2-Clause"
    version = m.groupdict().get(f"v{k}") or ""
    return FORMS[k][0].replace("{v}", version if "." in version else version + ".0")


def terms(text: str) -> Counter:
    return Counter(WORD.findall(text.lower()))


class Index:
    """Template vectors with their terms' weights. ``whole`` is the index of whole texts, which files and runs of comment lines are compared with."""

    def __init__(self, templates: dict[str, list[str]] | None = None, least: float = UNIT, whole: dict[str, str] | None = WHOLE):
        self.whole = Index({name: [t] for name, t in whole.items()}, least, None) if whole else None
        named = sorted((name, t) for name, texts in (templates or TEMPLATES).items() for t in texts)
        counts = [(name, terms(t)) for name, t in named]
        seen = Counter(w for _, c in counts for w in c)
        self.rarest = math.log(1 + len(counts)) + 1
        self.idf = {w: math.log((1 + len(counts)) / (1 + n)) + 1 for w, n in seen.items()}
        self.postings: dict[str, list[tuple[int, float]]] = {}
        self.names = [name for name, _ in counts]
        lengths = []
        for k, (_, c) in enumerate(counts):
            weights = {w: n * self.idf[w] for w, n in c.items()}
            lengths.append(math.sqrt(sum(x * x for x in weights.values())))
            for w, x in weights.items():
                self.postings.setdefault(w, []).append((k, x / lengths[k]))
        # Terms by weight until what is left of every template is shorter than the threshold.
        rest = [1.0] * len(counts)
        telling = set()
        for w in sorted(self.postings, key=lambda w: (w in PLAIN, -max(x for _, x in self.postings[w]), w)):
            if max(rest) < least**2 * 0.999:
                break
            if any(rest[k] >= least**2 * 0.999 for k, _ in self.postings[w]):
                telling.add(w)
                for k, x in self.postings[w]:
                    rest[k] -= x * x
        self.telling = re.compile(r"(?<![^\W_])(?:" + "|".join(re.escape(w) for w in sorted(telling, key=lambda w: (-len(w), w))) + r")(?![^\W_])", re.I)

    def best(self, counts: Counter) -> tuple[float, str]:
        """(cosine, licence) of the nearest template; the first by name among equals."""
        total, dots = 0.0, {}
        for w, n in counts.items():
            x = n * self.idf.get(w, self.rarest)
            total += x * x
            for k, y in self.postings.get(w, ()):
                dots[k] = dots.get(k, 0.0) + x * y
        if not dots:
            return 0.0, ""
        k = min(dots, key=lambda k: (-round(dots[k], 12), k))
        return dots[k] / math.sqrt(total), self.names[k]


def units(text: str, telling: re.Pattern) -> list[str]:
    """Lines that hold a telling term, their sentences, and the runs of comment lines around them."""
    found, run, hit = [], [], False
    at, n = 0, len(text)
    while at <= n:
        m = telling.search(text, at)
        if not m:
            break
        start, end = text.rfind("\n", 0, m.start()) + 1, text.find("\n", m.end())
        end = n if end < 0 else end
        line = text[start:end]
        found.append(line)
        found += [s for s in SENTENCE.split(line) if s != line and telling.search(s)]
        at = end + 1
    lines = text.split("\n") if found and any(COMMENT.match(f) for f in found) else []
    for line in [*lines, ""]:
        if COMMENT.match(line):
            body = COMMENT.sub("", line)
            run.append(body)
            hit = hit or bool(telling.search(body))
            continue
        if hit and len(run) > 1:
            found.append(" ".join(run))
        run, hit = [], False
    return found


def judge(text: str | None, index: Index, path: str | None = None, least: float = UNIT) -> tuple[str | None, float, bool]:
    """(licence, cosine, is a licence file) of a text.

    First the whole text against whole licences; then, by name, the first form of a licence file, or units against notices; then forms of other files. A form
    settles the version or clause between whole texts that are nearly the same, and is sought in any text that resembles one.
    """
    named = bool(path and FILE_NAME.search(path))
    if not text:
        return None, 0.0, False
    known = form(text)
    counts = terms(text) if known or named else None  # a whole licence has a form
    if index.whole and counts:
        score, name = index.whole.best(counts)
        if score >= (FILE if named else NAMELESS):
            return (known, 1.0, True) if known and known.split("-")[0] == name.split("-")[0] else (name, score, True)
    if named and known:
        return known, 1.0, True
    found = by_cosine(text, index, FILE if named else NAMELESS, least, counts)
    return (known, 1.0, False) if found[0] is None and known else found


def by_cosine(text: str, index: Index, whole: float, least: float, counts: Counter | None = None) -> tuple[str | None, float, bool]:
    """As ``judge``, by the templates alone."""
    if not index.telling.search(text):
        return None, 0.0, False
    score, name = max(((s, n) for s, n in (index.best(terms(u)) for u in units(text, index.telling))), key=lambda x: (round(x[0], 12), [-ord(c) for c in x[1]]), default=(0.0, ""))
    all_score, all_name = index.best(counts or terms(text))
    if all_score >= whole:
        return (name, score, True) if score >= least else (all_name, all_score, True)
    return (name, score, False) if score >= least else (None, score, False)


def directory(path):
    """Everything before the last slash; null for a path without one."""
    return F.when(F.contains(path, F.lit("/")), F.regexp_replace(path, r"/[^/]*$", ""))


def scan_licenses(files: DataFrame, path: str = "path", text: str = "text", templates: dict[str, list[str]] | None = None) -> DataFrame:
    """The other columns of ``files`` with license, origin (own, file, inherited or null) and score."""
    index = Index(templates)
    others = [c for c in files.columns if c not in (text, "license", "origin", "score")]
    place = others.index(path)
    rows = files.select(*[files[c] for c in others], files[text].cast("string").alias("_license_body"))

    def run(batches):
        for batch in batches:
            for part, texts in pieces(batch, len(others)):  # some rows at a time, by their size
                made = [judge(t, index, p) for t, p in zip(texts, part.column(place).to_pylist(), strict=True)]
                columns = [pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.float64()), pa.array([m[2] for m in made], pa.bool_())]
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *columns], names=[*others, "_license_own", "_license_score", "_license_file"])

    schema = StructType(rows.schema.fields[:-1]).add("_license_own", StringType()).add("_license_score", DoubleType()).add("_license_file", BooleanType())
    judged = cut(rows.mapInArrow(run, schema).withColumn("_license_dir", directory(F.col(path))))
    total = judged.count()
    own, own_dir = F.col("_license_own"), F.col("_license_dir")
    # The licence of a directory is that of its best licence file, the first by name among equals.
    of_dir = judged.where(F.col("_license_file") & own_dir.isNotNull()).groupBy(own_dir.alias("holder")).agg(F.min_by(own, F.struct(-F.col("_license_score"), own)).alias("_license_given"))
    asking = judged.where(own.isNull() & own_dir.isNotNull()).select(own_dir.alias("asked")).distinct()
    parts = F.split("asked", "/")
    ancestors = asking.select("asked", F.inline(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda n: F.struct(n.alias("depth"), F.array_join(F.slice(parts, 1, n), "/").alias("holder")))))
    inherited = ancestors.join(of_dir, "holder").groupBy(F.col("asked").alias("_license_dir")).agg(F.max_by("_license_given", "depth").alias("_license_given"))
    # A directory may hold a third of all files: it then meets its licence in a broadcast.
    sizes = judged.where(own_dir.isNotNull()).groupBy("_license_dir").agg(F.count("*").alias("_license_n")).join(inherited, "_license_dir", "left")
    joined = join_skewed(judged.where(own_dir.isNotNull()), cut(sizes), "_license_dir", "_license_n", total)
    joined = joined.unionByName(judged.where(own_dir.isNull()).withColumn("_license_given", F.lit(None).cast("string")))
    given = F.when(own.isNull(), F.col("_license_given"))
    origin = F.when(own.isNotNull(), F.when(F.col("_license_file"), "file").otherwise("own")).when(given.isNotNull(), "inherited")
    return joined.select(*others, F.coalesce(own, given).alias("license"), origin.alias("origin"), F.col("_license_score").alias("score"))
