"""License scans: sparse TF-IDF cosine to templates, then inheritance from the nearest ancestor directory.

Units of a text with a licence cue are scored: the whole file (when its name is a licence file's or cue sentences are half
of its words or more), the header (the comment lines at its top), each block of lines that holds a cue, and each sentence
that does, within lines and across joined lines. Comment marks are taken off first. The templates are whole headers, whole
short licences, title blocks of long ones, and usual sentences. Equal units are scored once, under a 128-bit digest: their
terms meet the templates' in a broadcast join (the templates are a fixed list below), products are summed per unit and
template, and the best cosine above ``LEAST`` names the licence. A unit is no statement, and is not scored, when more than
two thirds of its distinct terms are in no template: such terms weigh the most, so its cosine would be about 0.58 at most
unless a few known terms repeat far more than in any template. A file's own licence is that of its best whole unit (file,
header or block), or else of its best sentence. A licence file covers its directory. Files without a licence of their own
take that of the nearest directory above them that has one, by joins on path prefixes.

Edge cases. Null and empty texts: no licence of their own, but they inherit. Null paths: nothing to inherit. Ties: the
larger score, then the licence's name; of two licence files in one directory, the larger score, then the smaller path.
Repeated rows: each has its own result, by a row number given at the scan. Very long texts are scanned whole. No rows: no rows. Extra columns
pass through in ``file``, whatever their names.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from attrloom.llm.common import read, saved, words

LEAST = 0.6
_PERMISSION = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"
_DISCLAIMER = "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS AS IS AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
_CONDITIONS = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"
_TWO = "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_THIRD = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_AS_IS = 'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.'
_VERBATIM = "Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed."


def _gnu(program: str, name: str, version: str) -> str:
    """The usual header of a GNU licence."""
    return (
        f"This {program} is free software: you can redistribute it and/or modify it under the terms of the {name} as published by the Free Software Foundation, either version {version} of the License, or (at your option) any later version. "
        f"This {program} is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the {name} for more details. "
        f"You should have received a copy of the {name} along with this {program}. If not, see <https://www.gnu.org/licenses/>."
    )


_GPL, _LGPL, _AGPL = "GNU General Public License", "GNU Lesser General Public License", "GNU Affero General Public License"
#: What states a licence, by its SPDX name: headers, whole short licences, titles of long ones, sentences.
TEMPLATES = {
    "Apache-2.0": [
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
        "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/ TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION",
    ],
    "MIT": [
        "Released under the MIT License.",
        "Licensed under the MIT license.",
        f"{_PERMISSION}.",
        f'MIT License Copyright (c) {_PERMISSION} (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. {_AS_IS}',
    ],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version.", _gnu("program", _GPL, "3"), f"{_GPL} Version 3, 29 June 2007 Copyright (C) 2007 Free Software Foundation, Inc. <https://fsf.org/> {_VERBATIM}"],
    "GPL-2.0": ["This work is licensed under the GNU General Public License, version 2.", _gnu("program", _GPL, "2"), f"{_GPL} Version 2, June 1991 Copyright (C) 1989, 1991 Free Software Foundation, Inc. 51 Franklin Street, Fifth Floor, Boston, MA 02110-1301 USA {_VERBATIM}"],
    "LGPL-2.1": ["This library is free software licensed under the GNU Lesser General Public License, version 2.1.", _gnu("library", _LGPL, "2.1"), f"{_LGPL} Version 2.1, February 1999 Copyright (C) 1991, 1999 Free Software Foundation, Inc. 51 Franklin Street, Fifth Floor, Boston, MA 02110-1301 USA {_VERBATIM}"],
    "LGPL-3.0": ["This library is free software licensed under the GNU Lesser General Public License, version 3.", _gnu("library", _LGPL, "3"), f"{_LGPL} Version 3, 29 June 2007 Copyright (C) 2007 Free Software Foundation, Inc. <https://fsf.org/> {_VERBATIM}"],
    "AGPL-3.0": ["This work is licensed under the GNU Affero General Public License, version 3.", _gnu("program", _AGPL, "3"), f"{_AGPL} Version 3, 19 November 2007 Copyright (C) 2007 Free Software Foundation, Inc. <https://fsf.org/> {_VERBATIM}"],
    "BSD-3-Clause": ["Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.", _CONDITIONS, "Licensed under the BSD 3-Clause License.", f"BSD 3-Clause License Copyright (c) All rights reserved. {_CONDITIONS} {_TWO} {_THIRD} {_DISCLAIMER}"],
    "BSD-2-Clause": ["Licensed under the BSD 2-Clause License.", f"BSD 2-Clause License Copyright (c) All rights reserved. {_CONDITIONS} {_TWO} {_DISCLAIMER}"],
    "ISC": [
        "Licensed under the ISC License.",
        'ISC License Copyright (c) Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.',
    ],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.", "Mozilla Public License Version 2.0 1. Definitions"],
    "EPL-2.0": ["This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0/", "Eclipse Public License - v 2.0 THE ACCOMPANYING PROGRAM IS PROVIDED UNDER THE TERMS OF THIS ECLIPSE PUBLIC LICENSE (AGREEMENT). ANY USE, REPRODUCTION OR DISTRIBUTION OF THE PROGRAM CONSTITUTES RECIPIENT'S ACCEPTANCE OF THIS AGREEMENT."],
    "BSL-1.0": ["Distributed under the Boost Software License, Version 1.0. (See accompanying file LICENSE_1_0.txt or copy at https://www.boost.org/LICENSE_1_0.txt)"],
    "Zlib": [
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution."
    ],
    "Unlicense": ["This is free and unencumbered software released into the public domain.", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."],
    "CC-BY-4.0": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "CC0-1.0": ["Released into the public domain under CC0 1.0.", "To the extent possible under law, the author has waived all copyright and related rights to this work."],
}
CUE = r"(?i)licen[cs]e|spdx|copyright|permission (?:is|to)\b|redistribut|public domain|creative commons"
LICENCE_FILE = r"(?i)(^|/)(licen[cs]e|copying|notice|unlicense)([.-][a-z0-9.-]+)?$"
TERM = r"[a-z0-9]+(?:[.-][a-z0-9]+)*"
SENTENCE_END = r"(?<=[.!?;])(?<![ (]v[.])[ \t]+"
COMMENT = r"^[ \t]*(?:<!--|/\*|\*|//|#|--|;|%|\"\"\"|''')"
MARKS = r"^[ \t]*(?:<!--+|/\*+|\*+/|\*+|//+|#+!?|--+|;+|%+|\"\"\"|''')?[ \t]?|[ \t\r]*(?:\*+/|--+>)?[ \t\r]*$"


def templates() -> list[tuple[str, str, str]]:
    """``(license, template, text)``: the fixed list, and the machine-readable line of each name and of its GNU forms."""
    rows = []
    for name, texts in TEMPLATES.items():
        forms = [name, f"{name}-only", f"{name}-or-later"] if "GPL" in name else [name]
        rows += [(name, f"{name}/{i}", t) for i, t in enumerate([*texts, *(f"SPDX-License-Identifier: {f}" for f in forms)])]
    return rows


def terms(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TERM), F.lit(0))


def template_weights(spark: SparkSession) -> tuple[DataFrame, int]:
    """``(license, template, term, idf, weight)`` with unit vectors, from the fixed list; and the number of templates."""
    rows = templates()
    df = spark.createDataFrame(rows, "license string, template string, text string")
    tf = df.select("license", "template", F.explode(terms(F.col("text"))).alias("term")).groupBy("license", "template", "term").agg(F.count("*").alias("tf"))
    idf = tf.groupBy("term").agg((F.log(F.lit(len(rows) + 1.0) / (F.count("*") + 1)) + 1).alias("idf"))
    w = tf.join(idf, "term").withColumn("x", F.col("tf") * F.col("idf"))
    norm = w.groupBy("template").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    return w.join(norm, "template").select("license", "template", "term", "idf", (F.col("x") / F.col("norm")).alias("weight")), len(rows)


def unit_licenses(units: DataFrame) -> DataFrame:
    """Distinct ``(id, unit)`` to ``(id, license, score)``, where the best cosine is ``LEAST`` or more."""
    spark = units.sparkSession
    weights, n = template_weights(spark)
    weights = saved(weights)  # as many rows as the fixed list has terms
    default = F.log(F.lit(n + 1.0)) + 1  # of terms that no template has
    tf = units.select("id", F.explode(terms(F.col("unit"))).alias("term")).groupBy("id", "term").agg(F.count("*").alias("tf"))
    tf = tf.join(F.broadcast(weights.select("term", "idf").distinct()), "term", "left").withColumn("x", F.col("tf") * F.coalesce("idf", default)).drop("idf")
    norm = tf.groupBy("id").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    dot = tf.join(F.broadcast(weights), "term").groupBy("id", "license", "template").agg(F.sum(F.col("x") * F.col("weight")).alias("dot"))
    score = dot.join(norm, "id").select("id", "license", F.round(F.col("dot") / F.col("norm"), 9).alias("score")).where(F.col("score") >= LEAST)
    best = score.groupBy("id").agg(F.min(F.struct((-F.col("score")).alias("s"), "license")).alias("best"))
    return best.select("id", "best.license", (-F.col("best.s")).alias("score"))


def with_units(files: DataFrame) -> DataFrame:
    """``files(path, text, ...)`` with ``units``, an array of ``(whole, unit)``, and ``states``: its name is a licence file's
    or its cue sentences have half of its words or more."""
    known = F.lit(sorted({t for _, _, text in templates() for t in re.findall(TERM, text.lower())}))
    lines = F.split("text", "\n", -1)
    plain = lambda line: F.regexp_replace(line, MARKS, "")
    cued = lambda texts: F.filter(texts, lambda u: u.rlike(CUE))
    sentences = lambda texts: cued(F.flatten(F.transform(texts, lambda u: F.split(u, SENTENCE_END, -1))))
    none = F.array().cast("array<string>")
    df = files.withColumns({"has_cue": F.coalesce(F.col("text").rlike(CUE), F.lit(False))})
    df = df.withColumn("lines", F.when(F.col("has_cue"), lines).otherwise(none))
    df = df.withColumn("plain", F.transform("lines", plain)).withColumn("marked", F.transform("lines", lambda x: x.rlike(COMMENT)))
    # a blank line goes wherever comment lines meet others, so that blocks hold one kind
    turn = lambda i: (i > 0) & (F.get("marked", i) != F.get("marked", i - 1))
    joined = F.array_join(F.transform("plain", lambda x, i: F.when(turn(i), F.concat(F.lit("\n"), x)).otherwise(x)), "\n")
    blocks = F.transform(F.split(joined, r"\n[ \t]*\n", -1), lambda b: F.replace(b, F.lit("\n"), F.lit(" ")))
    df = df.withColumn("blocks", cued(blocks))
    end = F.array_position(F.transform("lines", lambda x: x.rlike(COMMENT) | (F.trim(x) == "")), False)
    header = F.array_join(F.slice("plain", F.lit(1), F.when(end == 0, F.size("plain")).otherwise((end - 1).cast("int"))), " ")
    in_lines, whole = sentences(F.col("plain")), F.array_join("plain", " ")
    df = df.withColumn("in_lines", in_lines)
    cue_words = F.aggregate("in_lines", F.lit(0), lambda a, s: a + F.size(words(s)))
    df = df.withColumn("states", F.col("has_cue") & (F.coalesce(F.col("path").rlike(LICENCE_FILE), F.lit(False)) | (2 * cue_words >= F.size(words(F.col("text"))))))
    wholes = F.concat(F.when(F.col("states"), F.array(whole)).otherwise(none), F.when(F.size("lines") > 0, F.array(header)).otherwise(none), F.col("blocks"))
    pieces = F.array_union("in_lines", sentences(F.col("blocks")))
    tagged = F.concat(F.transform(F.array_distinct(wholes), lambda u: F.struct(F.lit(True).alias("whole"), u.alias("unit"))), F.transform(pieces, lambda u: F.struct(F.lit(False).alias("whole"), u.alias("unit"))))
    distinct = lambda u: F.array_distinct(terms(u))
    possible = lambda u: (F.size(distinct(u)) > 0) & (3 * F.size(F.array_except(distinct(u), known)) <= 2 * F.size(distinct(u)))
    return df.withColumn("units", F.filter(tagged, lambda t: possible(t["unit"]))).drop("has_cue", "lines", "plain", "marked", "blocks", "in_lines")


def scanned(files: DataFrame) -> DataFrame:
    """``files(path, text, ...)`` to ``file`` (a struct of the other columns), ``path``, ``own_license``, ``own_score``,
    ``is_license_file``, ``license`` and ``inherited``."""
    rest = [F.col(f"`{c}`") for c in files.columns if c not in ("path", "text")]
    file = F.struct(*rest).alias("file") if rest else F.lit(None).cast("string").alias("file")
    df = saved(with_units(files.select(file, "path", "text", F.monotonically_increasing_id().alias("row"))).drop("text"))
    units = df.where(F.size("units") > 0).select("row", F.inline("units")).select("row", "whole", F.unhex(F.md5("unit")).alias("id"), "unit")
    found = saved(unit_licenses(units.dropDuplicates(["id"])))
    best = F.min(F.struct((~F.col("whole")).alias("part"), (-F.col("score")).alias("s"), "license"))
    own = units.drop("unit").join(found, "id").groupBy("row").agg(best.alias("best")).select("row", "best.license", F.col("best.s").alias("s"))
    df = df.join(own.select("row", F.col("license").alias("own_license"), (-F.col("s")).alias("own_score")), "row", "left")
    df = saved(df.withColumn("is_license_file", F.col("own_license").isNotNull() & F.col("states")).drop("units", "states"))
    folder = F.regexp_replace("path", r"/?[^/]*$", "")
    covered = df.where("is_license_file and path is not null").groupBy(folder.alias("folder")).agg(F.min(F.struct((-F.col("own_score")).alias("s"), "path", "own_license"))["own_license"].alias("from_folder"))
    covered = saved(covered)
    # the folders above a path: 'a/b/c.txt' has 'a/b', 'a' and ''
    parts = F.split(folder, "/")
    above = F.transform(F.sequence(F.lit(0), F.size(parts)), lambda k: F.array_join(F.slice(parts, F.lit(1), k), "/"))
    asks = df.where("own_license is null and path is not null").select("row", F.posexplode(above).alias("depth", "folder"))
    near = asks.join(covered, "folder").groupBy("row").agg(F.max_by("from_folder", "depth").alias("from_folder"))
    df = df.join(near, "row", "left")
    return df.select("file", "path", "own_license", "own_score", "is_license_file", F.coalesce("own_license", "from_folder").alias("license"), (F.col("own_license").isNull() & F.col("from_folder").isNotNull()).alias("inherited"))


def query(spark, sf_dir: str) -> DataFrame:
    """Documents as files: their source and language are the folders."""
    path = F.concat_ws("/", F.coalesce("source", F.lit("none")), F.coalesce("lang", F.lit("none")), F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))
    return scanned(read(spark, sf_dir, "documents").select("doc_id", path.alias("path"), "text")).select("file.doc_id", "*").drop("file")
