"""License scanning: TF-IDF cosine to templates, then inheritance from the nearest directory.

Units of a text are blocks of neighbouring lines: each line that mentions licensing opens blocks of BLOCKS lines (comment
marks are cut off, so wrapped notices read as one), and the whole text is a unit too.  A unit and a template are sparse vectors of term
frequency times inverse document frequency over the templates; a word that no template has counts in the unit's norm with
the largest idf.  The dot products are one equi-join with the template weights, a table of fixed
size.  A document has the license of its best unit if the cosine reaches the bound.  Identifier lines (``SPDX-License-Identifier: ...``)
name their license outright.  A document is a licence file of its directory if its whole text is close to a template, or if it opens
with a block that is close to a template and the path's last part is a name of FILE_NAMES (licences of many pages are
known by their openings).  Documents without a license of their own inherit from the nearest ancestor directory that has one, found by joining
each path's ancestors with the directories' licenses.

DataFrame functions only.  Cases: null and empty texts have no license of their own but inherit;
ties go to the license that sorts first; a null path has no directory; rows that repeat a doc_id and
path are one document with all their texts; a null doc_id is an id like another; empty tables give empty results; extra columns are ignored.
"""
from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_NO_WARRANTY = ("THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. "
                "IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, "
                "WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.")
_BSD_END = ("THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF "
            "MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, "
            "EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED "
            "AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED "
            "OF THE POSSIBILITY OF SUCH DAMAGE.")
_BSD_2 = ("Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must "
          "retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of "
          "conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.")
_BSD_3 = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
#: License, a notice or opening that names it.
TEMPLATES = [
    ("MIT", "Released under the MIT License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("LGPL-3.0", "Licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "Licensed under the GNU Affero General Public License, version 3."),
    ("BSD-3-Clause", "Distributed under the BSD 3-Clause License."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met. Neither the name of the copyright holder nor the names of its contributors may be used to endorse products."),
    ("BSD-2-Clause", "Distributed under the BSD 2-Clause License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-SA-4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    ("CC0-1.0", "To the extent possible under law, the author has waived all copyright under Creative Commons Zero 1.0; dedicated to the public domain."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    ("MIT", "MIT License. Copyright (c). Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("ISC", "ISC License. Copyright (c). Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. " + _NO_WARRANTY),
    ("BSD-2-Clause", "BSD 2-Clause License. Copyright (c). All rights reserved. " + _BSD_2 + " " + _BSD_END),
    ("BSD-3-Clause", "BSD 3-Clause License. Copyright (c). All rights reserved. " + _BSD_2 + " " + _BSD_3 + " " + _BSD_END),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("Apache-2.0", "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/ TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION 1. Definitions."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see http://www.gnu.org/licenses/."),
    ("GPL-2.0", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program; if not, write to the Free Software Foundation, Inc., 51 Franklin Street, Fifth Floor, Boston, MA 02110-1301 USA."),
    ("GPL-3.0", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007 Copyright (C) 2007 Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed. Preamble"),
    ("GPL-2.0", "GNU GENERAL PUBLIC LICENSE Version 2, June 1991 Copyright (C) 1989, 1991 Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed. Preamble"),
    ("LGPL-3.0", "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007 Copyright (C) 2007 Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed."),
    ("AGPL-3.0", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007 Copyright (C) 2007 Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed. Preamble"),
    ("MPL-2.0", "Mozilla Public License Version 2.0 1. Definitions"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."),
    ("Unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."),
    ("CC0-1.0", "Creative Commons Legal Code CC0 1.0 Universal. CREATIVE COMMONS CORPORATION IS NOT A LAW FIRM AND DOES NOT PROVIDE LEGAL SERVICES."),
]
#: Licenses that identifier lines may name; longer names first, so that one inside another is not taken for it.
IDENTIFIERS = ["AGPL-3.0", "Apache-2.0", "BSD-2-Clause", "BSD-3-Clause", "CC-BY-SA-4.0", "CC-BY-4.0", "CC0-1.0", "GPL-2.0", "GPL-3.0", "ISC", "LGPL-3.0", "MIT", "MPL-2.0", "Unlicense"]
IDENTIFIER = r"(?i)SPDX-License-Identifier:\s*\(?([A-Za-z0-9.+-]+)"
#: A line that could be a notice.
TRIGGER = "(?i)licen[cs]e|copyright|spdx|redistribut|public domain|hereby granted|free software|unencumbered|permission to use"
#: Lines in the blocks that a trigger line opens.
BLOCKS = (1, 2, 4, 8, 16, 32)
#: Names of licence files, without endings and in lower case.
FILE_NAMES = "^(licen[cs]e|copying|copyright|unlicense|notice)([-_.].*)?$"
_TOKEN = re.compile(r"[a-z0-9.]*[a-z0-9]")


def tokens(text: str) -> list[str]:
    return _TOKEN.findall(text.lower())


def template_weights(templates=None) -> tuple[list[tuple[int, str, str, float]], dict[str, float], float]:
    """(template, license, token, unit-length weight) rows, idf by token, and the idf of unknown tokens."""
    templates = templates or TEMPLATES
    bags = [Counter(tokens(t)) for _, t in templates]
    df = Counter(w for b in bags for w in b)
    idf = {w: math.log((1 + len(bags)) / (1 + n)) + 1 for w, n in df.items()}
    rows = []
    for k, ((name, _), b) in enumerate(zip(templates, bags, strict=True)):
        norm = math.sqrt(sum((c * idf[w]) ** 2 for w, c in b.items()))
        rows += [(k, name, w, c * idf[w] / norm) for w, c in sorted(b.items())]
    return rows, idf, math.log(1 + len(bags)) + 1


def unit_tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(r"[a-z0-9.]*[a-z0-9]"), F.lit(0))


def best_templates(units: DataFrame) -> DataFrame:
    """(unit, license, score) of the nearest template of each row (unit, text); scores rounded to 9 places."""
    spark = units.sparkSession
    rows, idf, unknown = template_weights()
    weights = F.broadcast(spark.createDataFrame(rows, "template int, license string, token string, w double"))
    idfs = F.broadcast(spark.createDataFrame(sorted(idf.items()), "token string, idf double"))
    tf = units.select("unit", F.explode(unit_tokens(F.col("text"))).alias("token")).groupBy("unit", "token").agg(F.count(F.lit(1)).alias("tf"))
    tf = tf.join(idfs, "token", "left").withColumn("x", F.col("tf") * F.coalesce("idf", F.lit(unknown))).select("unit", "token", "x")
    norm = tf.groupBy("unit").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    dots = tf.join(weights, "token").groupBy("unit", "template", "license").agg(F.sum(F.col("x") * F.col("w")).alias("dot"))
    scored = dots.join(norm, "unit").select("unit", "license", F.round(F.col("dot") / F.col("norm"), 9).alias("score"))
    top = scored.groupBy("unit").agg(F.min(F.struct((-F.col("score")).alias("s"), "license")).alias("m"))
    return top.select("unit", F.col("m.license").alias("license"), (-F.col("m.s")).alias("score"))


def ancestors(directory: Column) -> Column:
    """All ancestors of a directory, itself and the top (empty) one included, nearest last."""
    parts = F.split(directory, "/")
    below = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda k: F.array_join(F.slice(parts, 1, k), "/"))
    return F.when(directory == "", F.array(F.lit(""))).otherwise(F.concat(F.array(F.lit("")), below))


def default_path() -> Column:
    """Documents carry no path: a tree of source, language and blocks of ids stands in for one."""
    return F.concat_ws("/", F.coalesce("source", F.lit("none")), F.coalesce("lang", F.lit("none")),
                       (F.col("doc_id") / 4096).cast("long").cast("string"), (F.col("doc_id") / 64).cast("long").cast("string"), F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))


def units_of(hit: DataFrame) -> DataFrame:
    """(unit, text) of documents (doc, text): blocks of lines from each trigger line on, and whole texts; equal units of a document once."""
    lines = F.transform(F.filter(F.split("text", "\n"), lambda x: F.trim(x) != ""), lambda x: F.regexp_replace(x, r"^[\s#/*;%!<>|-]+|[\s*/#|>-]+$", ""))
    cut = hit.select("doc", "text", lines.alias("lines"))
    # the lines that open blocks, each with the lines of its longest block: linear in the text
    hits = F.filter(F.transform("lines", lambda x, i: F.when(x.rlike(TRIGGER), i)), lambda i: i.isNotNull())
    at = cut.withColumn("hits", hits).select("doc", F.explode(F.transform("hits", lambda i: F.struct(i.alias("at"), F.slice("lines", i + 1, F.lit(BLOCKS[-1])).alias("block")))).alias("h")).select("doc", "h.at", "h.block")
    blocks = at.select("doc", "at", F.explode(F.array(*[F.concat_ws("\n", F.slice("block", F.lit(1), F.lit(n))) for n in BLOCKS])).alias("text"))
    opens = F.col("at") <= 2
    blocks = blocks.select(F.struct("doc", F.when(opens, "opening").otherwise("header").alias("kind"), F.xxhash64("text").alias("part")).alias("unit"), "text")
    whole = cut.select(F.struct("doc", F.lit("file").alias("kind"), F.xxhash64("text").alias("part")).alias("unit"), "text")
    return blocks.unionByName(whole).dropDuplicates(["unit"])


def identified(hit: DataFrame) -> DataFrame:
    """(doc, license) of documents with identifier lines."""
    named = hit.select("doc", F.explode(F.regexp_extract_all("text", F.lit(IDENTIFIER), F.lit(1))).alias("name"))
    known = F.coalesce(*[F.when(F.lower("name").startswith(x.lower()), F.lit(x)) for x in IDENTIFIERS])
    return named.select("doc", known.alias("license")).where("license is not null")


def scan_licenses(docs: DataFrame, path: Column | None = None, header: float = 0.6, whole: float = 0.6) -> DataFrame:
    """(doc_id, path, license, score, origin, inherited_from); origin is file, header, inherited or none."""
    base = docs.select("doc_id", "text", (default_path() if path is None else path).alias("path"))
    hit = base.where(F.col("text").rlike(TRIGGER)).select(F.struct("doc_id", "path").alias("doc"), "text")
    best = best_templates(units_of(hit)).select(F.col("unit.doc").alias("doc"), F.col("unit.kind").alias("kind"), "license", "score")
    bound = F.when(F.col("kind") == "file", F.lit(whole)).otherwise(F.lit(header))
    passed = best.where(F.col("score") >= bound).unionByName(identified(hit).select("doc", F.lit("header").alias("kind"), "license", F.lit(1.0).alias("score")))
    named = F.lower(F.regexp_replace(F.col("doc.path"), "^.*/", "")).rlike(FILE_NAMES)
    is_file = F.coalesce((F.col("kind") == "file") | ((F.col("kind") == "opening") & named), F.lit(False))
    top = passed.withColumn("is_file", is_file).groupBy("doc").agg(F.min(F.struct((-F.col("score")).alias("s"), "license")).alias("m"), F.max("is_file").alias("is_file"))
    own = top.select("doc", F.col("m.license").alias("own"), (-F.col("m.s")).alias("own_score"), "is_file")
    folder = lambda p: F.when(p.contains("/"), F.regexp_replace(p, "/[^/]*$", "")).when(p.isNotNull(), F.lit(""))
    dirs = own.where("is_file and doc.path is not null").groupBy(folder(F.col("doc.path")).alias("dir")).agg(F.min(F.struct((-F.col("own_score")).alias("s"), "own")).alias("m")).select("dir", F.col("m.own").alias("dir_license"))
    docs_at = base.select(F.struct("doc_id", "path").alias("doc")).distinct()
    # directories, not documents, look for their nearest licensed ancestor
    places = docs_at.where("doc.path is not null").select(folder(F.col("doc.path")).alias("place")).distinct()
    up = places.select("place", F.posexplode(ancestors(F.col("place"))).alias("depth", "dir"))
    near = up.join(dirs, "dir").groupBy("place").agg(F.max(F.struct("depth", "dir", "dir_license")).alias("n"))
    a, o = docs_at.alias("a"), own.alias("o")
    j = a.join(o, F.col("a.doc").eqNullSafe(F.col("o.doc")), "left").withColumn("at", folder(F.col("a.doc.path")))
    j = j.join(near, F.col("at") == F.col("place"), "left")
    has, inherits = F.col("own").isNotNull(), F.col("n").isNotNull()
    return j.select(
        F.col("a.doc.doc_id").alias("doc_id"), F.col("a.doc.path").alias("path"), F.coalesce("own", F.col("n.dir_license")).alias("license"),
        F.coalesce("own_score", F.lit(0.0)).alias("score"),
        F.when(has & F.col("is_file"), "file").when(has, "header").when(inherits, "inherited").otherwise("none").alias("origin"),
        F.when(~has & inherits, F.col("n.dir")).alias("inherited_from"))


def query(docs: DataFrame) -> DataFrame:
    return scan_licenses(docs)
