"""License scans: sparse TF-IDF cosine to templates, then inheritance from the nearest ancestor directory.

Segments that name licensing at all (lines of a file's text, paragraphs of several lines, a licence file's whole text) become sparse
vectors: term counts times the inverse document frequency among the templates, with a term of no template at the
greatest such weight. A file's own licence is the template of greatest cosine over its segments, if at least
THRESHOLD. A file without one takes that of the licence file in its own directory or else in the nearest
directory above; directories are resolved once each, then joined to files by path. All of it is SQL functions.

Edge cases: a null or empty text has no segments; a null path has no directory and inherits nothing; ties between
templates go to the smaller name, between licence files of a directory to the better cosine and then the smaller
path; repeated rows count once a row; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kgraph.llm.common import table

THRESHOLD = 0.5
#: Segments without any of these can't be licence statements.
CUES = r"(?i)licen[sc]|copyright|spdx|warrant|redistribut"
TERM = r"[a-z0-9][a-z0-9.+-]*[a-z0-9]|[a-z0-9]"
# Public licence texts and the notices that files carry.
_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_ISC = """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.
THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""
_BSD_HEAD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.
"""
_BSD_THIRD = """3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.
"""
_BSD_TAIL = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_APACHE = """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."""
_GPL = """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.
You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>."""
_MPL = """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/."""
TEMPLATES = {
    "Apache-2.0": [_APACHE, "Licensed under the Apache License, Version 2.0", "SPDX-License-Identifier: Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."],
    "BSD-2-Clause": [_BSD_HEAD + _BSD_TAIL, "SPDX-License-Identifier: BSD-2-Clause"],
    "BSD-3-Clause": [_BSD_HEAD + _BSD_THIRD + _BSD_TAIL, "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "SPDX-License-Identifier: BSD-3-Clause"],
    "CC-BY-4.0": ["Licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License", "SPDX-License-Identifier: CC-BY-4.0"],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License", "SPDX-License-Identifier: CC-BY-NC-4.0"],
    "GPL-3.0": [_GPL, "This work is licensed under the GNU General Public License, version 3", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License, version 3", "SPDX-License-Identifier: GPL-3.0-only"],
    "ISC": [_ISC, "SPDX-License-Identifier: ISC"],
    "MIT": [_MIT, "Released under the MIT License", "Licensed under the MIT License", "SPDX-License-Identifier: MIT"],
    "MPL-2.0": [_MPL, "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0", "SPDX-License-Identifier: MPL-2.0"],
}
#: Between paragraphs: lines without letters and digits, comment marks or none.
BREAK = r"\n(?:[^A-Za-z0-9\n]*\n)+"
#: A licence file by its name.
FILE_NAME = r"(?i)(^|/)(licen[sc]e|copying|notice)[^/]*$"


def template_vectors(templates: dict[str, list[str]] = TEMPLATES) -> tuple[list[tuple[str, int, str, float]], dict[str, float], float]:
    """(licence, form, term, unit weight) rows, idf of each term, and the idf of unknown terms."""
    forms = [(name, k, Counter(re.findall(TERM, form.lower()))) for name, all_ in sorted(templates.items()) for k, form in enumerate(all_)]
    df = Counter(t for _, _, c in forms for t in c)
    idf = {t: math.log((1 + len(forms)) / (1 + n)) + 1 for t, n in df.items()}
    rows = []
    for name, k, c in forms:
        norm = math.sqrt(sum((n * idf[t]) ** 2 for t, n in c.items()))
        rows += [(name, k, t, n * idf[t] / norm) for t, n in sorted(c.items())]
    return rows, idf, math.log(1 + len(forms)) + 1


def own_licenses(files: DataFrame, templates: dict[str, list[str]] = TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """(row, licence, cosine) of the files (row, text, is_license) whose best segment reaches the threshold."""
    weights, idf, rare = template_vectors(templates)
    spark = files.sparkSession
    known = F.broadcast(spark.createDataFrame(weights, "licence string, form int, term string, weight double"))  # fixed size
    scale = F.broadcast(spark.createDataFrame(sorted(idf.items()), "term string, idf double"))
    cued = files.where(F.col("text").rlike(CUES))
    lines = F.filter(F.split("text", "\n"), lambda x: x.rlike(CUES))
    parts = F.filter(F.split("text", BREAK), lambda x: x.contains("\n") & x.rlike(CUES))
    segments = F.concat(lines, parts, F.when(F.col("is_license"), F.array("text")).otherwise(F.array().cast("array<string>")))
    terms = (
        cued.select("row", F.posexplode(segments).alias("segment", "s"))
        .select("row", "segment", F.explode(F.regexp_extract_all(F.lower("s"), F.lit(TERM), F.lit(0))).alias("term"))
        .groupBy("row", "segment", "term").count().join(scale, "term", "left")
        .withColumn("w", F.col("count") * F.coalesce("idf", F.lit(rare)))
    )
    norms = Window.partitionBy("row", "segment")
    dots = (
        terms.withColumn("norm", F.sqrt(F.sum(F.col("w") * F.col("w")).over(norms)))
        .join(known, "term").groupBy("row", "segment", "licence", "form").agg((F.sum(F.col("w") * F.col("weight")) / F.max("norm")).alias("cosine"))
    )
    best = dots.groupBy("row", "licence").agg(F.round(F.max("cosine"), 6).alias("cosine")).where(F.col("cosine") >= threshold)
    return best.groupBy("row").agg(F.min(F.struct((-F.col("cosine")).alias("less"), "licence")).alias("b")).select("row", F.col("b.licence").alias("licence"), (-F.col("b.less")).alias("cosine"))


def directory(path: Column) -> Column:
    """The path up to its last slash, without it; no slash: the root, an empty string."""
    return F.regexp_replace(path, r"/?[^/]*$", "")


def _row(*columns: Column) -> Column:
    """What tells rows apart: two hashes of all columns and of which of them are null. Rows that are alike share it."""
    flags = [c.isNull() for c in columns]
    return F.struct(F.xxhash64(*flags, *columns).alias("a"), F.xxhash64(F.lit(1), *flags, *columns).alias("b"))


def scanned(files: DataFrame, key: str, path: str, text: str, is_license: Column | None = None, templates=TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """(key, path, licence, cosine, origin, from_dir): origin is own, inherited or none.

    Texts are read once and don't move: what goes on is ids and paths, and segments that name licensing.
    """
    rows = files.select(
        _row(F.col(key), F.col(path), F.col(text)).alias("row"), F.col(key).alias("key"), F.col(path).alias("path"), F.col(text).alias("text"),
        F.coalesce(is_license if is_license is not None else F.col(path).rlike(FILE_NAME), F.lit(False)).alias("is_license"),
    )
    own = own_licenses(rows, templates, threshold)
    named = rows.drop("text").join(own, "row", "left").withColumn("dir", directory(F.col("path")))
    at = (
        named.where(F.col("is_license") & F.col("licence").isNotNull() & F.col("dir").isNotNull())
        .groupBy("dir").agg(F.min(F.struct((-F.col("cosine")).alias("less"), "path", "licence")).alias("b"))
        .select(F.col("dir").alias("up"), F.col("b.licence").alias("up_licence"))
    )
    parts = F.split("dir", "/")
    ups = F.transform(F.sequence(F.lit(0), F.size(parts)), lambda n: F.array_join(F.slice(parts, 1, n), "/"))
    resolved = (
        named.where(F.col("licence").isNull() & F.col("dir").isNotNull()).select("dir").distinct()
        .select("dir", F.explode(F.array_distinct(ups)).alias("up")).join(at, "up")
        .groupBy("dir").agg(F.max(F.struct(F.length("up").alias("deep"), "up", "up_licence")).alias("b"))
        .select(F.col("dir").alias("__dir"), F.col("b.up").alias("from_dir"), F.col("b.up_licence").alias("up_licence"))
    )
    got = named.join(resolved, (F.col("dir") == F.col("__dir")) & F.col("licence").isNull(), "left")
    return got.select(
        F.col("key").alias(key), F.col("path").alias(path), F.coalesce("licence", "up_licence").alias("licence"), "cosine",
        F.when(F.col("licence").isNotNull(), "own").when(F.col("up_licence").isNotNull(), "inherited").otherwise("none").alias("origin"), "from_dir",
    )


def laid_out(docs: DataFrame) -> DataFrame:
    """documents as a tree of files: source/lang/shelf/name. Every 16th id is a licence file, of its shelf, its language or its source."""
    shelf = F.floor(F.col("doc_id") / 256).cast("string")
    source, lang = F.coalesce("source", F.lit("none")), F.coalesce("lang", F.lit("none"))
    doc = F.col("doc_id").cast("string")
    path = (
        F.when(F.col("doc_id") % 64 == 0, F.concat(source, F.lit("/LICENSE."), doc))
        .when(F.col("doc_id") % 32 == 0, F.concat(source, F.lit("/"), lang, F.lit("/LICENSE."), doc))
        .when(F.col("doc_id") % 16 == 0, F.concat(source, F.lit("/"), lang, F.lit("/"), shelf, F.lit("/LICENSE."), doc))
        .otherwise(F.concat(source, F.lit("/"), lang, F.lit("/"), shelf, F.lit("/"), doc, F.lit(".txt")))
    )
    return docs.select("doc_id", path.alias("path"), "text")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scanned(laid_out(table(spark, sf_dir, "documents")), "doc_id", "path", "text")


def _oracle() -> str:
    weights, idf, rare = template_vectors()
    quoted = lambda s: "'" + s.replace("'", "''") + "'"
    known = ", ".join(f"({quoted(n)}, {k}, {quoted(t)}, CAST({w!r} AS DOUBLE))" for n, k, t, w in weights)
    scale = ", ".join(f"({quoted(t)}, CAST({w!r} AS DOUBLE))" for t, w in sorted(idf.items()))
    return rf"""
WITH known(licence, form, term, weight) AS (VALUES {known}), scale(term, idf) AS (VALUES {scale}),
files AS (
  SELECT doc_id, text, coalesce(source, 'none') AS s, coalesce(lang, 'none') AS l, CAST(doc_id AS VARCHAR) AS d, CAST(CAST(floor(doc_id / 256) AS BIGINT) AS VARCHAR) AS shelf FROM documents
), rows AS (
  SELECT doc_id, text, doc_id % 16 = 0 AS is_license, CASE WHEN doc_id % 64 = 0 THEN s || '/LICENSE.' || d WHEN doc_id % 32 = 0 THEN s || '/' || l || '/LICENSE.' || d
    WHEN doc_id % 16 = 0 THEN s || '/' || l || '/' || shelf || '/LICENSE.' || d ELSE s || '/' || l || '/' || shelf || '/' || d || '.txt' END AS path FROM files
), segments AS (
  SELECT doc_id, n, s FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS s, generate_subscripts(string_split(text, chr(10)), 1) AS n FROM rows) WHERE regexp_matches(s, '{CUES}')
  UNION ALL SELECT doc_id, -n, s FROM (SELECT doc_id, unnest(p) AS s, generate_subscripts(p, 1) AS n FROM (SELECT doc_id, regexp_split_to_array(text, '{BREAK}') AS p FROM rows)) WHERE contains(s, chr(10)) AND regexp_matches(s, '{CUES}')
  UNION ALL SELECT doc_id, 0, text FROM rows WHERE is_license AND regexp_matches(text, '{CUES}')
), terms AS (
  SELECT doc_id, n, t.term, count(*) * coalesce(any_value(idf), {rare!r}) AS w FROM (SELECT doc_id, n, unnest(regexp_extract_all(lower(s), '{TERM}')) AS term FROM segments) t LEFT JOIN scale USING (term) GROUP BY ALL
), norms AS (SELECT doc_id, n, sqrt(sum(w * w)) AS norm FROM terms GROUP BY ALL),
dots AS (
  SELECT doc_id, licence, form, n, sum(w * weight) / max(norm) AS cosine FROM terms JOIN norms USING (doc_id, n) JOIN known USING (term) GROUP BY ALL
), best AS (SELECT doc_id, licence, round(max(cosine), 6) AS cosine FROM dots GROUP BY ALL HAVING round(max(cosine), 6) >= {THRESHOLD}),
own AS (SELECT doc_id, arg_min(licence, (-cosine, licence)) AS licence, max(cosine) AS cosine FROM best GROUP BY doc_id),
named AS (SELECT r.doc_id, path, is_license, licence, cosine, regexp_replace(path, '/?[^/]*$', '') AS dir FROM rows r LEFT JOIN own USING (doc_id)),
roots AS (SELECT dir AS up, arg_min(licence, (-cosine, path)) AS up_licence FROM named WHERE is_license AND licence IS NOT NULL GROUP BY dir),
resolved AS (
  SELECT dir, arg_max(up, length(up)) AS from_dir, arg_max(up_licence, length(up)) AS up_licence
  FROM (SELECT DISTINCT dir FROM named WHERE licence IS NULL) d JOIN roots ON d.dir = up OR starts_with(d.dir, up || '/') OR up = '' GROUP BY dir
)
SELECT doc_id, path, coalesce(licence, up_licence) AS licence, cosine, CASE WHEN licence IS NOT NULL THEN 'own' WHEN up_licence IS NOT NULL THEN 'inherited' ELSE 'none' END AS origin,
  CASE WHEN licence IS NULL THEN from_dir END AS from_dir
FROM named LEFT JOIN resolved USING (dir)
"""


ORACLE = _oracle()
