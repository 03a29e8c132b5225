"""Operator 5 [native]: licences of files by cosine to templates, inherited from the nearest directory.

Segments. A text is split at line ends and after sentences; segments that name a licence, a
copyright or SPDX are headers. A header is the vector of its distinct tokens weighted by inverse
document frequency, counted over the headers of all texts; tokens that no template has weigh as
if no other header had them. A text's own licence is the template of largest cosine over all its
headers, at least `least`.

Licence files. A file that is marked as one (by name, see `placed`) is compared as a whole too: the vector
of its token counts, weighted by inverse document frequency over the licence files, against those of
whole licences (`TEXTS`); the larger cosine of text and headers decides.

Directories. A directory's licence is that of its licence file; a file without a licence of its
own takes the one of the nearest directory above it, found by joining the ancestors of the
distinct directories with the licensed ones. `scan` takes any paths and marks; the table of
documents has no file names, so the query places documents in `source`, `source/lang` and
`source/lang/digit` by their ids and takes the smallest id with a licence as the licence file.

DataFrame functions only; what is collected is one count per template token (of whole licences a few hundred). Edge cases: null
and empty texts have no licence of their own; null path parts are left out; ties between
templates go to the first name; repeated rows are judged alike; an empty table gives no rows;
extra columns play no part.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from adjwalk.llm.tables import cut, table

# Names and notices of common licences.
TEMPLATES = (
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms is permitted under the BSD 3-Clause License"),
    ("CC-BY-4.0", "Licensed under CC BY 4.0"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0"),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3"),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3"),
    ("MIT", "Released under the MIT License"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, version 2.0"),
)
# Whole texts of short licences, without names and years.
_GRANT = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."
_AS_IS = "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
_TWO = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_THIRD = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_HOLDERS = "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
TEXTS = (
    ("BSD-2-Clause", f"{_TWO} {_HOLDERS}"),
    ("BSD-3-Clause", f"{_TWO} {_THIRD} {_HOLDERS}"),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."),
    ("MIT", f"{_GRANT} {_AS_IS}"),
    ("Zlib", "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution."),
)
FILE_NAME = r"(?i)^(un)?(licen[cs]e|copying)([._-].*)?$"
NAMED = "licen[cs]|copyright|spdx"
SPLIT = r"[\n]|[.!?][ \t\r]+"
TOKEN = "[a-z0-9]+(?:[.-][a-z0-9]+)*"
LEAST = 0.7


def _tokens(text: str) -> list[str]:
    return sorted(set(re.findall(TOKEN, text.lower())))


def headers(files: DataFrame) -> DataFrame:
    """files(id, text) -> id, tokens: distinct tokens of each segment that names a licence."""
    named = files.where(F.lower("text").rlike(NAMED)).select("id", F.explode(F.split(F.lower("text"), SPLIT)).alias("segment"))
    return named.where(F.col("segment").rlike(NAMED)).select("id", F.array_distinct(F.regexp_extract_all("segment", F.lit(f"({TOKEN})"), F.lit(1))).alias("tokens"))


def own_licences(files: DataFrame, templates=TEMPLATES, least: float = LEAST) -> DataFrame:
    """files(id, text) -> id, licence, cosine: of the texts that have one."""
    found = cut(headers(files), "headers")
    known = sorted({t for _, text in templates for t in _tokens(text)})
    # One row: the headers, and those with each token of the templates.
    counts = found.agg(F.count(F.lit(1)), *[F.count_if(F.array_contains("tokens", t)) for t in known]).first()
    total, squares = counts[0], {}
    for t, n in zip(known, counts[1:]):
        squares[t] = (math.log((1 + total) / (1 + n)) + 1) ** 2
    rarest = (math.log(1 + total) + 1) ** 2
    weights = F.create_map(*[F.lit(x) for t in known for x in (t, squares[t])])
    norm = F.aggregate("tokens", F.lit(0.0), lambda s, t: s + F.coalesce(F.element_at(weights, t), F.lit(rarest)))

    def cosine(text: str) -> Column:
        mine = _tokens(text)
        dot = sum((F.when(F.array_contains("tokens", t), squares[t]).otherwise(0.0) for t in mine), F.lit(0.0))
        return dot / F.sqrt(F.col("norm") * sum(squares[t] for t in mine))

    rated = found.withColumn("norm", norm).withColumn("best", F.greatest(*[F.struct(F.round(cosine(text), 6).alias("cosine"), F.lit(-k).alias("k")) for k, (_, text) in enumerate(templates)]))
    names = F.element_at(F.array(*[F.lit(n) for n, _ in templates]), (1 - F.col("best.k")).cast("int"))
    best = rated.where(F.col("best.cosine") >= least).groupBy("id").agg(F.max("best").alias("best"))
    return best.select("id", names.alias("licence"), F.col("best.cosine").alias("cosine"))


def file_licences(files: DataFrame, texts=TEXTS, least: float = LEAST) -> DataFrame:
    """files(id, text) of licence files -> id, licence, cosine: of those that are close to a whole licence."""
    spark = files.sparkSession
    counted = {name: Counter(re.findall(TOKEN, text.lower())) for name, text in texts}
    terms = [(name, t, n) for name, words in counted.items() for t, n in sorted(words.items())]  # of the templates: a few hundred
    known = F.broadcast(spark.createDataFrame(terms, "licence string, token string, count long"))
    named = files.withColumn("__row", F.monotonically_increasing_id())
    tokens = cut(named.select("__row", "id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(f"({TOKEN})"), F.lit(1))).alias("token")).groupBy("__row", "id", "token").agg(F.count(F.lit(1)).alias("n")), "tokens")
    total = tokens.agg(F.count_distinct("__row")).first()[0]
    held = {r["token"]: r["n"] for r in tokens.join(known.select("token").distinct(), "token", "left_semi").groupBy("token").agg(F.count(F.lit(1)).alias("n")).collect()}
    square = lambda n: (math.log((1 + total) / (1 + n)) + 1) ** 2
    weighted = F.broadcast(spark.createDataFrame([(name, t, float(n), square(held.get(t, 0))) for name, t, n in terms], "licence string, token string, count double, square double"))
    sizes = F.broadcast(spark.createDataFrame([(name, sum(n * n * square(held.get(t, 0)) for t, n in words.items())) for name, words in counted.items()], "licence string, size double"))
    once = weighted.select("token", "square").distinct()
    norm = tokens.join(once, "token", "left").groupBy("__row").agg(F.sum(F.col("n") * F.col("n") * F.coalesce("square", F.lit(square(0)))).alias("norm"))
    dots = tokens.join(weighted, "token").groupBy("__row", "id", "licence").agg(F.sum(F.col("n") * F.col("count") * F.col("square")).alias("dot"))
    rated = dots.join(sizes, "licence").join(norm, "__row").select("id", "licence", F.round(F.col("dot") / F.sqrt(F.col("norm") * F.col("size")), 6).alias("cosine"))
    best = rated.where(F.col("cosine") >= least).groupBy("id").agg(F.max_by("licence", F.struct("cosine", _backwards(F.col("licence"), [name for name, _ in texts]))).alias("licence"), F.max("cosine").alias("cosine"))
    return best.select("id", "licence", "cosine")


def _backwards(name: Column, names: list[str]) -> Column:
    """A number that falls from the first name to the last, so that ties go to the first."""
    return -F.array_position(F.array(*[F.lit(x) for x in sorted(names)]), name)


def placed(files: DataFrame, path: str = "path") -> DataFrame:
    """files plus folder and is_licence_file from a path: `LICENSE`, `COPYING.txt`, `licence-mit` and the like are licence files."""
    name = F.element_at(F.split(F.coalesce(path, F.lit("")), "/"), -1)
    return files.withColumn("folder", F.regexp_extract(F.coalesce(path, F.lit("")), "^(.*)/[^/]*$", 1)).withColumn("is_licence_file", name.rlike(FILE_NAME))


def scan(files: DataFrame, templates=TEMPLATES, least: float = LEAST) -> DataFrame:
    """files(id, folder, is_licence_file, text) -> id, folder, licence, how, cosine.

    is_licence_file: true or false, or null where any file may stand for its folder; of the candidates
    with a licence, the smallest id counts. how: header, inherited or null.
    """
    own = own_licences(files.select("id", "text"), templates, least)
    marked = files.where("is_licence_file").select("id", "text")
    if not marked.isEmpty():
        both = own.unionByName(file_licences(marked, least=least))
        own = both.groupBy("id").agg(F.max_by("licence", "cosine").alias("licence"), F.max("cosine").alias("cosine"))
    return inherited(files, own)


def inherited(files: DataFrame, own: DataFrame) -> DataFrame:
    """files(id, folder, is_licence_file) and own(id, licence, cosine) -> id, folder, licence, how, cosine."""
    here = files.select("id", "folder", "is_licence_file").join(own, "id", "left")
    here = cut(here, "files")
    folders = here.where("licence is not null and coalesce(is_licence_file, true)").groupBy("folder").agg(F.min(F.struct("id", "licence")).alias("least"))
    folders = folders.select(F.col("folder").alias("above"), F.col("least.licence").alias("folder_licence"))
    asked = here.where("licence is null").select("folder").distinct()
    parts = F.split("folder", "/")
    above = asked.select("folder", F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda n: F.array_join(F.slice(parts, 1, n), "/"))).alias("above"))
    near = above.join(folders, "above").groupBy("folder").agg(F.max(F.struct(F.length("above").alias("n"), "folder_licence")).alias("near"))
    near = near.select(F.col("folder").alias("__folder"), F.col("near.folder_licence").alias("inherited"))
    out = here.join(near, F.col("folder") == F.col("__folder"), "left")
    how = F.when(F.col("licence").isNotNull(), "header").when(F.col("inherited").isNotNull(), "inherited")
    return out.select("id", "folder", F.coalesce("licence", "inherited").alias("licence"), how.alias("how"), "cosine")


def folder_of() -> Column:
    """Where the query places a document."""
    digit = F.pmod("doc_id", F.lit(10))
    return F.when(F.pmod("doc_id", F.lit(100)) == 0, F.concat_ws("/", "source")).when(digit == 0, F.concat_ws("/", "source", "lang")).otherwise(F.concat_ws("/", "source", "lang", digit.cast("string")))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    files = docs.select(F.col("doc_id").cast("long").alias("id"), folder_of().alias("folder"), F.lit(None).cast("boolean").alias("is_licence_file"), "text")
    # Without file names no row is marked as a licence file, so there is none to compare as a whole.
    return inherited(files, own_licences(files.select("id", "text"))).withColumnRenamed("id", "doc_id")


def _oracle() -> str:
    names = ", ".join(f"({k}, '{n}', '{t.lower()}')" for k, (n, t) in enumerate(TEMPLATES))
    return rf"""
WITH template(k, licence, phrase) AS (VALUES {names}),
word AS (SELECT DISTINCT k, unnest(regexp_extract_all(phrase, '{TOKEN}')) AS t FROM template),
segment AS (
  SELECT doc_id, unnest(regexp_split_to_array(lower(text), '{SPLIT}')) AS s FROM documents WHERE regexp_matches(lower(text), '{NAMED}')
), header AS (
  SELECT row_number() OVER () AS h, doc_id, list_distinct(regexp_extract_all(s, '{TOKEN}')) AS tokens FROM segment WHERE regexp_matches(s, '{NAMED}')
), total AS (SELECT count(*) AS n FROM header),
held AS (SELECT h, doc_id, unnest(tokens) AS t FROM header),
weight AS (
  SELECT w.t, pow(ln((1 + any_value(n)) / (1 + count(held.h))) + 1, 2) AS q
  FROM (SELECT DISTINCT t FROM word) w CROSS JOIN total LEFT JOIN held ON held.t = w.t GROUP BY w.t
), norm AS (
  SELECT h, any_value(doc_id) AS doc_id, sum(coalesce(q, pow(ln(1 + n) + 1, 2))) AS q FROM held CROSS JOIN total LEFT JOIN weight USING (t) GROUP BY h
), size AS (SELECT k, sum(q) AS q FROM word JOIN weight USING (t) GROUP BY k),
dot AS (SELECT h, k, sum(q) AS d FROM held JOIN word USING (t) JOIN weight USING (t) GROUP BY h, k),
rated AS (
  SELECT doc_id, k, round(d / sqrt(norm.q * size.q), 6) AS cosine FROM dot JOIN norm USING (h) JOIN size USING (k)
), own AS (
  SELECT doc_id, licence, cosine FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY cosine DESC, k) AS r FROM rated WHERE cosine >= {LEAST}) JOIN template USING (k) WHERE r = 1
), placed AS (
  SELECT d.doc_id, CASE WHEN d.doc_id % 100 = 0 THEN concat_ws('/', source) WHEN d.doc_id % 10 = 0 THEN concat_ws('/', source, lang)
         ELSE concat_ws('/', source, lang, CAST(d.doc_id % 10 AS VARCHAR)) END AS folder, licence, cosine
  FROM documents d LEFT JOIN own USING (doc_id)
), folders AS (SELECT folder AS above, arg_min(licence, doc_id) AS fl FROM placed WHERE licence IS NOT NULL GROUP BY folder),
near AS (
  SELECT p.folder, arg_max(fl, length(above)) AS inherited FROM (SELECT DISTINCT folder FROM placed) p
  JOIN folders ON p.folder = above OR starts_with(p.folder, above || '/') GROUP BY p.folder
)
SELECT doc_id, folder, coalesce(licence, inherited) AS licence,
       CASE WHEN licence IS NOT NULL THEN 'header' WHEN inherited IS NOT NULL THEN 'inherited' END AS how, cosine
FROM placed LEFT JOIN near USING (folder)
"""


ORACLE = _oracle()
