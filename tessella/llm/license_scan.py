"""License scans by canonical digest lookup, with DataFrame functions only.

A text is made canonical: A-Z in lower case, British spellings of license words
replaced, copyright lines left out, everything but letters, digits and visible
non-ASCII characters as one space. Whole texts, and each line of a text by itself, are
joined by hash with the digests of known licenses.

Null and empty texts match nothing. Equal rows each give their matches. A text of
one line that is a license is reported once, as a text; the lines of a text that is none are
looked at whatever its length.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Equivalent spellings, fixed values.
SPELLINGS = (("licence", "license"), ("licenced", "licensed"), ("sub-license", "sublicense"), ("non-commercial", "noncommercial"), ("merchantibility", "merchantability"), ("organisation", "organization"), ("favour", "favor"))
#: Licenses that a table may have.
MOST_LICENSES = 20_000
COPYRIGHT = r"^[\s#*/;-]*(copyright|\(c\)|©|all rights reserved)"

#: Public license notices and short license texts by identifier, fixed values.
LICENSES: tuple[tuple[str, str], ...] = (
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "This project is licensed under the MIT License."),
    ("MIT", "SPDX-License-Identifier: MIT"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", 'Licensed under the Apache License, Version 2.0 (the "License");'),
    ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "Licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "SPDX-License-Identifier: GPL-3.0-only"),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("BSD-3-Clause", "Released under the BSD 3-Clause License."),
    ("BSD-2-Clause", "Released under the BSD 2-Clause License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-ND-4.0", "Licensed under CC BY-ND 4.0."),
    ("CC0-1.0", "This work is dedicated to the public domain under CC0 1.0."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    (
        "MIT",
        "MIT License\n\nCopyright (c)\n\nPermission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:\n\nThe above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\n\nTHE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    ),
    (
        "ISC",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.\n\nTHE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    ),
    (
        "Apache-2.0",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at\n\nhttp://www.apache.org/licenses/LICENSE-2.0\n\nUnless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    ),
)


def lowered(text: Column) -> Column:
    """A-Z in lower case, equivalent spellings unified."""
    out = F.translate(text, UPPER, LOWER)
    for a, b in SPELLINGS:
        out = F.replace(out, F.lit(a), F.lit(b))
    return out


def squeezed(text: Column) -> Column:
    return F.trim(F.regexp_replace(text, "[\\x00-/:-`{-\\x7f]+", " "))


def canonical_lines(text: Column) -> Column:
    """The canonical lines of a text; copyright lines are empty."""
    return F.transform(F.split(lowered(text), "\n"), lambda x: F.when(x.rlike(COPYRIGHT), "").otherwise(squeezed(x)))


def joined(lines: Column) -> Column:
    """The canonical text of canonical lines."""
    return F.array_join(F.filter(lines, lambda x: x != ""), " ")


def known_digests(spark: SparkSession, licenses: tuple[tuple[str, str], ...] | DataFrame = LICENSES) -> DataFrame:
    """license_id, digest and length of the canonical licenses; texts without a letter are none."""
    told = licenses if isinstance(licenses, DataFrame) else spark.createDataFrame(list(licenses), "license_id string, text string")
    rows = told.select("license_id", joined(canonical_lines(F.col("text"))).alias("c")).where("c <> ''")
    return rows.groupBy("c").agg(F.min("license_id").alias("license_id")).select("license_id", F.md5("c").alias("digest"), F.length("c").alias("size"))


def license_matches(docs: DataFrame, licenses: tuple[tuple[str, str], ...] | DataFrame = LICENSES) -> DataFrame:
    """doc_id, scope (text or line), the line's number from 0 (-1 for a text) and license_id of every match.

    Licenses are a constant or a table of license_id and text, of `MOST_LICENSES` rows at most, so
    digests are broadcast. Only canonical texts as long as some known license are hashed.
    """
    spark = docs.sparkSession
    if isinstance(licenses, DataFrame) and licenses.limit(MOST_LICENSES + 1).count() > MOST_LICENSES:
        raise ValueError(f"more than {MOST_LICENSES} licenses")
    sizes = [r.size for r in known_digests(spark, licenses).select("size").distinct().collect()]
    lines = docs.select("doc_id", canonical_lines(F.col("text")).alias("lines"))
    known = known_digests(spark, licenses).select("license_id", "digest")
    cell = lambda scope, at, c: F.struct(F.lit(scope).alias("scope"), at.cast("int").alias("line_no"), c.alias("c"))
    each = F.filter(F.transform("lines", lambda x, i: cell("line", i, x)), lambda x: F.length(x["c"]).isin(sizes))
    whole = lines.withColumn("whole", joined(F.col("lines"))).withColumn("print", F.when(F.length("whole").isin(sizes), F.md5("whole")))
    texts = known.select(F.col("digest").alias("print"), F.lit(True).alias("is_text"))
    hit = F.when(F.col("is_text"), F.array(cell("text", F.lit(-1), F.col("whole")))).otherwise(each)
    told = whole.join(F.broadcast(texts), "print", "left").select("doc_id", F.explode(hit).alias("m"))
    found = told.select("doc_id", "m.scope", "m.line_no", F.md5("m.c").alias("digest"))
    return found.join(F.broadcast(known), "digest").select("doc_id", "scope", "line_no", "license_id")


def oracle(licenses: tuple[tuple[str, str], ...] = LICENSES) -> str:
    """The same in DuckDB's SQL."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    low = f"translate(t, '{UPPER}', '{LOWER}')"
    for a, b in SPELLINGS:
        low = f"replace({low}, {quote(a)}, {quote(b)})"
    canon = f"""SELECT k, list_transform(string_split({low}, chr(10)), lambda x: CASE WHEN regexp_matches(x, {quote(COPYRIGHT)}) THEN '' ELSE trim(regexp_replace(x, '[\\x00-/:-`{{-\\x7f]+', ' ', 'g')) END) AS lines"""
    rows = ", ".join(f"({i}, {quote(n)}, {quote(t)})" for i, (n, t) in enumerate(licenses))
    whole = "array_to_string(list_filter(lines, lambda x: x <> ''), ' ')"
    return f"""
WITH raw(k, license_id, t) AS (VALUES {rows}),
known AS (SELECT min(license_id) AS license_id, md5(c) AS digest, any_value(length(c)) AS size FROM (SELECT license_id, {whole} AS c FROM raw JOIN ({canon} FROM raw) USING (k)) GROUP BY c),
cut AS ({canon} FROM (SELECT doc_id AS k, text AS t FROM documents WHERE text IS NOT NULL)),
paired AS (SELECT k, lines, {whole} AS w FROM cut),
cells AS (
  SELECT k, 'text' AS scope, -1 AS line_no, w AS c FROM paired
  UNION ALL
  SELECT k, 'line', unnest(range(len(lines)))::INT, unnest(lines) FROM paired WHERE md5(w) NOT IN (SELECT digest FROM known))
SELECT k AS doc_id, scope, line_no, license_id FROM cells JOIN known ON md5(c) = digest"""
