"""Licence scans by canonical digest.

A text is cut into lines.  Each line gets lower case (A-Z), loses copyright
lines and punctuation, and equivalent spellings become one; the canonical text
joins what is left by single blanks.  Its SHA-256 is looked up among the
digests of known licence texts by a hash join, so only entire texts match.
Each line is a text of its own as well, which finds notices inside documents.

A catalogue of up to ``CATALOGUE`` rows is broadcast for entire texts, and its
digests are a hash set for lines, so that only lines that match are looked at
again.  A larger one is joined by shuffles: the lines of each different text
once, with texts and lines of very many rows apart, so that no key is hot.

Columns of the input that are named like a result are replaced by it.  Null text counts as empty.  Empty canonical texts match nothing.  Where a
catalogue has one canonical text twice, the least licence id counts.  Repeated
rows are scanned one by one.  An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.llm.support import split_join, table, written

CATALOGUE = 10_000
_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_ISC = """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.
THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""
_BSD2 = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.
THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_ZLIB = """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.
Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:
1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.
2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution."""
_BSD_CONDITIONS, _BSD_WARRANTY = _BSD2.rsplit("\n", 1)
_BSD3 = _BSD_CONDITIONS + "\n3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.\n" + _BSD_WARRANTY
_0BSD = """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.
""" + _ISC.split("\n", 1)[1]
_UNLICENSE = """This is free and unencumbered software released into the public domain.
Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.
In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.
For more information, please refer to <https://unlicense.org>"""
_BOOST = """Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:
The copyright notices in the Software and this entire statement, including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE, TITLE AND NON-INFRINGEMENT. IN NO EVENT SHALL THE COPYRIGHT HOLDERS OR ANYONE DISTRIBUTING THE SOFTWARE BE LIABLE FOR ANY DAMAGES OR OTHER LIABILITY, WHETHER IN CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_APACHE_NOTICE = """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at
http://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."""
_GPL_NOTICE = """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.
You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>."""
_MPL_NOTICE = """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/."""
#: Licence id and text.  Public licence texts and the usual one-line notices.
KNOWN = (
    ("MIT", _MIT),
    ("MIT", "MIT License\n" + _MIT),
    ("MIT", "The MIT License (MIT)\n" + _MIT),
    ("ISC", _ISC),
    ("ISC", "ISC License\n" + _ISC),
    ("BSD-2-Clause", _BSD2),
    ("BSD-2-Clause", "BSD 2-Clause License\n" + _BSD2),
    ("Zlib", _ZLIB),
    ("Zlib", "zlib License\n" + _ZLIB),
    ("BSD-3-Clause", _BSD3),
    ("BSD-3-Clause", "BSD 3-Clause License\n" + _BSD3),
    ("0BSD", _0BSD),
    ("0BSD", "BSD Zero Clause License\n" + _0BSD),
    ("Unlicense", _UNLICENSE),
    ("BSL-1.0", _BOOST),
    ("BSL-1.0", "Boost Software License - Version 1.0 - August 17th, 2003\n" + _BOOST),
    ("Apache-2.0", _APACHE_NOTICE),
    ("GPL-3.0-or-later", _GPL_NOTICE),
    ("MPL-2.0", _MPL_NOTICE),
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("MIT", "SPDX-License-Identifier: MIT"),
)
#: Spellings held equal, as parts of canonical lines.
EQUAL = (
    ("licenc", "licens"), ("authoris", "authoriz"), ("organis", "organiz"), ("recognis", "recogniz"), ("favour", "favor"), ("colour", "color"), ("labour", "labor"),
    ("acknowledgement", "acknowledgment"), ("judgement", "judgment"), ("fulfill", "fulfil"), ("whilst", "while"), ("sub license", "sublicense"),
    ("non infringement", "noninfringement"), ("non commercial", "noncommercial"), ("per cent", "percent"), ("copyright owner", "copyright holder"), ("https", "http"),
)
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
COPYRIGHT = r"^[^a-z0-9(©]*((copyright|copr)[ .:,]*(\(c\)|©|[0-9][0-9][0-9][0-9]|by )|\(c\) *[0-9][0-9][0-9][0-9]|©)|^[^a-z0-9]*all rights reserved[^a-z0-9]*$"
#: What is neither a letter, a digit nor beyond ASCII.
PUNCTUATION = r"[\x00-/:-@\[-`{-\x7f]+"


def canonical_lines(text: Column) -> Column:
    """The canonical form of each line; copyright lines and lines without letters or digits are empty."""

    def line(x: Column) -> Column:
        plain = F.trim(F.regexp_replace(x, PUNCTUATION, " "))
        for a, b in EQUAL:
            plain = F.replace(plain, F.lit(a), F.lit(b))
        return F.when(x.rlike(COPYRIGHT), F.lit("")).otherwise(plain)

    return F.transform(F.split(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), "\n"), line)


def whole(lines: Column) -> Column:
    return F.array_join(F.filter(lines, lambda x: x != ""), " ")


def catalogue(spark: SparkSession, known=KNOWN) -> DataFrame:
    """(digest, license_id) of known texts given as (license_id, text)."""
    rows = spark.createDataFrame(list(known), "license_id string, text string").withColumn("c", whole(canonical_lines(F.col("text"))))
    return rows.where("c <> ''").groupBy(F.sha2(F.col("c").cast("binary"), 256).alias("digest")).agg(F.min("license_id").alias("license_id"))


RESULTS = ("text_digest", "license_id", "n_notices", "notice_ids")


def sha(c: Column) -> Column:
    return F.sha2(c.cast("binary"), 256)


def scan(docs: DataFrame, known: DataFrame, text: str = "text") -> DataFrame:
    """Adds ``text_digest``, ``license_id`` (of the entire text), ``n_notices`` and ``notice_ids`` (distinct, sorted, by commas)."""
    names = [c for c in docs.columns if c not in RESULTS]
    held = docs.select(F.struct(*(F.col(f"`{c}`") for c in names), F.lit(0).alias("_none")).alias("_row"), F.col(f"`{text}`").alias("_text"), canonical_lines(F.col(f"`{text}`")).alias("_lines"))
    held = held.withColumn("text_digest", sha(whole(F.col("_lines"))))
    digests = F.transform(F.filter("_lines", lambda x: x != ""), sha)
    entries = known.select("digest", "license_id").limit(CATALOGUE + 1).collect()  # bounded; a larger catalogue is not used from here
    found = _by_joins(held, known, digests) if len(entries) > CATALOGUE else _by_broadcast(held, entries, known, digests)
    return found.select(*(F.col(f"_row.`{c}`").alias(c) for c in names), "text_digest", "license_id", F.coalesce("n_notices", F.lit(0)).cast("long").alias("n_notices"), F.array_join(F.array_sort(F.array_distinct(F.coalesce("_ids", F.array().cast("array<string>")))), ",").alias("notice_ids"))


def _by_broadcast(held: DataFrame, entries: list, known: DataFrame, digests: Column) -> DataFrame:
    ids = F.create_map(*(F.lit(x) for e in entries for x in e)) if entries else F.create_map().cast("map<string,string>")
    hits = F.filter(digests, lambda d: d.isin([e.digest for e in entries]))  # a hash set
    held = held.withColumn("_ids", F.transform(hits, lambda d: ids[d])).withColumn("n_notices", F.size("_ids"))
    side = known.select(F.col("digest").alias("_digest"), "license_id")
    return held.join(F.broadcast(side), F.col("text_digest") == F.col("_digest"), "left")


def _by_joins(held: DataFrame, known: DataFrame, digests: Column) -> DataFrame:
    """Texts are told apart by their own digest, so that a repeated task finds the same keys."""
    held = held.withColumn("_key", sha(F.coalesce("_text", F.lit(""))))
    rows = written(held.select("_row", "_key", "text_digest", digests.alias("_digests")), "scanned")
    total = rows.count()
    entire = rows.groupBy("text_digest").agg(F.count(F.lit(1)).alias("_n")).join(known.select(F.col("digest").alias("text_digest"), "license_id"), "text_digest")
    per_text = rows.groupBy("_key").agg(F.count(F.lit(1)).alias("_n"), F.first("_digests").alias("_digests"))
    lines = written(per_text.select("_key", "_n", F.explode("_digests").alias("digest")), "lines")
    hits = lines.groupBy("digest").agg(F.count(F.lit(1)).alias("_n")).join(known.select("digest", "license_id"), "digest")
    met = split_join(lines.withColumnRenamed("_n", "_rows"), hits, ["digest"], lines.count(), "inner")
    notices = met.groupBy("_key").agg(F.max("_rows").alias("_n"), F.count(F.lit(1)).alias("n_notices"), F.collect_set("license_id").alias("_ids"))
    return split_join(split_join(rows.drop("_digests"), entire, ["text_digest"], total), notices, ["_key"], total)


def op1_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return scan(docs, catalogue(spark)).drop("text")


def _sql() -> str:
    quote = lambda x: "'" + x.replace("'", "''") + "'"
    plain = f"trim(regexp_replace(x, {quote(PUNCTUATION)}, ' ', 'g'))"
    for a, b in EQUAL:
        plain = f"replace({plain}, {quote(a)}, {quote(b)})"
    lines = lambda c: f"list_transform(string_split(translate(coalesce({c}, ''), '{UPPER}', '{LOWER}'), chr(10)), lambda x: CASE WHEN regexp_matches(x, {quote(COPYRIGHT)}) THEN '' ELSE {plain} END)"
    entire = "array_to_string(list_filter(lines, lambda x: x <> ''), ' ')"
    values = ", ".join(f"({quote(i)}, {quote(t)})" for i, t in KNOWN)
    return f"""
WITH k AS (
  SELECT c, min(license_id) AS license_id FROM (SELECT license_id, {entire} AS c FROM (SELECT license_id, {lines("text")} AS lines FROM (VALUES {values}) AS v(license_id, text))) WHERE c <> '' GROUP BY c
), d AS (
  SELECT doc_id, row_number() OVER () AS nr, {lines("text")} AS lines FROM documents
), n AS (
  SELECT nr, count(*) AS n_notices, array_to_string(list_sort(list_distinct(list(license_id))), ',') AS notice_ids
  FROM (SELECT nr, unnest(lines) AS line FROM d) JOIN k ON line = c GROUP BY nr
), w AS (SELECT doc_id, nr, {entire} AS c FROM d)
SELECT doc_id, sha256(w.c) AS text_digest, license_id, coalesce(n_notices, 0)::BIGINT AS n_notices, coalesce(notice_ids, '') AS notice_ids
FROM w LEFT JOIN k ON w.c = k.c LEFT JOIN n USING (nr)
"""


SQL = _sql()
