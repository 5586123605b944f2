"""Licence texts by canonical digest (operator 2): DataFrame and SQL functions only.

A text is brought to a canonical form, digested, and hash-joined to the digests of known licences.
The canonical form keeps what a licence says and drops how it was set: case, punctuation, white
space, lines that name a copyright holder, and equivalent spellings.

Whole documents and single lines go through the same form: a document that is a licence is found
by its own digest, a line such as a notice by the line's. Known licences are a parameter (license_id,
text); the ones used by default are short texts and notices, with the titles they are published under,
and digests of long licences (`WHOLE`). Documents are read once: a row for the whole text and one for
each line meet the known digests in one hash join, which Spark broadcasts when their measured size is
within its threshold, and are put together again in one aggregation that starts before its exchange.

Edges: null and empty texts, and texts of punctuation only, have an empty canonical form, whose
digest is that of the empty string and which no licence has (known texts with an empty form are
ignored). Licences with one canonical form share the smallest license_id. Rows with a null doc_id
keep their whole-text digest and have no lines. Rows that repeat a doc_id are scanned each on its own.
Texts of any length are digested whole. An empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import plain

# Equivalent spellings (as written, as compared).
SPELLINGS = (
    ("licence", "license"),
    ("sub license", "sublicense"),
    ("favour", "favor"),
    ("colour", "color"),
    ("behaviour", "behavior"),
    ("honour", "honor"),
    ("organisation", "organization"),
    ("authorise", "authorize"),
    ("recognise", "recognize"),
    ("acknowledgement", "acknowledgment"),
    ("fulfilment", "fulfillment"),
    ("analogue", "analog"),
    ("whilst", "while"),
    ("non commercial", "noncommercial"),
    ("per cent", "percent"),
    ("wilful", "willful"),
)

# Known notices and short licences.
KNOWN = (
    ("Apache-2.0-notice", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0-header", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("MIT-notice", "Released under the MIT License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."),
    ("0BSD", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."),
    ("GPL-3.0-notice", "This work is licensed under the GNU General Public License, version 3."),
    ("CC-BY-NC-4.0-notice", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0-notice", "Licensed under CC BY 4.0."),
    ("CC0-1.0-notice", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."),
    ("BSD-notice", "Released under the BSD License."),
    ("MPL-2.0-notice", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("Unlicense-notice", "This is free and unencumbered software released into the public domain."),
)

# More short licences, and the titles that texts are published under.
KNOWN += (
    ("BSD-2-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."),
    ("Unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE. For more information, please refer to <https://unlicense.org>"),
    ("Zlib", "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution."),
)
TITLES = {
    "MIT": ("MIT License", "The MIT License", "The MIT License (MIT)"),
    "ISC": ("ISC License", "The ISC License"),
    "0BSD": ("BSD Zero Clause License", "Zero-Clause BSD"),
    "BSD-2-Clause": ("BSD 2-Clause License", "The 2-Clause BSD License"),
    "BSD-3-Clause": ("BSD 3-Clause License", "The 3-Clause BSD License"),
    "Unlicense": ("The Unlicense",),
    "Zlib": ("zlib License", "The zlib License"),
}

# Digests of the canonical forms of long licences as published, with their titles and without.
WHOLE: tuple[tuple[str, str], ...] = (
    ("Apache-2.0", "330aaa238225222ce4f6fa14ebf239c2"),
    ("Apache-2.0", "f00410e3dc708ef038f29c5b29c6707e"),
    ("Artistic-1.0", "01297679267ad921516667ccd889865e"),
    ("Artistic-1.0", "3e20aa24f05a537d76b198d422f7bc28"),
    ("BSD-3-Clause-UC", "ddcd765ed0a3236bf96e15f76c36983a"),
    ("CC0-1.0", "93a180096f6cfcf2c0dd24f75c2eec48"),
    ("CC0-1.0", "c1dba131d6e3e7e601c073645a508fc9"),
    ("GFDL-1.2", "fc8fd4dca9351a1b1ba045c2a7d3d70f"),
    ("GFDL-1.2", "4ee4d0eef288b99f0353344f68862646"),
    ("GFDL-1.3", "3564867804d3e20f9506651fedbca0e9"),
    ("GFDL-1.3", "fed8e3a15c4e1334c037d5b6c784dac4"),
    ("GPL-1.0", "738cc3b112640d95d4cd79a58967ecea"),
    ("GPL-1.0", "f17e41e097bf40134019ed2d407346f3"),
    ("GPL-2.0", "5e39ace6e62f5a7fe9c17b4da986ad8c"),
    ("GPL-2.0", "bfa270652b2ee46b1a069120be7c8436"),
    ("GPL-3.0", "5eaa767cc0a56c87c3852144458a3bf1"),
    ("GPL-3.0", "31c6b71764ac7d9597d49f27ea1bdcd2"),
    ("LGPL-2.0", "74cf7fcef3b29a39165a795b2cad3a3a"),
    ("LGPL-2.0", "a34861e6f66450057d08c3192f8b454b"),
    ("LGPL-2.1", "f998bc436710cfece156aaa84fd26dd4"),
    ("LGPL-2.1", "9c45cf1b455f75a34b2035910ad1dc79"),
    ("LGPL-3.0", "b31b7335bc37919e8cdd79154e04d88d"),
    ("LGPL-3.0", "1b8dd7a9c66d7a25c54515f3aa622e66"),
    ("MPL-1.1", "0cfa0216ba5b85fd867e3535679d8c15"),
    ("MPL-1.1", "3853f58a187017340b68111b3a43d114"),
    ("MPL-2.0", "35fb4d2625087f7fd780039aa7b4ebb2"),
    ("MPL-2.0", "ed7a5832ec2a13d7b56623858b7734f2"),
)

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Lines that name a holder: they begin with copyright and have a sign or a year, or begin with the sign. A line of a licence that merely begins with the word stays.
_HOLDER = r"(^|\n)[^a-z0-9\n]*(copyright[^\n]*((19|20)[0-9][0-9]|\(c\)|©)|©|\(c\) |all rights reserved)[^\n]*"
_MARKS = r"[\x00-/:-@\[-`{-\x7f]+"


def canonical(text: Column) -> Column:
    """The canonical form of a text; null gives the empty form."""
    c = F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER)
    c = F.regexp_replace(c, _HOLDER, "\n")
    c = F.concat(F.lit(" "), F.regexp_replace(c, _MARKS, " "), F.lit(" "))
    for written, compared in SPELLINGS:
        c = F.replace(c, F.lit(written), F.lit(compared))
    return F.trim(c)


def _canonical_sql(text: str) -> str:
    c = f"translate(coalesce({text}, ''), '{_UPPER}', '{_LOWER}')"
    c = f"regexp_replace({c}, '{_HOLDER}', chr(10), 'g')"
    c = f"' ' || regexp_replace({c}, '{_MARKS}', ' ', 'g') || ' '"
    for written, compared in SPELLINGS:
        c = f"replace({c}, '{written}', '{compared}')"
    return f"trim({c})"


def known_texts() -> list[tuple[str, str]]:
    """Known notices and licences, those with titles with each of them and without."""
    return [*KNOWN, *((name, f"{title}\n\n{text}") for name, text in KNOWN for title in TITLES.get(name, ()))]


def known_licenses(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(known_texts(), "license_id string, text string")


def digests(licenses: DataFrame) -> DataFrame:
    """(digest, license_id) of known licences, one row for each canonical form."""
    forms = licenses.select("license_id", canonical(F.col("text")).alias("form")).filter("form <> ''")
    return forms.groupBy(F.md5("form").alias("digest")).agg(F.min("license_id").alias("license_id"))


def scan(docs: DataFrame, licenses: DataFrame | None = None) -> DataFrame:
    """doc_id, digest, license_id of the whole text (or null), and line_licenses: the sorted ids that its lines have, joined by commas."""
    spark = docs.sparkSession
    if licenses is None:
        known = digests(known_licenses(spark)).unionByName(spark.createDataFrame([(d, name) for name, d in WHOLE], "digest string, license_id string"))
    else:
        known = digests(licenses)
    docs = plain(docs, doc_id="long", text="string").withColumn("row", F.monotonically_increasing_id())
    lines = F.when(F.col("doc_id").isNotNull() & F.col("text").isNotNull(), F.split("text", "\n")).otherwise(F.array().cast("array<string>"))
    each = docs.select("row", "doc_id", F.posexplode(F.concat(F.array(F.coalesce("text", F.lit(""))), lines)).alias("place", "part"))
    found = each.select("row", "doc_id", "place", F.md5(canonical(F.col("part"))).alias("digest")).join(known, "digest", "left")
    whole = F.col("place") == 0
    by_row = found.groupBy("row", "doc_id").agg(
        F.max(F.when(whole, F.col("digest"))).alias("digest"),
        F.max(F.when(whole, F.col("license_id"))).alias("license_id"),
        F.array_join(F.array_sort(F.collect_set(F.when(~whole, F.col("license_id")))), ",").alias("line_licenses"),
    )
    return by_row.drop("row")


def oracle() -> str:
    """DuckDB SQL for scan() over documents with the known licences."""
    known = ", ".join("('{}', '{}')".format(a, b.replace("'", "''")) for a, b in known_texts())
    whole = ", ".join(f"('{d}', '{name}')" for name, d in WHOLE)
    return f"""
WITH known AS (SELECT md5(form) AS digest, min(license_id) AS license_id FROM (SELECT license_id, {_canonical_sql('body')} AS form FROM (VALUES {known}) AS t(license_id, body)) WHERE form <> '' GROUP BY 1 UNION ALL SELECT * FROM (VALUES {whole}) AS w(digest, license_id)),
whole AS (SELECT doc_id, md5({_canonical_sql('text')}) AS digest FROM documents),
lines AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents WHERE doc_id IS NOT NULL),
found AS (SELECT doc_id, string_agg(DISTINCT license_id, ',' ORDER BY license_id) AS line_licenses FROM (SELECT doc_id, md5({_canonical_sql('line')}) AS digest FROM lines) JOIN known USING (digest) GROUP BY 1)
SELECT w.doc_id, w.digest, k.license_id, coalesce(f.line_licenses, '') AS line_licenses
FROM whole w LEFT JOIN known k USING (digest) LEFT JOIN found f ON f.doc_id = w.doc_id"""
