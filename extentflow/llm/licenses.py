"""Licence scan by canonical digests: equal licences in different spelling, case, punctuation or copyright lines share a digest.

A text's canonical form drops lines that begin with a copyright mark, is in lower case, has single spaces for all that is neither
letter nor digit, and one spelling for words with several. Its SHA-256 digest is looked up, by a hash join, among those of known
licences: the digest of the whole text, and the digests of its single lines for the short notices that stand in for a licence. All
steps are SQL functions and joins; nothing is compared pairwise. The canonical form is computed once for each row. While the known side is
small (``MOST_INLINE``, checked), its digests travel with the plan, a line is looked up where it stands, and only whole-text digests meet in a join; a larger one is
joined line by line.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import scratch

# Pairs of equivalent spellings after folding, the second is kept.
SPELLINGS = [
    ("licence", "license"), ("sub license", "sublicense"), ("non commercial", "noncommercial"), ("isation", "ization"),
    ("organis", "organiz"), ("recognis", "recogniz"), ("authoris", "authoriz"), ("realis", "realiz"), ("utilis", "utiliz"),
    ("acknowledgement", "acknowledgment"), ("judgement", "judgment"), ("favour", "favor"), ("wilful", "willful"),
    ("whilst", "while"), ("programme", "program"), ("https", "http"), ("per cent", "percent"), ("copyright owner", "copyright holder"),
]
COPYRIGHT_LINE = r"(^|\n)[^\p{L}\p{N}\n]*([Cc][Oo][Pp][Yy][Rr][Ii][Gg][Hh][Tt]|\([Cc]\)|©)[^\n]*"
NOT_WORD = r"[^\p{L}\p{N}\n]+"

_MIT_BODY = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so{condition}"""
_MIT_END = """THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_MIT = _MIT_BODY.format(condition=", subject to the following conditions:") + "\nThe above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\n" + _MIT_END
_ISC = """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."""
_ISC_END = """THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""
_BSD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.
"""
_BSD_THIRD = """3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.
"""
_BSD_END = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_ZLIB = """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.
Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:
1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.
2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution."""
_APACHE_HEADER = """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at
http://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."""

# SHA-256 digests of the canonical forms of whole licence files as published by their stewards.
KNOWN_FILES = [
    ("Apache-2.0", "ebc600199db9838b4fc2d5288a12598c2702142177a89b3443f5cc87b137d94b"),
    ("CC0-1.0", "96bdc7f63190fb4bd1ae584b890300ed7517d858b34c945642a3b9b2f1612a5f"),
    ("GFDL-1.2", "19d29a7c800a0d85704b63b4c09d5cd01dd9a287c61e238f4717d8a9e75d214f"),
    ("GFDL-1.3", "e70f40f3a50995855f972521fe4eaa4af360a4597e5914977b6093cce5243480"),
    ("GPL-1.0", "ecffd792bbe30a8f068c26179a7995c53247219322c9fdd6010c935476aec4fd"),
    ("GPL-2.0", "ceb13cdc7143ca5f58fb64136b9b542b00470d4db4dbcee1328c6250bf845b08"),
    ("GPL-3.0", "baa8c61cc079d9c70231aa29a72e8c512fc4474cf75133d41bc9aacb7768b6eb"),
    ("LGPL-2.0", "bb476e23f93731f9ea53e5e7b83c7b6a59108767834823d05ca20e6446de79bf"),
    ("LGPL-2.1", "a85084b195866fe5aa81ee399a54444581dffa68e7bb2559e143718f6e2693bb"),
    ("LGPL-3.0", "aae2b222477171fb64e298e7965e768a9a6f85320646b266c94399ac029d42be"),
    ("MPL-1.1", "f77c59051c0127d677dcce7ba0d4733294974749a7b4155250912498d92767d6"),
    ("MPL-2.0", "9e79a7d513376f6fa1500e4df4f6276c6e7e61c5c3e28dcdb1acee24033acc56"),
]
MOST_INLINE = 1024

# (licence, text). Public standard wordings; a deployment adds its own rows in the same form.
KNOWN = [
    ("MIT", "MIT License\n" + _MIT), ("MIT", "The MIT License\n" + _MIT), ("MIT", _MIT),
    ("MIT-0", _MIT_BODY.format(condition=".") + "\n" + _MIT_END), ("MIT-0", "MIT No Attribution\n" + _MIT_BODY.format(condition=".") + "\n" + _MIT_END),
    ("ISC", _ISC + "\n" + _ISC_END), ("ISC", "ISC License\n" + _ISC + "\n" + _ISC_END),
    ("0BSD", _ISC.split(", provided")[0] + ".\n" + _ISC_END),
    ("BSD-2-Clause", _BSD + _BSD_END), ("BSD-3-Clause", _BSD + _BSD_THIRD + _BSD_END), ("Zlib", _ZLIB),
    ("Apache-2.0", _APACHE_HEADER),
    ("MIT", "Released under the MIT License."), ("MIT", "Licensed under the MIT License."), ("MIT", "This project is licensed under the terms of the MIT license."), ("MIT", "SPDX-License-Identifier: MIT"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."), ("Apache-2.0", "Released under the Apache License, Version 2.0."), ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."), ("GPL-3.0", "Licensed under the GNU General Public License, version 3."), ("GPL-3.0", "SPDX-License-Identifier: GPL-3.0-only"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."), ("CC-BY-4.0", "Licensed under CC BY 4.0."), ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."), ("CC0-1.0", "Released under CC0 1.0."),
    ("proprietary", "All rights reserved."),
]


def canonical_lines(text: Column) -> Column:
    """The canonical form with line ends kept: each line's words between single spaces, with a space before and behind."""
    folded = F.regexp_replace(F.lower(F.regexp_replace(F.coalesce(text, F.lit("")), COPYRIGHT_LINE, "\n")), NOT_WORD, " ")
    for other, kept in SPELLINGS:
        folded = F.replace(folded, F.lit(other), F.lit(kept))
    return folded


def whole(canonical: Column) -> Column:
    """The canonical form of the whole text: words between single spaces."""
    return F.trim(F.regexp_replace(canonical, r"[ \n]+", " "))


def digest(canonical: Column) -> Column:
    """Null for a text without a word: nothing to look up."""
    return F.when(canonical != "", F.sha2(canonical, 256))


def known_licenses(spark: SparkSession, extra: list[tuple[str, str]] = ()) -> DataFrame:
    """(digest, license): the first licence in the alphabet of each known digest."""
    texts = spark.createDataFrame([*KNOWN, *extra], "license string, text string")
    rows = texts.select(digest(whole(canonical_lines(F.col("text")))).alias("digest"), "license").where("digest is not null")
    files = spark.createDataFrame(KNOWN_FILES, "license string, digest string").select("digest", "license")
    return rows.union(files).groupBy("digest").agg(F.min("license").alias("license"))


def _inline_notices(lines: Column, known: list) -> Column:
    """Licences of the lines whose digest is among ``known`` (a bounded list)."""
    if not known:
        return F.array().cast("array<string>")
    found = F.array_intersect(F.transform(lines, lambda x: digest(F.trim(x))), F.array(*[F.lit(r.digest) for r in known]))
    names = F.create_map(*[x for r in known for x in (F.lit(r.digest), F.lit(r.license))])
    return F.sort_array(F.array_distinct(F.transform(found, lambda d: F.element_at(names, d))))


def scan(docs: DataFrame, known: DataFrame, most_inline: int = MOST_INLINE) -> DataFrame:
    """(doc_id, digest, license, notices) for every row.

    license: of the whole text, or null. notices: the licences of its lines, sorted, without repeats; empty if none. A null or
    wordless text has a null digest and matches nothing. Repeated rows repeat; an empty table gives none. Other columns are ignored.
    """
    known = scratch(known, "known")  # a written table has a size, by which the join below is a broadcast only where it is small
    canon = docs.select("doc_id", canonical_lines(F.col("text")).alias("canon"))
    few = known.limit(most_inline + 1).collect()
    if len(few) <= most_inline:
        rows = canon.select("doc_id", digest(whole(F.col("canon"))).alias("digest"), _inline_notices(F.split("canon", "\n"), few).alias("notices"))
    else:
        rows = _joined_notices(scratch(canon.withColumn("row", F.monotonically_increasing_id()), "canon"), known)
    return rows.join(known, "digest", "left").select("doc_id", "digest", "license", "notices")


def _joined_notices(canon: DataFrame, known: DataFrame) -> DataFrame:
    """The same by a join of every line with the known digests; only lines that are a known notice go on."""
    lines = canon.select("row", F.explode(F.split("canon", "\n")).alias("line")).select("row", digest(F.trim("line")).alias("digest"))
    found = lines.join(known, "digest").groupBy("row").agg(F.sort_array(F.collect_set("license")).alias("notices"))
    rows = canon.select("row", "doc_id", digest(whole(F.col("canon"))).alias("digest")).join(found, "row", "left")
    return rows.select("doc_id", "digest", F.coalesce("notices", F.array().cast("array<string>")).alias("notices"))


def _sql_canonical(text: str) -> str:
    folded = f"regexp_replace(lower(regexp_replace(coalesce({text}, ''), '{COPYRIGHT_LINE}', chr(10), 'g')), '{NOT_WORD}', ' ', 'g')"
    for other, kept in SPELLINGS:
        folded = f"replace({folded}, '{other}', '{kept}')"
    return folded


def _sql_whole(canonical: str) -> str:
    return f"trim(regexp_replace({canonical}, '[ \\n]+', ' ', 'g'), ' ')"


def oracle_sql() -> str:
    rows = ", ".join(f"('{name}', '{text.replace(chr(39), chr(39) * 2)}')" for name, text in KNOWN)
    files = ", ".join(f"('{name}', '{digest}')" for name, digest in KNOWN_FILES)
    return f"""
    WITH known AS (
        SELECT digest, min(license) AS license FROM (
            SELECT sha256({_sql_whole(_sql_canonical("text"))}) AS digest, license FROM (VALUES {rows}) AS k(license, text)
            UNION ALL SELECT digest, license FROM (VALUES {files}) AS f(license, digest)
        ) GROUP BY 1
    ), canon AS (
        SELECT doc_id, {_sql_canonical("text")} AS c FROM documents
    ), texts AS (
        SELECT doc_id, c, {_sql_whole("c")} AS w FROM canon
    ), digests AS (
        SELECT doc_id, CASE WHEN w <> '' THEN sha256(w) END AS digest, list_transform(string_split(c, chr(10)), lambda x: sha256(trim(x, ' '))) AS lines FROM texts
    )
    SELECT d.doc_id, d.digest, k.license,
           list_sort(list_distinct(coalesce((SELECT list(n.license) FROM known n WHERE list_contains(d.lines, n.digest)), CAST([] AS VARCHAR[])))) AS notices
    FROM digests d LEFT JOIN known k ON d.digest = k.digest
    """
