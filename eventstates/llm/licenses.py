"""Licence scans by canonical digest, in DataFrame and SQL functions only.

A text is brought to canonical form - lower case, no copyright lines, no punctuation, one spelling for
equivalent words - and its digest is hash-joined to the digests of known licences. The same form is taken
of each line: a line whose 64-bit hash is that of a known one-line notice gets its digest looked up as well,
so that notices inside longer documents are found.

Edge cases: null and empty texts, and texts of punctuation only, have an empty canonical form that
equals no licence; very long texts and lines are taken whole; of several names for one digest the least
counts, and notices are sorted; repeated rows get equal results; an empty table gives no rows, and an
empty list of known texts no matches; other columns pass through, except that one with the name of an
added column is replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bound, free_name, read, whole_text

#: Lines that only claim rights; the digest ignores them.
COPYRIGHT_LINE = r"\n[^\n\p{L}\p{N}]*(copyright[^\p{L}\p{N}\n]*(c[^\p{L}\p{N}\n]|©|[0-9]{4}|by )|\(c\)|©|all rights reserved)[^\n]*"
NOT_WORD = r"[^\p{L}\p{N}]+"
#: Equivalent spellings, each pair from the variant to the form kept.
SPELLINGS = (
    ("licence", "license"), ("licences", "licenses"), ("licenced", "licensed"), ("sublicence", "sublicense"), ("acknowledgement", "acknowledgment"),
    ("analogue", "analog"), ("artefact", "artifact"), ("authorisation", "authorization"), ("authorised", "authorized"), ("behaviour", "behavior"),
    ("cancelled", "canceled"), ("catalogue", "catalog"), ("centre", "center"), ("colour", "color"), ("favour", "favor"), ("favourite", "favorite"),
    ("fulfil", "fulfill"), ("fulfilment", "fulfillment"), ("initialise", "initialize"), ("judgement", "judgment"), ("labelling", "labeling"),
    ("labour", "labor"), ("merchantibility", "merchantability"), ("modelling", "modeling"), ("optimisation", "optimization"), ("organisation", "organization"),
    ("organisations", "organizations"), ("practise", "practice"), ("programme", "program"), ("realise", "realize"), ("recognise", "recognize"),
    ("signalling", "signaling"), ("utilisation", "utilization"), ("whilst", "while"), ("wilful", "willful"), ("noncommercial", "non  commercial"),
    ("https", "http"),
)

#: The licences known from the start, (identifier, text); a table of more can be given.
KNOWN_LICENSES = (
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:\n\nThe above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\n\nTHE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.\n\nTHE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."),
    ("0BSD", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.\n\nTHE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."),
    ("Zlib", "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.\n\nPermission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:\n\n1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.\n2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.\n3. This notice may not be removed or altered from any source distribution."),
    ("BSD-2-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:\n\n1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.\n\n2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.\n\nTHIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."),
    ("Unlicense", "This is free and unencumbered software released into the public domain.\n\nAnyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."),
    ("Unlicense", "This is free and unencumbered software released into the public domain.\n\nAnyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.\n\nIn jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law.\n\nTHE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.\n\nFor more information, please refer to <https://unlicense.org>"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:\n\n1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.\n\n2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.\n\n3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.\n\nTHIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."),
    ("BSL-1.0", "Boost Software License - Version 1.0 - August 17th, 2003\n\nPermission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the \"Software\") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:\n\nThe copyright notices in the Software and this entire statement, including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor.\n\nTHE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE, TITLE AND NON-INFRINGEMENT. IN NO EVENT SHALL THE COPYRIGHT HOLDERS OR ANYONE DISTRIBUTING THE SOFTWARE BE LIABLE FOR ANY DAMAGES OR OTHER LIABILITY, WHETHER IN CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("Apache-2.0 notice", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0 notice", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at\n\nhttp://www.apache.org/licenses/LICENSE-2.0\n\nUnless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("MIT notice", "Released under the MIT License."),
    ("MIT notice", "Licensed under the MIT License."),
    ("GPL-3.0 notice", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0 notice", "Licensed under the GNU General Public License, version 3."),
    ("GPL-2.0 notice", "Licensed under the GNU General Public License, version 2."),
    ("CC-BY-NC-4.0 notice", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0 notice", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0 notice", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0 notice", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    ("CC-BY-4.0 notice", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC0-1.0 notice", "This work is dedicated to the public domain under CC0 1.0."),
)


#: Digests of whole licences whose texts are too long to be stated, as published by their stewards.
KNOWN_DIGESTS = (
    ("Apache-2.0", "0e46a6982816aaf9a9b89623a901102ee2121356b3780699508866bf034d006c"),
    ("Artistic-1.0-Perl", "75d8bb51111812905babb1524051a9f53e8ad8d1a10cbc8903e4916ea402869b"),
    ("BSD-3-Clause-UC", "481fcd9d007056b7809322c536d09d5f021334ccf6c013607eb2ed218774d076"),
    ("CC0-1.0", "5caa6b96e2c9f66e9ca02d726096312a8662a9c4fea6446ff24fee66902e58dc"),
    ("GFDL-1.2", "e91eb5f9d5d9856213578f733f5ae52f5692c9fc3cc1b05d048aff37a05aaeea"),
    ("GFDL-1.3", "5e719d42b044f5a2be4336c9e91d4860266cc46522216361f4c9ccbb621b3657"),
    ("GPL-1.0", "369f57bee7b7b48d1dba46146a41780f056529a15e980c4d6843f83a58fcc2da"),
    ("GPL-2.0", "f75a1d6b2af9538af59deeb4d742cc70c58d0b8d134778479f26ecbd851b392f"),
    ("GPL-3.0", "fbf4c7854913caaf09c170805455959454d9447e36e4d6495f74d232da3fc175"),
    ("LGPL-2.0", "4921f4e1e5e73369d202e5c7683c965b4d275ba35f23c50d389e92705d9cc84e"),
    ("LGPL-2.1", "a65b75d251fb56c535ec7079440f5d167ec95725dd20f1d16677176defe487a3"),
    ("LGPL-3.0", "572947626844a56d29ace510237040204d4085696621f319533ca366aa897913"),
    ("MPL-1.1", "3e1d583b23b6d724af773ca0ceabeb4e31fc565080dfee40ad0701a48af1a915"),
    ("MPL-2.0", "1f9b7661552309dc69cee928f7d32ed3280cbc918bfeced108b8b7d3f68f5452"),
)


def canonical_lines(text: Column) -> Column:
    """Words between pairs of blanks, lines between line feeds; all other characters are gone."""
    out = F.regexp_replace(F.concat(F.lit("\n"), F.lower(text)), COPYRIGHT_LINE, "")
    out = F.concat(F.lit(" "), F.regexp_replace(out, r"[^\p{L}\p{N}\n]+", "  "), F.lit(" "))
    out = F.regexp_replace(out, r" *\n[ \n]*", " \n ")
    for variant, kept in SPELLINGS:
        out = F.replace(out, F.lit(f" {variant} "), F.lit(f" {kept} "))
    return out


def _joined(form: Column) -> Column:
    return F.trim(F.replace(form, F.lit("\n"), F.lit("")))


def canonical(text: Column) -> Column:
    """Words between single pairs of blanks; empty where the text has no word."""
    return _joined(canonical_lines(text))


def _digested(form: Column) -> Column:
    return F.when(form != "", F.sha2(form.cast("binary"), 256))


def digest(text: Column) -> Column:
    """SHA-256 of the canonical form, null where that is empty."""
    return bound(canonical(text), _digested)


def known_digests(spark: SparkSession, known=KNOWN_LICENSES, digests=()) -> DataFrame:
    """(digest, license, word) of the given (identifier, text) and (identifier, digest) pairs; one identifier, the least, for equal digests.

    ``word`` is the 64-bit hash of the canonical form, null where only the digest is known.
    """
    texts = spark.createDataFrame([(a, b) for a, b in known], "license string, text string").withColumn("form", canonical(F.col("text")))
    made = texts.select(_digested(F.col("form")).alias("digest"), "license", F.xxhash64("form").alias("word")).filter("digest is not null")
    given = spark.createDataFrame([(b, a, None) for a, b in digests], "digest string, license string, word long")
    return made.unionByName(given).groupBy("digest").agg(F.min("license").alias("license"), F.min("word").alias("word"))


def scan_licenses(df: DataFrame, text: str = "text", known=KNOWN_LICENSES, digests=KNOWN_DIGESTS) -> DataFrame:
    """``df`` with ``license_digest``, ``license`` (of the whole text, or null) and ``notices`` (of single lines, sorted, distinct).

    ``known`` holds (identifier, text) and ``digests`` (identifier, digest) pairs. They are lists in the program, so
    broadcasting them is bounded; the documents are never shuffled.
    """
    spark = df.sparkSession
    df = df.drop("license_digest", "license", "notices")
    form, key = free_name(df, "form"), free_name(df, "digest")
    table = known_digests(spark, known, digests).select(F.col("digest").alias(key), "license")
    by_line = known_digests(spark, [k for k in known if "\n" not in k[1].strip()]).orderBy("digest").collect()
    wide = df.withColumn(form, canonical_lines(whole_text(text)))
    names = F.create_map(*[F.lit(x) for r in by_line for x in (r["digest"], r["license"])]) if by_line else F.create_map().cast("map<string,string>")
    hit = F.filter(F.transform(F.split(form, "\n"), lambda x: F.trim(x)), lambda x: F.xxhash64(x).isin([r["word"] for r in by_line]))
    found = F.filter(F.transform(hit, lambda x: F.try_element_at(names, _digested(x))), lambda x: x.isNotNull())
    out = wide.withColumns({"license_digest": _digested(_joined(F.col(form))), "notices": F.array_sort(F.array_distinct(found))}).drop(form)
    return out.join(F.broadcast(table), out["license_digest"] == table[key], "left").drop(key)


def op1_license_digests(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan_licenses(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "license_digest", "license", F.array_join("notices", ",").alias("notices"))


def _sql_canonical(text: str) -> str:
    out = f"regexp_replace(chr(10) || lower({text}), '{COPYRIGHT_LINE}', '', 'g')"
    out = f"' ' || regexp_replace({out}, '{NOT_WORD}', '  ', 'g') || ' '"
    for variant, kept in SPELLINGS:
        out = f"replace({out}, ' {variant} ', ' {kept} ')"
    return f"trim({out}, ' ')"


def _sql_digest(text: str) -> str:
    return f"nullif(sha256({_sql_canonical(text)}), sha256(''))"


def _sql_known(rows) -> str:
    return ", ".join("('{}', '{}')".format(a, b.replace("'", "''")) for a, b in rows)


OP1_SQL = f"""
WITH k AS (
  SELECT digest, min(license) AS license FROM (
    SELECT {_sql_digest('t.text')} AS digest, license FROM (VALUES {_sql_known(KNOWN_LICENSES)}) t(license, text)
    UNION ALL SELECT digest, license FROM (VALUES {_sql_known(KNOWN_DIGESTS)}) g(license, digest)
  ) GROUP BY 1
), n AS (
  SELECT {_sql_digest('t.text')} AS digest, min(t.license) AS license FROM (VALUES {_sql_known([k for k in KNOWN_LICENSES if chr(10) not in k[1]])}) t(license, text) GROUP BY 1
), d AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents
), l AS (
  SELECT rid, unnest(string_split(text, chr(10))) AS line FROM d
), m AS (
  SELECT rid, string_agg(DISTINCT n.license, ',' ORDER BY n.license) AS notices
  FROM (SELECT rid, {_sql_digest('line')} AS digest FROM l) x
  JOIN n USING (digest) GROUP BY rid
), w AS (
  SELECT rid, doc_id, {_sql_digest('text')} AS license_digest FROM d
)
SELECT w.doc_id, w.license_digest, k.license, coalesce(m.notices, '') AS notices
FROM w LEFT JOIN k ON k.digest = w.license_digest LEFT JOIN m USING (rid)
"""
