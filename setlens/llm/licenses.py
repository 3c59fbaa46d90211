"""License scans: whole texts are brought to a canonical form and looked up by digest; DataFrame functions only.

The canonical form folds A-Z, drops comment marks, lines that only state a copyright and a first line that only names the licence, writes equivalent spellings one way, and
turns punctuation and white space into single spaces. The known texts go through the same expression, so the join is an
equality of 256-bit digests; the known side has a fixed number of rows and is broadcast, so that hot copies of one
licence move nothing.

Defined results: null, empty or blank text, and one of only such lines, has the digest of the empty string and no license; a text that equals a known
one up to the canonical form gets its name; equal rows give equal results; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: Public texts and one-line notices.
_WARRANTY = """THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_ISC_WARRANTY = """THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""
_BSD_HEAD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."""
_BSD_TAIL = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
KNOWN = {
    "MIT": f"""Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.
{_WARRANTY}""",
    "ISC": f"""Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.
{_ISC_WARRANTY}""",
    "0BSD": f"""Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.
{_ISC_WARRANTY}""",
    "BSD-2-Clause": f"{_BSD_HEAD}\n{_BSD_TAIL}",
    "BSD-3-Clause": f"""{_BSD_HEAD}
3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.
{_BSD_TAIL}""",
    "Zlib": """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.
Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:
1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.
2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution.""",
    "BSL-1.0": """Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:
The copyright notices in the Software and this entire statement, including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE, TITLE AND NON-INFRINGEMENT. IN NO EVENT SHALL THE COPYRIGHT HOLDERS OR ANYONE DISTRIBUTING THE SOFTWARE BE LIABLE FOR ANY DAMAGES OR OTHER LIABILITY, WHETHER IN CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "notice:MIT": "Released under the MIT License.",
    "notice:Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "notice:GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "notice:CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
}

#: Equivalent spellings, as (pattern, written as); both regex dialects in use read them alike.
SPELLINGS = [
    (r"licence", "license"),
    (r"\bsub license", "sublicense"),
    (r"\bnon infringement", "noninfringement"),
    (r"\backnowledgement", "acknowledgment"),
    (r"\bauthorisation", "authorization"),
    (r"\bfavour", "favor"),
    (r"\bper cent\b", "percent"),
    (r"\bcopyright owner", "copyright holder"),
    (r"\bhttps\b", "http"),
]
COPYRIGHT_LINE = r"(?m)^[\x20\t#*/;-]*(?:copyright[\x20\t]*(?:\(c\)|©|[0-9]{4}|<|\[)|©|\(c\)[\x20\t]*[0-9]{4}|all rights reserved)[^\n]*$"
#: A first line that only names the licence whose text follows; copyright lines are gone by then.
TITLE_LINE = r"^[\x20\t\r\n#*/;-]*(?:the[\x20\t]+)?(?:mit|expat|isc|zlib(?:/libpng)?|0bsd|boost software|bsd[\x20\t-]+(?:zero|[0-3])[\x20\t-]*clause(?:[\x20\t]+\"[a-z]+\"(?:[\x20\t]+or[\x20\t]+\"[a-z]+\")?)?)[\x20\t]+licen[cs]e(?:[\x20\t]*\([a-z0-9.\x20-]*\))?(?:[\x20\t-]+version[\x20\t]+[0-9.]+[^\n]*)?[\x20\t\r:.]*\n"
PUNCTUATION = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
MOST_TEXT = 32 << 20
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Typographic marks and what they are written as.
MARKS, PLAIN = "“”‘’–— ", "\"\"''-- "


def canonical(text: Column) -> Column:
    out = F.translate(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), MARKS, PLAIN)
    out = F.regexp_replace(out, COPYRIGHT_LINE, " ")
    out = F.regexp_replace(out, TITLE_LINE, " ")
    out = F.regexp_replace(out, PUNCTUATION, " ")
    for pattern, plain in SPELLINGS:
        out = F.regexp_replace(out, pattern, plain)
    return F.trim(F.regexp_replace(out, r"\x20+", " "))


def texts_in(spark: SparkSession, folder: str) -> dict[str, str]:
    """Further known texts: one a file of the folder, named as the file; at most MOST_TEXT characters in all."""
    files = spark.read.text(folder, wholetext=True).select(F.element_at(F.split(F.col("_metadata.file_path"), "/"), -1).alias("name"), "value")
    if (files.agg(F.sum(F.length("value"))).first()[0] or 0) > MOST_TEXT:
        raise ValueError(f"the texts in {folder} have over {MOST_TEXT} characters")
    return {r["name"]: r["value"] for r in files.collect()}


def known_licenses(spark: SparkSession, texts: dict[str, str]) -> DataFrame:
    rows = spark.range(1).select(F.explode(F.create_map(*(F.lit(x) for pair in texts.items() for x in pair))).alias("license", "body"))
    return rows.select("license", F.sha2(canonical(F.col("body")).cast("binary"), 256).alias("known")).groupBy("known").agg(F.min("license").alias("license"))


def scan_licenses(docs: DataFrame, texts: dict[str, str] | None = None) -> DataFrame:
    """(doc_id, digest, license) of each document; license is null where the whole text is no known one."""
    rows = docs.select("doc_id", F.sha2(canonical(F.col("text")).cast("binary"), 256).alias("digest"))
    known = known_licenses(docs.sparkSession, KNOWN if texts is None else texts)
    return rows.join(F.broadcast(known), rows["digest"] == known["known"], "left").select("doc_id", "digest", "license")


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))


def _sql(text: str) -> str:
    quoted = lambda s: "'" + s.replace("'", "''") + "'"
    out = f"translate(translate(coalesce({text}, ''), '{UPPER}', '{LOWER}'), {quoted(MARKS)}, {quoted(PLAIN)})"
    for pattern, plain in [(COPYRIGHT_LINE, " "), (TITLE_LINE, " "), (PUNCTUATION, " "), *SPELLINGS, (r"\x20+", " ")]:
        out = f"regexp_replace({out}, {quoted(pattern)}, {quoted(plain)}, 'g')"
    return f"sha256(trim({out}, ' '))"


def oracle() -> str:
    rows = ", ".join("('{}', '{}')".format(k, v.replace("'", "''")) for k, v in KNOWN.items())
    return f"""
WITH texts(license, body) AS (VALUES {rows}),
known AS (SELECT {_sql('body')} AS known, min(license) AS license FROM texts GROUP BY 1),
rows AS (SELECT doc_id, {_sql('text')} AS digest FROM documents)
SELECT doc_id, digest, license FROM rows LEFT JOIN known ON digest = known
"""
