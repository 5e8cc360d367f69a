"""Licence scan by canonical digest: whole texts, normalised, joined by hash to the digests of known licences.

JVM expressions only.  Normal form: lower case; copyright and rights-reserved lines out; equivalent spellings united;
everything but letters and digits to single blanks; SHA-256.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Published short licence texts and standard notices, by SPDX identifier.
_PERMISSION = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so"
_AS_IS = "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
_ISC_AS_IS = "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
KNOWN = (
    ("MIT", f"MIT License\n\n{_PERMISSION}, subject to the following conditions:\n\nThe above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\n\n{_AS_IS}"),
    ("MIT", f"{_PERMISSION}, subject to the following conditions:\n\nThe above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\n\n{_AS_IS}"),
    ("MIT-0", f"MIT No Attribution\n\n{_PERMISSION}.\n\n{_AS_IS}"),
    ("ISC", f"Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.\n\n{_ISC_AS_IS}"),
    ("0BSD", f"Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.\n\n{_ISC_AS_IS}"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("MIT", "Released under the MIT License."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0-or-later", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>."),
)
# Spellings that mean the same in a licence.
SPELLINGS = (("licence", "license"), ("licences", "licenses"), ("licenced", "licensed"), ("sublicence", "sublicense"), ("acknowledgement", "acknowledgment"), ("analogue", "analog"), ("authorisation", "authorization"), ("judgement", "judgment"), ("merchantibility", "merchantability"), ("organisation", "organization"), ("recognise", "recognize"), ("utilisation", "utilization"), ("fulfil", "fulfill"), ("favour", "favor"), ("labour", "labor"), ("behaviour", "behavior"), ("copyright owner", "copyright holder"), ("per cent", "percent"), ("whilst", "while"), ("noncommercial", "non commercial"), ("non infringement", "noninfringement"), ("https", "http"))


def normalise(col):
    """Canonical form of a text; null stays null, a text of notices and punctuation only becomes empty."""
    text = F.lower(col)
    text = F.regexp_replace(text, r"(?m)^[^\p{L}\n]*(?:copyright\b(?=[^\n]*(?:\(c\)|©|\d{4}))|\(c\)|©|all rights reserved)[^\n]*$", " ")
    text = F.replace(text, F.lit("&"), F.lit(" and "))
    text = F.trim(F.regexp_replace(text, r"[^\p{L}\p{N}]+", " "))
    pairs = sorted(SPELLINGS, key=lambda p: -len(p[0]))
    any_of = "|".join(a for a, _ in pairs)
    fixed = text
    for a, b in pairs:
        fixed = F.regexp_replace(fixed, rf"\b{a}\b", b)
    return F.when(F.rlike(text, F.lit(rf"\b(?:{any_of})\b")), fixed).otherwise(text)


def known(spark: SparkSession) -> DataFrame:
    """(licence, known_digest): a few rows, one per known text."""
    frame = spark.createDataFrame(list(KNOWN), "licence string, body string")
    return registry_of(frame)


def registry_of(texts: DataFrame) -> DataFrame:
    """Registry from a table of whole licence texts (licence, body).  Null and empty bodies are left out; of equal texts
    under several names the first name counts.
    """
    plain = texts.select("licence", normalise(F.col("body").cast("string")).alias("plain")).where("plain <> ''")
    return plain.groupBy(F.sha2("plain", 256).alias("known_digest")).agg(F.min("licence").alias("licence")).select("licence", "known_digest")


def registry_from_folder(spark: SparkSession, path: str) -> DataFrame:
    """Registry from a folder of licence files, one whole text each, named by licence (extensions do not count)."""
    files = spark.read.text(path, wholetext=True).select(F.regexp_extract(F.input_file_name(), r"([^/]+?)(?:\.txt|\.md)?$", 1).alias("licence"), F.col("value").alias("body"))
    return registry_of(files)


def scan(docs: DataFrame, registry: DataFrame | None = None) -> DataFrame:
    """(doc_id, canonical_sha256, licence, is_licence) for every input row; licence is null without a match.

    Whole texts are compared.  Null text: null digest, no match; a text that is empty once normalised matches nothing.
    Repeated rows are judged alike.  Only doc_id and text are read.  The registry (licence, known_digest) defaults to
    the built-in list of short texts and notices, whose size is fixed; a given one (see :func:`registry_of`) is joined
    as Spark sees fit, the first licence by name counting where a digest comes twice.
    """
    named = F.broadcast(known(docs.sparkSession)) if registry is None else registry.groupBy("known_digest").agg(F.min("licence").alias("licence"))
    plain = normalise(F.col("text"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.when(plain != "", F.sha2(plain, 256)).alias("canonical_sha256"))
    found = rows.join(named, F.col("canonical_sha256") == F.col("known_digest"), "left")
    return found.select("doc_id", "canonical_sha256", "licence", F.col("licence").isNotNull().alias("is_licence"))
