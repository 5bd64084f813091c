"""Licence texts by canonical digest.

A text is put into canonical form (lower case, copyright lines out, equivalent spellings as one, only
letters and digits kept, single blanks) and its sha256 is hash-joined to the digests of known licences.
All of it is SQL functions; the licence table is a parameter, bounded by `limit_bytes` before it is
broadcast, and joined by shuffle beyond that.

Null and empty texts match nothing (canonical digest null). Repeated rows stay; several licence names
with one canonical text give the alphabetically first name, so a document has one row. Other columns are ignored,
whatever their names; an empty table gives an empty result, and without known licences all license_id are null.
"""

from __future__ import annotations

import pkgutil
import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .runtime import pick

# Spellings that licence matching treats alike.
SPELLINGS = [
    ("licence", "license"),
    ("sub license", "sublicense"),
    ("sub-license", "sublicense"),
    ("non-commercial", "noncommercial"),
    ("copyright holder", "copyright owner"),
    ("per cent", "percent"),
    ("organisation", "organization"),
    ("authorisation", "authorization"),
    ("authorised", "authorized"),
    ("favour", "favor"),
    ("whilst", "while"),
    ("https", "http"),
    ("merchantibility", "merchantability"),
]

#: Short public texts and notices by name; the files of FILES are the longer ones.
KNOWN = {
    "MIT": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.',
    "ISC": 'Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.',
    "0BSD": 'Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.',
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "CC-BY-NC-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "GPL-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
}

#: Full texts, license_texts/<name>.txt; the first paragraph of each is its title.
FILES = ["Apache-2.0", "Artistic-1.0-Perl", "BSD-2-Clause", "BSD-3-Clause", "BSD-3-Clause-UC", "CC0-1.0", "GFDL-1.2", "GFDL-1.3", "GPL-1.0", "GPL-2.0", "GPL-3.0", "LGPL-2.0", "LGPL-2.1", "LGPL-3.0", "MPL-1.1", "MPL-2.0"]

#: Titles that licence files put above a text.
TITLES = {
    "MIT": ["MIT License", "The MIT License", "The MIT License (MIT)"],
    "ISC": ["ISC License", "The ISC License", "ISC License (ISC)"],
    "0BSD": ["BSD Zero Clause License", "Zero-Clause BSD", "BSD Zero Clause License (0BSD)"],
    "BSD-2-Clause": ["The BSD 2-Clause License", "Simplified BSD License"],
    "BSD-3-Clause": ["The BSD 3-Clause License", "BSD License", "New BSD License", "Modified BSD License"],
}
_END = re.compile(r"END OF TERMS AND CONDITIONS")


def full_texts() -> list[tuple[str, str]]:
    """Name and text of the full licences: with title, without it, under other titles, and each also without what
    follows the end of the terms."""
    out = []
    bodies = {name: KNOWN[name] for name in TITLES if name in KNOWN}
    for name in FILES:
        text = pkgutil.get_data(__package__, f"license_texts/{name}.txt").decode().strip()
        out.append((name, text))
        bodies[name] = re.split(r"\n[ \t]*\n", text, maxsplit=1)[1]
    for name, body in bodies.items():
        out += [(name, body)] + [(name, f"{title}\n\n{body}") for title in TITLES.get(name, [])]
    return out + [(name, text[: m.end()]) for name, text in out if (m := _END.search(text))]


def canonical(text: Column) -> Column:
    """Canonical form of a text."""
    out = F.lower(text)
    out = F.regexp_replace(out, r"(?m)^[^\p{L}\p{N}\n]*(copyright|\(c\)|©)[^\n]*[0-9]{4}[^\n]*$", " ")
    out = F.regexp_replace(out, r"(?m)^[^\p{L}\p{N}\n]*all rights reserved[^\p{L}\p{N}\n]*$", " ")
    for a, b in SPELLINGS:
        out = F.replace(out, F.lit(a), F.lit(b))
    out = F.regexp_replace(out, r"[^\p{L}\p{N}]+", " ")
    return F.trim(out)


def known_licenses(spark: SparkSession, extra: DataFrame | None = None) -> DataFrame:
    """license_id and digest, one row for each canonical text. extra: more rows (license_id, text)."""
    base = spark.createDataFrame(list(KNOWN.items()), "license_id string, text string")
    if extra is not None:
        base = base.unionByName(pick(extra, "license_id", "text"))
    digests = base.withColumn("canon", canonical(F.col("text"))).where("canon <> ''")
    return digests.groupBy(F.sha2("canon", 256).alias("digest")).agg(F.min("license_id").alias("license_id"))


def all_licenses(spark: SparkSession) -> DataFrame:
    """Digests of KNOWN and of the full texts."""
    return known_licenses(spark, spark.createDataFrame(full_texts(), "license_id string, text string"))


def scan(docs: DataFrame, licenses: DataFrame, *, limit_rows: int = 20_000, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, canon_sha256, license_id (null: no known licence) of each row."""
    canon = pick(docs, key, text).select(F.col(key).alias("doc_id"), canonical(F.col(text).cast("string")).alias("canon"))
    digests = canon.select("doc_id", F.when(F.col("canon") != "", F.sha2("canon", 256)).alias("canon_sha256"))
    # A licence row is a digest and a name, under 1 kB: so many rows are a proven bound for a broadcast.
    small = licenses.limit(limit_rows + 1).count() <= limit_rows
    right = licenses.select(F.col("digest").alias("canon_sha256"), "license_id")
    return digests.join(F.broadcast(right) if small else right, "canon_sha256", "left").select("doc_id", "canon_sha256", "license_id")
