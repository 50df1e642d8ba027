"""Licence scan by MinHash bands over overlapping windows (native expressions only).

A text's words (letters and digits, lower-cased) give five-word shingles.
Windows of ``WINDOW`` shingles start at every ``STRIDE``-th one, so every run of
``STRIDE + 1`` shingles lies within a window; each window's MinHash values are
its bands.  A template is indexed by the bands of all its windows.  A window
that shares a band value with a template retrieves it, and the template's exact
shingle containment in the whole document decides: at least 0.8.

Band settings: a window and a template window of Jaccard similarity ``j`` share
a band of ``r`` rows with probability ``1 - (1 - j^r)^b``.  Of a template of
more than ``STRIDE`` shingles that occurs whole some window holds STRIDE + 1 = 9
of at most 16, so j >= 9/16; with r = 1, b = 8 it is retrieved with probability
0.9987, and longer ones have several such windows.  Shorter templates have
windows of one shingle, each its own MinHash value: of n shingles at least
ceil(0.8 n) must occur, so one of the first ``n - ceil(0.8 n) + 1`` does.

Everything happens within the row of a document: nothing is shuffled.  Templates
are literals of the plan; ``INDEX_LIMIT`` bounds them, larger sets are worked
off in several passes, a template that is larger by itself in one of its own.

Defined cases: texts of any length are scanned whole; null and empty texts and
texts under five words match nothing;
templates under five words are refused; repeated rows give repeated matches; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

SHINGLE = 5
CONTAINMENT = 0.8
WINDOW, STRIDE = 16, 8
BANDS = 8
#: Band values and shingles of the templates of one pass.
INDEX_LIMIT = 50_000

# Public licence notices and whole licence texts, as they are worded.
NOTICES = [
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0"),
    ("Apache-2.0", "you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("MIT", "Released under the MIT License"),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3"),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0"),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
    (
        "MIT",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software "
        "without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit "
        "persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies "
        "or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF "
        "MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, "
        "WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    ),
    (
        "ISC",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this "
        "permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES "
        "OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS "
        "OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    ),
    (
        "BSD-2-Clause",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code "
        "must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this "
        "list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS "
        "AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE "
        "ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, "
        "BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER "
        "IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    ),
    (
        "Zlib",
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. "
        "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following "
        "restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an "
        "acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented "
        "as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    ),
]


def collision_probability(jaccard: float, bands: int = BANDS, rows: int = 1) -> float:
    return 1 - (1 - jaccard**rows) ** bands


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with ``value`` computed once per row."""
    return F.element_at(F.transform(F.array(value), body), 1)


def shingles(text: Column) -> Column:
    """Hashes of the five-word shingles of a text, in order."""
    words = F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")

    def of(h: Column) -> Column:
        five = lambda i: F.xxhash64(*(F.get(h, i + k) for k in range(SHINGLE)))
        return F.when(F.size(h) >= SHINGLE, F.transform(F.sequence(F.lit(0), F.size(h) - SHINGLE), five)).otherwise(F.array().cast("array<bigint>"))

    return _let(F.transform(words, lambda w: F.xxhash64(w)), of)


def bands(s: Column, stride: int = STRIDE) -> Column:
    """MinHash band values of the windows over shingle hashes."""

    def at_starts(starts: Column) -> Column:
        def band(b: int) -> Column:
            salted = F.transform(s, lambda x: F.xxhash64(x, F.lit(b)))
            return _let(salted, lambda p: F.transform(starts, lambda i: F.array_min(F.slice(p, i + 1, F.lit(WINDOW)))))

        return F.concat(*map(band, range(BANDS)))

    starts = F.when(F.size(s) > 0, F.sequence(F.lit(0), F.size(s) - 1, F.lit(stride))).otherwise(F.array().cast("array<int>"))
    return _let(starts, at_starts)


def notice_table(spark: SparkSession) -> DataFrame:
    """``(template_id, license, text)``"""
    return spark.createDataFrame([(i, n, t) for i, (n, t) in enumerate(NOTICES)], "template_id int, license string, text string")


def template_index(templates: DataFrame, containment: float = CONTAINMENT) -> list[dict]:
    """Shingles and retrieval keys of each template, on the driver: a set of templates is small."""
    s = F.col("s")
    rows = templates.select("template_id", "license", F.array_distinct(shingles(F.col("text"))).alias("s"))
    # a template's windows start at every shingle, so that one of them lines up with any window of a text
    needed = F.ceil(F.lit(containment) * F.size(s)).cast("int")
    keys = F.when(F.size(s) <= STRIDE, F.slice(s, F.lit(1), F.size(s) - needed + 1)).otherwise(F.array_distinct(bands(s, 1)))
    found = [r.asDict() for r in rows.select("template_id", "license", "s", keys.alias("keys")).orderBy("template_id").collect()]
    for r in found:
        if not r["s"]:
            raise ValueError(f"template {r['template_id']} has fewer than {SHINGLE} words")
    return found


def scan_licenses(docs: DataFrame, templates: DataFrame | None = None, *, doc_id: str = "doc_id", text: str = "text", containment: float = CONTAINMENT) -> DataFrame:
    """``(doc_id, template_id, license, containment)``, one row per document and template found in it."""
    index = template_index(notice_table(docs.sparkSession) if templates is None else templates, containment)
    passes: list[list[dict]] = [[]]
    for t in index:
        if sum(len(x["s"]) + len(x["keys"]) for x in passes[-1]) + len(t["s"]) + len(t["keys"]) > INDEX_LIMIT:
            passes.append([])
        passes[-1].append(t)
    parts = [_one_pass(docs, p, doc_id, text, containment) for p in passes]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _one_pass(docs: DataFrame, index: list[dict], doc_id: str, text: str, containment: float) -> DataFrame:
    longs = lambda v: F.lit(v) if v else F.array().cast("array<bigint>")
    single = longs(sorted({k for t in index if len(t["s"]) <= STRIDE for k in t["keys"]}))
    windowed = longs(sorted({k for t in index if len(t["s"]) > STRIDE for k in t["keys"]}))
    known = F.array(*(
        F.struct(F.lit(t["template_id"]).alias("template_id"), F.lit(t["license"]).alias("license"), longs(t["s"]).alias("s"), longs(t["keys"]).alias("keys"))
        for t in index
    ))

    def matches(s: Column) -> Column:
        hits = F.concat(F.array_intersect(s, single), F.array_intersect(bands(s), windowed))

        def verified(hit: Column) -> Column:
            retrieved = F.filter(known, lambda t: F.arrays_overlap(t["keys"], hit))
            scored = F.transform(retrieved, lambda t: F.struct(t["template_id"], t["license"], (F.size(F.array_intersect(t["s"], s)) / F.size(t["s"])).alias("containment")))
            good = F.filter(scored, lambda m: m["containment"] >= containment)
            return F.when(F.size(hit) > 0, good)

        return _let(hits, verified)

    found = docs.select(F.col(doc_id).alias("doc_id"), F.explode(_let(shingles(F.col(text).cast("string")), matches)).alias("m"))
    return found.select("doc_id", "m.template_id", "m.license", "m.containment")


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))


def _quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


ORACLE_SQL = (
    r"""
WITH words AS (
  SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{N}]+') AS w FROM documents),
d AS (
  SELECT doc_id, list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) AS s FROM words WHERE len(w) >= 5),
n(template_id, license, text) AS (VALUES """
    + ", ".join(f"({i}, {_quoted(n)}, {_quoted(t)})" for i, (n, t) in enumerate(NOTICES))
    + r"""),
tw AS (SELECT template_id, license, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS w FROM n),
t AS (SELECT template_id, license, list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) AS s FROM tw)
SELECT doc_id, template_id, license, len(list_intersect(t.s, d.s)) / len(t.s)::DOUBLE AS containment
FROM d, t WHERE len(list_intersect(t.s, d.s)) / len(t.s)::DOUBLE >= 0.8
"""
)
