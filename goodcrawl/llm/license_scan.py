"""License scans: MinHash bands over overlapping text windows retrieve templates, exact shingle containment verifies them.

Shingles are five words. A long template is indexed by the MinHash bands of each of its windows of ``WINDOW`` shingles, at
every alignment; a text is cut into such windows at every ``STEP`` shingles (twelve words each, sharing eight with the
next), so an unchanged stretch of fifteen words holds a whole window and collides for certain. With ``BANDS`` bands of ``ROWS``
values, a window of similarity s to a template's window collides with probability 1 - (1 - s^ROWS)^BANDS: 0.98 at 0.8.
A short template has windows of one shingle, whose band is the shingle: any shared shingle collides. A template is found
if the text holds ``CONTAINED`` of its shingles.

Templates are a fixed short list, so their bands are constants of the plan; a list of hundreds would want them in a table.
Everything is row-local DataFrame expressions; nothing is shuffled.

Defined cases: a null, empty or short text has no windows and no licenses; repeated rows each have their row; an empty
table gives no rows; equal containments are listed by name; very long texts are read whole; further columns are ignored.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.llm.common import documents

SHINGLE = 5
WINDOW, STEP = 8, 4
BANDS, ROWS = 4, 2
CONTAINED = 0.8

# Public license notices.
TEMPLATES = {
    "apache-2.0-line": "Licensed under the Apache License, Version 2.0",
    "mit-line": "Released under the MIT License",
    "gpl-3.0-line": "This work is licensed under the GNU General Public License, version 3",
    "cc-by-nc-4.0-line": "Licensed under CC BY-NC 4.0",
    "cc-by-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License",
    "cc-by-sa-4.0-line": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License",
    "apache-2.0": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "mit": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.',
    "gpl-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
}


def _words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def _hashed(rows: DataFrame, text: str) -> DataFrame:
    """rows with ``s``: 64-bit hashes of the five-word shingles in order, empty for fewer words."""
    rows = rows.withColumn("_h", F.transform(_words(F.col(text)), lambda w: F.xxhash64(w)))
    at = F.when(F.size("_h") >= SHINGLE, F.sequence(F.lit(0), F.size("_h") - SHINGLE)).otherwise(F.expr("CAST(array() AS ARRAY<INT>)"))
    return rows.withColumn("s", F.transform(at, lambda i: F.xxhash64(*[F.get("_h", i + j) for j in range(SHINGLE)]))).drop("_h")


def _each_hashed(shingles: str, j: int) -> Column:
    return F.transform(shingles, lambda x: F.xxhash64(x, F.lit(j)))


def _least(starts: str, values: str) -> Column:
    return F.transform(starts, lambda i: F.array_min(F.slice(values, i + 1, WINDOW)))


def _band(values: list[str], b: int) -> Column:
    """Keys of one band: its values in each window, hashed together."""
    first, *rest = [F.col(v) for v in values]
    out = F.transform(first, lambda x: F.xxhash64(F.lit(b), x))
    for v in rest:
        out = F.zip_with(out, v, lambda x, y: F.xxhash64(x, y))
    return out


def _bands(rows: DataFrame, step: int) -> DataFrame:
    """rows with ``bands``: band keys of the windows of ``s`` at each ``step`` and at the end."""
    hashes = [_each_hashed("s", j).alias(f"_p{j}") for j in range(BANDS * ROWS)]
    rows = rows.select("*", *hashes)
    last = F.greatest(F.size("_p0") - WINDOW, F.lit(0))
    starts = F.when(F.size("_p0") > 0, F.array_union(F.sequence(F.lit(0), last, F.lit(step)), F.array(last))).otherwise(F.expr("CAST(array() AS ARRAY<INT>)"))
    rows = rows.withColumn("_at", starts)
    # each array is named outside the window function as well, so that the optimizer doesn't move its making into it
    least = [F.when(F.size(f"_p{j}") > 0, _least("_at", f"_p{j}")).alias(f"_q{j}") for j in range(BANDS * ROWS)]
    rows = rows.select(*[c for c in rows.columns if not c.startswith("_p")], *least)
    keys = [_band([f"_q{b * ROWS + r}" for r in range(ROWS)], b) for b in range(BANDS)]
    keys = [F.coalesce(k, F.expr("CAST(array() AS ARRAY<BIGINT>)")) for k in keys]
    return rows.withColumn("bands", F.concat(*keys)).drop("_at", *[f"_q{j}" for j in range(BANDS * ROWS)])


class TemplateIndex:
    """Shingles and bands of the templates, as constants: a few hundred values, whatever the size of the table.

    A template of fewer than five words can't be indexed and is refused.
    """

    def __init__(self, spark: SparkSession, templates: dict[str, str] = TEMPLATES):
        rows = spark.createDataFrame([(k, t) for k, t in templates.items()], "name string, t string")
        self.shingles = {r.name: list(dict.fromkeys(r.s)) for r in _hashed(rows, "t").select("name", "s").collect()}
        if short := [k for k, s in self.shingles.items() if not s]:
            raise ValueError(f"templates of fewer than {SHINGLE} words: {short}")
        self.long = [k for k, s in self.shingles.items() if len(s) >= 2 * WINDOW - 1]
        self.bands = {r.name: list(dict.fromkeys(r.bands)) for r in _bands(_hashed(rows, "t"), 1).select("name", "bands").collect() if r.name in self.long}
        self.keys = sorted({b for v in self.bands.values() for b in v})
        self.single = sorted({s for k, v in self.shingles.items() if k not in self.long for s in v})


def _longs(values: list[int]) -> Column:
    return F.array(*[F.lit(v).cast("long") for v in values])


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", templates: dict[str, str] = TEMPLATES, contained: float = CONTAINED) -> DataFrame:
    """id, n_windows, candidates (templates retrieved), licenses: array of (name, containment, first word) by name.

    A text of fewer than five words, empty or null has no windows and no licenses. Every row gives one row.
    """
    index = TemplateIndex(docs.sparkSession, templates)
    rows = docs.select(docs[id_col].alias("_id"), F.coalesce(docs[text_col], F.lit("")).alias("_t"))
    rows = _bands(_hashed(rows, "_t").drop("_t"), STEP)
    hit_long = F.arrays_overlap("bands", _longs(index.keys)) if index.keys else F.lit(False)
    hit_short = F.arrays_overlap("s", _longs(index.single)) if index.single else F.lit(False)
    rows = rows.select("_id", "s", (F.size("bands") / BANDS).cast("long").alias("n_windows"), "bands", hit_long.alias("_long"), hit_short.alias("_short"))
    names = []
    for name, shingles in index.shingles.items():
        got = F.col("_long") & F.arrays_overlap("bands", _longs(index.bands[name])) if name in index.long else F.col("_short") & F.arrays_overlap("s", _longs(shingles))
        both = F.array_intersect("s", _longs(shingles))
        first = F.array_position("s", F.get(both, F.lit(0)))
        one = F.struct(F.lit(name).alias("name"), (F.size(both) / len(shingles)).alias("containment"), (first - 1).cast("long").alias("first_word"))
        names.append(F.when(got, one))
    found = F.filter(F.array(*names), lambda x: x.isNotNull())
    rows = rows.select("_id", "n_windows", F.when(F.col("_long") | F.col("_short"), found).otherwise(F.filter(F.array(names[0]), lambda x: F.lit(False))).alias("found"))
    sure = F.array_sort(F.filter("found", lambda x: x["containment"] >= contained))
    return rows.select(F.col("_id").alias(id_col), "n_windows", F.size("found").cast("long").alias("candidates"), sure.alias("licenses"))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_windows, candidates, n_licenses, licenses (name:containment in thousandths:first word, comma-joined)."""
    found = scan(documents(spark, sf_dir))
    shown = F.transform("licenses", lambda x: F.concat_ws(":", x["name"], F.round(x["containment"] * 1000).cast("int").cast("string"), x["first_word"].cast("string")))
    return found.select("doc_id", "n_windows", "candidates", F.size("licenses").cast("long").alias("n_licenses"), F.array_join(shown, ",").alias("licenses"))


def plain_words(text: str | None) -> list[str]:
    """The words of a text as the scan takes them, for brute-force tests."""
    return re.findall(r"[^\W_]+", (text or "").lower())
