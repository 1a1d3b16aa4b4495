"""License scan by MinHash bands over overlapping windows (DataFrame functions only).

Words are lower-case runs of letters and digits; shingles are five words.  A
text is cut into blocks of ``BLOCK`` shingles; two neighbouring blocks are a
window, so windows overlap by half.  Each window has ``BANDS`` MinHash values,
each a band of its own: a window that shares four fifths of its shingles with a
template's window misses all bands with probability 0.2 ** 5 = 0.0003.
Templates are cut at every offset, so a text window inside a template always
has a template window in line with it.  Templates too short to hold a window
are retrieved through windows of one shingle, whose MinHash is the shingle.

Retrieved templates are verified by exact containment: at least ``CONTAINED`` of
the template's shingles, as text, are in the document.  All of it happens row
by row: no shuffle, and nothing broadcast but the fixed templates.

Edge cases: null or empty text and texts of fewer than five words match
nothing; repeated rows give a row each; other columns are ignored.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table

SHINGLE, BLOCK, BANDS, CONTAINED = 5, 6, 5, 0.8

#: Notices of widely used licenses, public texts.
TEMPLATES = {
    "mit-notice": "Released under the MIT License.",
    "gpl3-notice": "This work is licensed under the GNU General Public License, version 3.",
    "apache2-notice": "Licensed under the Apache License, Version 2.0.",
    "cc-by-nc-notice": "Licensed under CC BY-NC 4.0.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "apache2": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "gpl": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "mpl2": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
}


def let(value, use):
    """``use(value)`` with the value computed once for a row."""
    return F.transform(F.array(value), use)[0]


def words_of(text):
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), "[^a-z0-9]+"), lambda w: w != "")


def _starts(n, size: int):
    """0 .. n - size, or nothing."""
    return F.when(n >= size, F.sequence(F.lit(0), n - size)).otherwise(F.array().cast("array<int>"))


def shingle_hashes(words):
    hashes = F.transform(words, lambda w: F.xxhash64(w))
    return let(hashes, lambda h: F.transform(_starts(F.size(h), SHINGLE), lambda i: F.xxhash64(*[F.get(h, i + j) for j in range(SHINGLE)])))


def shingle_texts(words):
    return F.transform(_starts(F.size(words), SHINGLE), lambda i: F.array_join(F.slice(words, i + 1, SHINGLE), " "))


def _minima(shingles):
    """MinHash values of a set of shingles, one for each band."""
    return let(shingles, lambda own: F.transform(F.array(*map(F.lit, range(BANDS))), lambda j: F.array_min(F.transform(own, lambda x: F.xxhash64(x, j)))))


def window_keys(shingles):
    """Band keys of all windows of two neighbouring blocks."""
    n = F.size(shingles)
    count = F.ceil(n / BLOCK).cast("int")
    blocks = F.transform(_starts(count, 1), lambda b: _minima(F.slice(shingles, b * BLOCK + 1, BLOCK)))
    pairs = let(blocks, lambda m: F.transform(_starts(F.size(m), 2), lambda b: F.zip_with(F.get(m, b), F.get(m, b + 1), lambda x, y: F.least(x, y))))
    return F.flatten(F.transform(pairs, lambda m: F.transform(m, lambda v, j: F.xxhash64(v, j))))


def compiled(spark, templates: dict[str, str]):
    """Of each template: its band keys (windows at every offset), or its shingles if it is short."""
    rows = spark.createDataFrame(list(templates.items()), "id string, text string").withColumn("w", words_of(F.col("text")))
    rows = rows.select("id", shingle_hashes(F.col("w")).alias("h"), shingle_texts(F.col("w")).alias("shingles"))
    wide = 2 * BLOCK
    keys = F.flatten(F.transform(_starts(F.size("h"), wide), lambda o: F.transform(_minima(F.slice(F.col("h"), o + 1, wide)), lambda v, j: F.xxhash64(v, j))))
    # A text window is sure to lie inside a template of a window and a block less one.
    long = F.size("h") >= wide + BLOCK - 1
    return rows.select("id", "shingles", F.when(long, F.array_distinct(keys)).otherwise(F.array().cast("array<bigint>")).alias("keys"), F.when(long, F.array().cast("array<bigint>")).otherwise(F.col("h")).alias("short")).orderBy("id").collect()


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, contained: float = CONTAINED) -> DataFrame:
    """Every document with ``licenses``: (id, containment, first shingle) of the templates in it."""
    found = compiled(docs.sparkSession, templates or TEMPLATES)
    every = lambda name: sorted({k for r in found for k in r[name]}) or [0]
    base = docs.select("doc_id", words_of(F.col("text")).alias("words"))
    hit = let(
        shingle_hashes(F.col("words")),
        lambda h: F.concat(F.filter(h, lambda x: x.isin(*every("short"))), F.filter(window_keys(h), lambda x: x.isin(*every("keys")))),
    )
    marked = base.select("doc_id", "words", F.array_distinct(hit).alias("hits"))

    def verify(own, hits):
        def one(r):
            keys = F.array(*[F.lit(k) for k in (list(r["keys"]) or list(r["short"]))])
            own_texts = list(dict.fromkeys(r["shingles"]))
            score = let(F.array_intersect(F.array(*map(F.lit, own_texts)), own), lambda both: F.struct(F.lit(r["id"]).alias("id"), F.round(F.size(both) / F.lit(len(own_texts)), 6).alias("containment"), F.array_position(own, F.get(both, F.lit(0))).alias("place")))
            return F.when(F.arrays_overlap(keys, hits), score)

        return F.filter(F.array(*map(one, found)), lambda p: p.isNotNull() & (p["containment"] >= contained))

    none = F.array().cast("array<struct<id:string,containment:double,place:bigint>>")
    licenses = F.when(F.size("hits") == 0, none).otherwise(let(shingle_texts(F.col("words")), lambda own: verify(own, F.col("hits"))))
    return marked.select("doc_id", F.size("words").cast("long").alias("n_words"), licenses.alias("licenses"))


def op9_licenses(spark, sf_dir) -> DataFrame:
    found = scan_licenses(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", F.size("licenses").cast("long").alias("n_licenses"), F.array_join(F.transform("licenses", lambda x: x["id"]), ",").alias("license_ids"))


def _oracle() -> str:
    rows = []
    for name, text in TEMPLATES.items():
        w = re.findall("[a-z0-9]+", text.lower())
        rows += sorted({(name, " ".join(w[i : i + SHINGLE])) for i in range(len(w) - SHINGLE + 1)})
    values = ", ".join(f"('{a}', '{b}')" for a, b in rows)
    return f"""
WITH templates(id, shingle) AS (VALUES {values}),
sizes AS (SELECT id, count(*) AS many FROM templates GROUP BY id),
split AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^a-z0-9]+'), lambda x: x <> '') AS w FROM documents),
own AS (
  SELECT DISTINCT doc_id, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3] || ' ' || w[i + 4] AS shingle
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM split)),
matched AS (
  SELECT doc_id, t.id FROM own JOIN templates t USING (shingle) JOIN sizes s ON s.id = t.id
  GROUP BY doc_id, t.id, many HAVING count(*) >= 0.8 * many)
SELECT s.doc_id, len(w)::BIGINT AS n_words, count(m.id)::BIGINT AS n_licenses,
  coalesce(string_agg(m.id, ',' ORDER BY m.id), '') AS license_ids
FROM split s LEFT JOIN matched m ON s.doc_id = m.doc_id GROUP BY s.doc_id, w
"""


ORACLE = _oracle()
