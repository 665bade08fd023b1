"""License scans with DataFrame expressions only.

Templates are partitioned by size and texts are read through overlapping windows that fit each size class (see ``windows``); MinHash bands of a
window retrieve templates, and the exact containment of the template's shingles in the whole text decides. There are bands enough that a window with half
of what a match needs misses its template with a probability of at most ``MISS``, so that a notice split in two by a page break or a side note is found too.

Everything up to the last small aggregation happens inside a row: no shuffle of texts, no skew. Two exact short cuts keep it cheap: a text that has no anchor
word (one word of every template shingle is an anchor) holds no template shingle, and a window that holds no shingle of its class
shares no minimum with a template of that class.

Words are runs of letters and digits of the lower-cased text, shingles five of them; templates must have five words. Null and empty
texts match nothing. Rows that repeat an id are reported together.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm import windows
from graphshard.llm.common import table

WIDTH, PERCENT, MISS = 5, 80, 1e-6
#: Template shingles that may be broadcast; a larger set is searched in blocks.
BLOCK_SHINGLES = 20_000

# The wording of common license notices.
TEMPLATES = {
    "mit-notice": "Released under the MIT License.",
    "mit-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions",
    "mit-licensed": "This project is licensed under the MIT License.",
    "apache-2-notice": "Licensed under the Apache License, Version 2.0.",
    "apache-2-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "gpl-3-notice": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "gpl-warranty": "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "cc-by-nc-4-notice": "Licensed under CC BY-NC 4.0.",
    "cc-by-4-notice": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "bsd-conditions": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "mpl-2-header": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "gpl-2-header": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "lgpl-header": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    "agpl-3-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "cc-by-sa-4-notice": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "bsd-disclaimer": "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.",
    "isc-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
}


def let(value: Column, use) -> Column:
    """``use(value)`` with the value computed once a row: a lambda's argument is bound, not substituted."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def shingles_of(words: Column) -> Column:
    """64-bit shingle hashes in text order; none for fewer than WIDTH words."""
    def runs(ws: Column) -> Column:
        return F.when(F.size(ws) < WIDTH, F.array().cast("array<bigint>")).otherwise(F.transform(F.sequence(F.lit(0), F.size(ws) - WIDTH), lambda i: F.xxhash64(*(F.get(ws, i + k) for k in range(WIDTH)))))

    return let(words, runs)


def minima(hashes: Column, bands: int, size_class: Column) -> Column:
    """One key a band: the band's number, the class and the least seeded hash."""

    def key(band: int) -> Column:
        return F.xxhash64(F.lit(band), size_class, F.array_min(F.transform(hashes, lambda h: F.xxhash64(h, F.lit(band)))))

    return F.array(*map(key, range(bands)))


def _anchors(text: str) -> set[str]:
    ws = [w for w in re.split(r"[\W_]+", text.lower()) if w]
    return {max(ws[i : i + WIDTH], key=lambda w: (len(w), w)) for i in range(len(ws) - WIDTH + 1)}


def _longs(values: list[int]) -> Column:
    return F.from_json(F.lit("[" + ",".join(map(str, values)) + "]"), "array<bigint>") if not values else F.array(*(F.lit(v).cast("bigint") for v in values))


def _blocks(templates: dict[str, str]) -> list[dict[str, str]]:
    out: list[dict[str, str]] = [{}]
    held = 0
    for name, text in sorted(templates.items()):
        n = len(text.split())
        if held + n > BLOCK_SHINGLES and out[-1]:
            out.append({})
            held = 0
        out[-1][name] = text
        held += n
    return out


def find_licenses(docs: DataFrame, templates: dict[str, str] | None = None, percent: int = PERCENT, miss: float = MISS) -> DataFrame:
    """(doc_id, license, shared, template_shingles, word_at): templates found in a document, their shingles there, and where their best window starts.

    Licenses that share wording are reported each; the one with all its shingles is the one that is there.
    """
    found = None
    for block in _blocks(TEMPLATES if templates is None else templates):
        part = _find(docs, block, percent, miss)
        found = part if found is None else found.unionByName(part)
    return found


def _find(docs: DataFrame, templates: dict[str, str], percent: int, miss: float) -> DataFrame:
    spark = docs.sparkSession
    names = spark.createDataFrame(sorted(templates.items()), "license string, text string")
    own = names.select("license", F.array_sort(F.array_distinct(shingles_of(words_of(F.col("text"))))).alias("t")).where("size(t) > 0")
    sets = {r["license"]: list(r["t"]) for r in own.collect()}  # a block's templates: bounded by BLOCK_SHINGLES
    by_class: dict[int, set[int]] = {}
    for t in sets.values():
        by_class.setdefault(windows.size_class(len(t)), set()).update(t)
    classes = sorted(by_class)
    bands = windows.bands_for(classes, percent / 200, 1, miss)
    anchors = sorted(set().union(*(_anchors(templates[n]) for n in sets))) if sets else []

    size_class = F.lit(None).cast("int")
    for c in classes:
        size_class = F.when(F.size("t").between(2**c, 2 ** (c + 1) - 1), F.lit(c)).otherwise(size_class)
    index = own.withColumn("class", size_class).withColumn("key", F.explode(minima(F.col("t"), bands, F.col("class")))).select("key", "license", "t")

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), words_of(F.col("text").cast("string")).alias("w"))
    texts = texts.where(F.arrays_overlap("w", F.array(*(F.lit(a) for a in anchors))) if anchors else F.lit(False))
    texts = texts.select("doc_id", shingles_of(F.col("w")).alias("h"))
    every = _longs(sorted(set().union(*by_class.values()))) if by_class else F.array().cast("array<bigint>")
    texts = texts.withColumn("own", F.array_intersect("h", every))  # at most the block's shingles
    texts = texts.where("size(own) > 0")

    def starts(h: Column, c: int) -> Column:
        """The windows of class c that hold one of its template shingles."""
        length, stride = windows.layout(c)
        none = F.array().cast("array<struct<class:int,at:int,length:int>>")

        def around(hits: Column) -> Column:
            at = F.filter(F.transform(h, lambda x, i: F.when(F.array_contains(hits, x), i)), lambda i: i.isNotNull())
            wins = F.flatten(F.transform(at, lambda p: F.sequence(F.greatest(F.lit(0), F.floor((p - length) / stride).cast("int") + 1), F.floor(p / stride).cast("int"))))
            return F.when(F.size(hits) > 0, F.transform(F.array_distinct(wins), lambda k: F.struct(F.lit(c).alias("class"), (k * stride).cast("int").alias("at"), F.lit(length).alias("length")))).otherwise(none)

        return let(F.array_intersect(h, _longs(sorted(by_class[c]))), around)

    spots = texts.withColumn("spot", F.explode(let(F.col("h"), lambda h: F.flatten(F.array(*(starts(h, c) for c in classes)))))) if classes else texts.withColumn("spot", F.lit(None).cast("struct<class:int,at:int,length:int>")).where(F.lit(False))
    cut = spots.select("doc_id", "own", "spot.at", "spot.class", F.expr("slice(h, spot.at + 1, spot.length)").alias("win"))
    keyed = cut.select("doc_id", "at", "own", "win", F.explode(minima(F.col("win"), bands, F.col("class"))).alias("key"))
    hits = keyed.join(F.broadcast(index), "key").withColumn("shared", F.size(F.array_intersect("own", "t")))
    sure = hits.where(100 * F.col("shared") >= percent * F.size("t")).withColumn("here", F.size(F.array_intersect("win", "t")))
    return sure.groupBy("doc_id", "license").agg(F.max("shared").cast("long").alias("shared"), F.max(F.size("t")).cast("long").alias("template_shingles"), F.max_by("at", F.struct("here", -F.col("at"))).cast("long").alias("word_at"))


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_licenses(table(spark, sf_dir, "documents"))
