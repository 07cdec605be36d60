"""License scan with DataFrame functions only.

Texts are cut into overlapping windows of words, a size for each class of template lengths, so that an
occurrence of a template lies whole inside some window and makes up a third of it or more. One-row min-hash
bands of a window's shingles retrieve templates (BANDS of them miss a matching window with a chance below
3 in a million); exact containment of the template's shingles in the window decides.

Windows are only built around anchors: words chosen from the templates so that no match is possible
without one of them.
"""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import load

SHINGLE, CONTAINMENT, BANDS = 5, 0.8, 32
#: Template lengths (words) up to which a class reaches; each is 1.5 times the last.
FIRST_CLASS, CLASS_RATIO = 6, 1.5
#: Template words that one plan holds; more templates are scanned for in parts, each a scan of its own. It grows with the templates
#: alone, never with the documents.
PART_WORDS = 200_000

# Fixed texts: common notices by which files and pages name their license.
TEMPLATES = {
    "mit-line": "Released under the MIT License.",
    "mit-notice": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "gpl-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "bsd-conditions": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
    "mpl-2.0-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "isc-notice": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "cc-by-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-nc-4.0-line": "Licensed under CC BY-NC 4.0.",
}


def template_words(text: str) -> list[str]:
    return re.findall("[a-z0-9]+", text.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))


def template_shingles(words: list[str], k: int = SHINGLE) -> list[str]:
    width = min(k, len(words))
    return list(dict.fromkeys(" ".join(words[i : i + width]) for i in range(len(words) - width + 1)))


def size_class(n: int) -> int:
    """The least class length that reaches ``n`` words."""
    size = FIRST_CLASS
    while size < n:
        size = int(size * CLASS_RATIO)
    return size


def window_of(size: int) -> tuple[int, int]:
    """(words of a window, words from one to the next) of a class; any ``size`` words lie in one window."""
    stride = max(1, size // 2)
    return size + stride - 1, stride


def anchors(templates: dict[str, list[str]], containment: float = CONTAINMENT) -> list[str]:
    """Words without any of which no template can be contained: in each template the shingles that lack them
    are fewer than a match needs. Long words come first, those already taken before others."""
    chosen: set[str] = set()
    for words in templates.values():
        shingles = [set(s.split()) for s in template_shingles(words)]
        need = containment * len(shingles)
        while (left := [s for s in shingles if not s & chosen]) and len(left) >= need:
            chosen.add(max({w for s in left for w in s}, key=lambda w: (len(w) >= 6, sum(w in s for s in left), len(w), w)))
    return sorted(chosen)


def _windows(at: Column, size: int) -> Column:
    """Structs (size, start, width) of the class's windows that hold one of the positions ``at``."""
    width, stride = window_of(size)
    numbers = F.transform(at, lambda p: F.sequence(F.greatest(F.lit(0), F.ceil((p - width + 1) / stride).cast("int")), F.floor(p / stride).cast("int")))
    return F.transform(F.array_distinct(F.flatten(numbers)), lambda k: F.struct(F.lit(size).alias("size"), (k * stride).alias("start"), F.lit(width).alias("width")))


def _band(column: str, band: int) -> Column:
    return F.array_min(F.transform(column, lambda s: F.xxhash64(s, F.lit(band))))


def _bands(column: str) -> Column:
    return F.array(*[_band(column, band) for band in range(BANDS)])


def scan(docs: DataFrame, templates: dict[str, str] | None = None, containment: float = CONTAINMENT) -> DataFrame:
    """One row for each document and license found: doc_id, license, containment (the best window's share of the
    template's shingles), n_windows (matching windows), first_word and end_word (around the matching windows).

    ``docs`` has doc_id and text; other columns are ignored. Null and empty texts, an empty table and templates without
    words give no row; repeated rows are each scanned and each give rows. A template of fewer than five words is one
    shingle that stands in windows of its own length only, so it is refused.
    """
    words_of = {name: w for name, text in (TEMPLATES if templates is None else templates).items() if (w := template_words(text))}
    if short := [n for n, w in words_of.items() if len(w) < SHINGLE]:
        raise ValueError(f"templates of fewer than {SHINGLE} words: {short}")
    parts: list[dict] = [{}]
    held = 0
    for name, w in words_of.items():
        if held and held + len(w) > PART_WORDS:
            parts.append({})
            held = 0
        parts[-1][name] = w
        held += len(w)
    return reduce(DataFrame.unionByName, [_scan(docs, part, containment) for part in parts])


def _scan(docs: DataFrame, words_of: dict[str, list[str]], containment: float) -> DataFrame:
    spark = docs.sparkSession
    if not words_of:
        return spark.createDataFrame([], "doc_id bigint, license string, containment double, n_windows bigint, first_word bigint, end_word bigint")
    rows = [(name, size_class(len(w)), template_shingles(w)) for name, w in words_of.items()]
    known = spark.createDataFrame(rows, "license string, size int, t_shingles array<string>")
    marks = anchors(words_of, containment)

    lower = F.translate(F.col("text"), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    hit = docs.select(F.col("doc_id").cast("long").alias("doc_id"), lower.alias("text")).filter(F.col("text").rlike("|".join(marks)))
    hit = hit.select("doc_id", F.monotonically_increasing_id().alias("row"), F.regexp_extract_all("text", F.lit("[a-z0-9]+"), 0).alias("words"))

    # windows of each class that hold an anchor
    at = F.filter(F.transform("words", lambda w, i: F.when(w.isin(marks), i)), lambda i: i.isNotNull())
    placed = F.concat(*[_windows(at, size) for size in sorted({r[1] for r in rows})])
    windows = hit.select("doc_id", "row", "words", F.explode(placed).alias("w")).select("doc_id", "row", "w.size", "w.start", F.slice("words", F.col("w.start") + 1, F.col("w.width")).alias("words"))
    windows = windows.filter(F.size("words") >= SHINGLE)
    shingles = F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("words") - (SHINGLE - 1)), lambda i: F.concat_ws(" ", F.slice("words", i, SHINGLE))))
    windows = windows.select("doc_id", "row", "size", "start", F.size("words").alias("n"), shingles.alias("shingles"))

    of_window = windows.select("*", F.posexplode(_bands("shingles")).alias("band", "hash"))
    of_template = known.select("license", "size", "t_shingles", F.posexplode(_bands("t_shingles")).alias("band", "hash"))
    found = of_window.join(F.broadcast(of_template), ["size", "band", "hash"])
    share = F.size(F.array_intersect("shingles", "t_shingles")) / F.size("t_shingles")
    found = found.select("doc_id", "row", "license", "start", (F.col("start") + F.col("n")).alias("end"), share.alias("containment")).filter(F.col("containment") >= containment).distinct()
    out = found.groupBy("row", "doc_id", "license").agg(F.max("containment").alias("containment"), F.count(F.lit(1)).alias("n_windows"), F.min("start").cast("long").alias("first_word"), F.max("end").cast("long").alias("end_word"))
    return out.drop("row")


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(load(spark, sf_dir, "documents"))


def oracle() -> str:
    """The same rows in DuckDB: all windows of all texts, without anchors or min-hashes."""
    names = [(n, template_words(t)) for n, t in TEMPLATES.items()]
    values = ", ".join(f"('{n}', {size_class(len(w))}, '{s}')" for n, w in names for s in template_shingles(w))
    classes = ", ".join(f"({s}, {window_of(s)[0]}, {window_of(s)[1]})" for s in sorted({size_class(len(w)) for _, w in names}))
    return f"""
WITH t(license, size, shingle) AS (VALUES {values}), c(size, width, stride) AS (VALUES {classes}),
nt AS (SELECT license, count(*) AS n FROM t GROUP BY license),
w AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[a-z0-9]+') AS w FROM documents),
p AS (SELECT doc_id, w, i, array_to_string(w[i + 1 : i + {SHINGLE}], ' ') AS shingle FROM (SELECT doc_id, w, unnest(range(0, len(w) - {SHINGLE - 1})) AS i FROM w WHERE len(w) >= {SHINGLE})),
h AS (SELECT p.doc_id, len(p.w) AS n, p.i, t.license, t.size, t.shingle, c.width, c.stride FROM p JOIN t ON p.shingle = t.shingle JOIN c ON c.size = t.size),
k AS (SELECT doc_id, n, license, shingle, width, stride, unnest(range(greatest(0, CAST(ceil((i + {SHINGLE} - width) / stride) AS BIGINT)), i // stride + 1)) AS k FROM h),
m AS (SELECT doc_id, license, k * stride AS s, least(n, k * stride + width) AS e, count(DISTINCT shingle) AS hit FROM k GROUP BY doc_id, license, k, stride, width, n)
SELECT doc_id, m.license, max(hit / nt.n) AS containment, count(*) AS n_windows, CAST(min(s) AS BIGINT) AS first_word, CAST(max(e) AS BIGINT) AS end_word
FROM m JOIN nt ON nt.license = m.license WHERE hit / nt.n >= {CONTAINMENT} GROUP BY doc_id, m.license"""


OP5_SQL = oracle()
