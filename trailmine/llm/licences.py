"""Licence scans, in DataFrame functions only: notices in files, licence files, and inheritance by directory.

Three kinds of units of a file are compared with the templates (titles, notices, headers and SPDX tags of the licences) by the
cosine of sparse TF-IDF vectors over their words: every line, the header (the lines up to the first blank one, as one
text, so that wrapped notices are found), and the whole text of a file that is named like a licence. The document
frequencies of all words of the compared units come from all files. A cosine of ``THRESHOLD`` needs a shared word
among each template's weightiest ones, as the rest of the template is too light to reach it; only units
with such a word are compared, and nothing is lost. Each distinct list of words is compared once. A file's licence is
that of its best unit.

A file is a licence file if its best unit starts at its first line that is not blank, or if its name says so. A
file without a licence of its own inherits that of the nearest ancestor directory with a licence
file: directories are joined by their paths, each distinct directory once, and files then by directory.
Of several licence files in a directory the best match counts, then the smallest id.

Defined cases: a null or empty text has no lines and inherits; a null path has no directory and
inherits nothing; ties go to the earlier line, then the licence's name; null ids and repeated rows
each get their row; an empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .shared import Scratch, text_or_empty

THRESHOLD = 0.8
#: Words that a broadcast may hold; more are shuffled.
BROADCAST_ROWS = 100_000
#: How each licence's notices, titles and headers read.
NOTICES = (
    ("AGPL-3.0", "This program is licensed under the GNU Affero General Public License, version 3."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC0-1.0", "To the extent possible under law, all copyright and related rights to this work are waived under CC0 1.0."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("ISC", "Released under the ISC License."),
    ("LGPL-3.0", "This library is licensed under the GNU Lesser General Public License, version 3."),
    ("MIT", "Released under the MIT License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    ("AGPL-3.0", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007"),
    ("Apache-2.0", "Apache License Version 2.0, January 2004"),
    ("BSD-3-Clause", "BSD 3-Clause License"),
    ("CC-BY-4.0", "Creative Commons Attribution 4.0 International"),
    ("CC-BY-NC-4.0", "Creative Commons Attribution-NonCommercial 4.0 International"),
    ("CC0-1.0", "CC0 1.0 Universal"),
    ("GPL-3.0", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("ISC", "ISC License"),
    ("LGPL-3.0", "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("MIT", "MIT License"),
    ("MIT", "The MIT License (MIT)"),
    ("MPL-2.0", "Mozilla Public License Version 2.0"),
    ("Unlicense", "The Unlicense"),
    ("AGPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("Apache-2.0", 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0'),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("LGPL-3.0", "This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("MIT", 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:'),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/."),
)
#: With the tag of each licence by its name.
TEMPLATES = NOTICES + tuple((name, f"SPDX-License-Identifier: {name}") for name in sorted({n for n, _ in NOTICES}))
#: File names of licence files.
NAMES = r"(?i)(^|/)(licen[cs]e|copying|unlicense)[^/]*$"


def terms(text: str) -> list[str]:
    """A template's words: runs of ASCII letters and digits, lower-cased."""
    out, word = [], ""
    for c in text.lower() + " ":
        if c.isascii() and c.isalnum():
            word += c
        elif word:
            out.append(word)
            word = ""
    return out


def _terms(line: Column) -> Column:
    return F.filter(F.split(F.lower(line), "[^a-z0-9]+"), lambda w: w != "")


def frequencies(files: DataFrame, text_col: str, vocabulary: list[str]) -> tuple[int, dict[str, int]]:
    """Number of files, and in how many of them each template word occurs."""
    here = files.select(F.array_intersect(_terms(text_or_empty(F.col(text_col))), F.array(*[F.lit(w) for w in vocabulary])).alias("w"))
    counts = {r["w"]: r["n"] for r in here.select(F.explode("w").alias("w")).groupBy("w").agg(F.count("*").alias("n")).collect()}  # one row a template word
    return files.count(), counts


def weights(total: int, counts: dict[str, int], templates=TEMPLATES) -> list[tuple[str, dict[str, float]]]:
    """The licence and the unit vector of each template."""
    vectors = []
    for name, t in templates:
        v = {w: terms(t).count(w) * (math.log((total + 1) / (counts.get(w, 0) + 1)) + 1) for w in set(terms(t))}
        norm = math.sqrt(sum(x * x for x in v.values()))
        vectors.append((name, {w: x / norm for w, x in v.items()}))
    return vectors


def telling(vectors: list[tuple[str, dict[str, float]]], threshold: float = THRESHOLD) -> list[str]:
    """Words of which a unit that reaches the threshold has at least one: without them each template falls short."""
    out = set()
    for _, v in vectors:
        rest = 1.0
        for w in sorted(v, key=lambda w: (-v[w], w)):
            if math.sqrt(max(0.0, rest)) < threshold - 1e-9:
                break
            out.add(w)
            rest -= v[w] ** 2
    return sorted(out)


def scan(spark: SparkSession, files: DataFrame, id_col: str = "doc_id", path: Column | None = None, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """(id_col, path, licence, via, line, cosine, source_dir): via is notice, file or inherited, null where there is none."""
    scratch = Scratch(spark, "licences")
    path = F.col("path") if path is None else path
    base = files.select(F.col(id_col).alias("id"), path.alias("path"), text_or_empty(F.col(text_col)).alias("text"))
    vocabulary = sorted({w for _, t in TEMPLATES for w in terms(t)})
    total, counts = frequencies(base, "text", vocabulary)
    vectors = weights(total, counts)
    hint = "(?i)(^|[^a-z0-9])(" + "|".join(telling(vectors, threshold)) + ")($|[^a-z0-9])"
    every = F.split("text", "\n")
    blank = F.forall(F.slice(every, 1, F.col("x.i")), lambda s: F.trim(s) == "")
    unit = lambda i, s: F.struct(i.cast("int").alias("i"), s.alias("s"))
    start = F.size(F.split(F.regexp_extract("text", r"^\s*", 0), "\n")) - 1
    header = unit(start, F.regexp_extract("text", r"(?s)^\s*(\S.*?)(?:\n[ \t\r]*(?=\n)|$)", 1))
    named = F.coalesce(F.col("path").rlike(NAMES), F.lit(False))
    blocks = F.array(header, F.when(named, unit(start, F.col("text"))))
    units = F.array_union(F.transform(every, lambda s, i: unit(i, s)), F.filter(blocks, lambda x: x.isNotNull() & x["s"].contains("\n")))
    found = base.where(F.col("text").rlike(hint)).select("id", "path", "text", F.explode(F.filter(units, lambda x: x["s"].rlike(hint))).alias("x"))
    found = found.select("id", "path", F.xxhash64("text").alias("tkey"), F.col("x.i").alias("line"), blank.alias("first"), _terms(F.col("x.s")).alias("w"))
    found = scratch.keep(found.withColumn("unit", F.xxhash64("w")), "units")
    # Each distinct list of words once: its words' counts, and in how many files they are.
    words = found.select("unit", "w").dropDuplicates(["unit"]).select("unit", F.explode("w").alias("u")).groupBy("unit", "u").agg(F.count("*").alias("c"))
    # Bounded by the templates: a row a word, and a row a template and word.
    idf = {w: math.log((total + 1) / (counts.get(w, 0) + 1)) + 1 for w in vocabulary}
    known = F.broadcast(spark.createDataFrame(sorted(idf.items()), "u string, idf double"))
    rows = [(k, name, w, x) for k, (name, v) in enumerate(vectors) for w, x in sorted(v.items())]
    told = F.broadcast(spark.createDataFrame(rows, "k int, name string, u string, y double"))
    words = scratch.keep(words.join(known, "u", "left"), "words")
    dots = words.where("idf is not null").join(told, "u").groupBy("unit", "k", "name").agg(F.sum(F.col("c") * F.col("idf") * F.col("y")).alias("dot"))
    best = dots.groupBy("unit").agg(F.min(F.struct((-F.round("dot", 12)).alias("d"), "name")).alias("best")).select("unit", (-F.col("best.d")).alias("dot"), F.col("best.name").alias("name"))
    # No word weighs less than 1. What falls short even so needs no frequencies of its other words.
    least = words.groupBy("unit").agg(F.sum(F.coalesce("idf", F.lit(1.0)) * F.col("c") * F.coalesce("idf", F.lit(1.0)) * F.col("c")).alias("s"))
    best = scratch.keep(best.join(least, "unit").where(F.col("dot") / F.sqrt("s") >= threshold - 1e-9).drop("s"), "best")
    words = scratch.keep(words.join(best.select("unit"), "unit", "left_semi"), "chosen")
    other = scratch.keep(words.where("idf is null").select("u").distinct(), "other")
    other = F.broadcast(other) if other.count() <= BROADCAST_ROWS else other
    files_with = base.select(F.explode(F.array_distinct(_terms(F.col("text")))).alias("u")).join(other, "u", "left_semi").groupBy("u").agg(F.count("*").alias("n"))
    weight = F.col("c") * F.coalesce("idf", F.log((F.lit(total) + 1) / (F.col("n") + 1)) + 1)
    norms = words.join(files_with, "u", "left").groupBy("unit").agg(F.sqrt(F.sum(weight * weight)).alias("norm"))
    # The best template of a unit is that of the largest product, as they share the unit's length.
    best = best.join(norms, "unit").select("unit", F.struct((-F.round(F.col("dot") / F.col("norm"), 9)).alias("c"), "name").alias("best"))
    found = found.join(best.where(-F.col("best.c") >= threshold), "unit")
    own = found.groupBy("id", "path", "tkey").agg(F.min(F.struct("best.c", "line", "best.name", "first")).alias("b"))
    own = scratch.keep(own.select("id", "path", "tkey", F.col("b.name").alias("licence"), (-F.col("b.c")).alias("cosine"), F.col("b.line").alias("line"), (F.col("b.first") | named).alias("file")), "own")
    folder = F.regexp_replace("path", "/?[^/]*$", "")
    rank = W.partitionBy("dir").orderBy(F.desc("cosine"), F.asc_nulls_last("id"), "licence")
    has = own.where("file and path is not null").withColumn("dir", folder).withColumn("r", F.row_number().over(rank)).where("r = 1").select(F.col("dir").alias("source_dir"), F.col("licence").alias("given"))
    # Every distinct directory meets its ancestors; the longest path with a licence file is the nearest.
    dirs = base.where("path is not null").select(folder.alias("dir")).distinct()
    parts = F.split("dir", "/")
    ancestors = dirs.select("dir", F.explode(F.transform(F.sequence(F.lit(0), F.size(parts)), lambda k: F.array_join(F.slice(parts, F.lit(1), k), "/"))).alias("source_dir"))
    near = ancestors.distinct().join(has, "source_dir").groupBy("dir").agg(F.max(F.struct(F.length("source_dir").alias("n"), "source_dir", "given")).alias("g"))
    near = near.select("dir", F.col("g.source_dir").alias("source_dir"), F.col("g.given").alias("given"))
    mine = own.select(F.col("id").alias("oid"), F.col("path").alias("opath"), F.col("tkey").alias("okey"), "licence", "cosine", "line", "file")
    out = base.select("id", "path", F.xxhash64("text").alias("tkey"), folder.alias("dir")).join(mine, F.col("id").eqNullSafe(F.col("oid")) & F.col("path").eqNullSafe(F.col("opath")) & (F.col("tkey") == F.col("okey")), "left").join(near, "dir", "left")
    via = F.when(F.col("licence").isNotNull(), F.when(F.col("file"), "file").otherwise("notice")).when(F.col("given").isNotNull(), "inherited")
    return out.select(F.col("id").alias(id_col), "path", F.coalesce("licence", "given").alias("licence"), via.alias("via"), "line", "cosine", F.when(F.col("licence").isNull(), F.col("source_dir")).alias("source_dir"))
