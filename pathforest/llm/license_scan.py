"""License scan: MinHash bands over overlapping windows find templates, shingle containment verifies.

Texts and templates are sequences of lower-case letter and digit runs, with shingles
of five words, or of all its words for a shorter template. Templates fall into classes of up to 8, 16, 32, ... words; a class of
``cap`` words is looked for in windows of 1.5 ``cap`` words, half a ``cap`` apart, so
every run of ``cap`` words lies whole within some window. Every window gets one-row bands
of MinHash values, as many as :func:`bands_needed` asks for the worst similarity that
a match can have. Windows and templates that share a band are verified: at
least 0.75 of the template's shingles must be in the window. A template shorter than
five words is one shingle, so its windows are keyed by their shingles of that width instead.

A window that can match must hold one of the template's anchor words (any 0.75 of its
shingles include one, see :func:`anchors`). Texts and windows without any are passed
over; that loses no match.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathforest.llm.scratch import materialise

SHINGLE, CONTAINMENT, COLLISION = 5, 0.75, 0.9999
#: Templates up to this many are broadcast; more are joined by shuffle.
BROADCAST_TEMPLATES = 5_000
WORD = r"[\p{L}\p{N}]+"

# Short public notices of licenses.
NOTICES = (
    ("apache-2.0", "Licensed under the Apache License, Version 2.0."),
    (
        "apache-2.0",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the "
        "License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    ),
    ("mit", "Released under the MIT License."),
    ("mit", "This project is licensed under the MIT License."),
    (
        "mit",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated "
        "documentation files, to deal in the Software without restriction",
    ),
    ("gpl-3.0", "This work is licensed under the GNU General Public License, version 3."),
    (
        "gpl",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public "
        "License as published by the Free Software Foundation",
    ),
    ("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0."),
    ("cc-by-4.0", "Licensed under CC BY 4.0."),
    ("cc-by-sa-4.0", "Licensed under CC BY-SA 4.0."),
    ("cc-by-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    (
        "mpl-2.0",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not "
        "distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    ),
    (
        "bsd",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the "
        "following conditions are met",
    ),
    ("unlicense", "This is free and unencumbered software released into the public domain."),
    (
        "isc",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
    ),
    ("all-rights-reserved", "All rights reserved."),
)


def words_of(text: str) -> list[str]:
    return re.findall(r"[^\W_]+", text.lower())


def shingles_of(words: list[str]) -> set[tuple[str, ...]]:
    return {tuple(words[i : i + SHINGLE]) for i in range(max(1, len(words) - SHINGLE + 1))}


def anchors(words: list[str], containment: float = CONTAINMENT) -> list[str]:
    """Words of which every ``containment`` of the shingles has at least one; long words are preferred."""
    shingles, chosen = shingles_of(words), []
    needed = math.ceil(containment * len(shingles) - 1e-9)
    rest = set(shingles)
    while len(rest) >= needed:
        cover = Counter(w for s in rest for w in set(s))
        best = max(cover, key=lambda w: (len(w) >= 7, len(w) >= 4, cover[w], len(w), w))
        chosen.append(best)
        rest = {s for s in rest if best not in s}
    return chosen


def bands_needed(similarity: float, collision: float = COLLISION) -> int:
    """One-row bands that collide with probability ``collision`` at this Jaccard similarity."""
    return 1 if similarity >= 1 else math.ceil(math.log(1 - collision) / math.log(1 - similarity))


@dataclass(frozen=True)
class LengthClass:
    cap: int

    @property
    def window(self) -> int:
        return self.cap + self.cap // 2

    @property
    def stride(self) -> int:
        return self.cap // 2

    def least_similarity(self, shingles: int, containment: float = CONTAINMENT) -> float:
        """Jaccard of a window and a template of ``shingles`` that it barely contains."""
        common = math.ceil(containment * shingles - 1e-9)
        return common / (self.window - SHINGLE + 1 + shingles - common)


def class_of(n_words: int) -> LengthClass:
    return LengthClass(max(8, 1 << math.ceil(math.log2(max(1, n_words)))))


def shingle_hashes(words: Column, width: int = SHINGLE) -> Column:
    """Hashes of the shingles of ``width`` words, in text order; fewer words are one shingle, none give none."""
    count = F.greatest(F.size(words) - (width - 1), F.lit(1))
    each = F.transform(F.sequence(F.lit(1), count), lambda i: F.xxhash64(F.array_join(F.slice(words, i, width), " ")))
    return F.when(F.size(words) > 0, each).otherwise(F.array().cast("array<bigint>"))


def min_hashes(shingles: Column, bands: int) -> Column:
    return F.transform(
        F.sequence(F.lit(0), F.lit(bands - 1)), lambda b: F.array_min(F.transform(shingles, lambda h: F.xxhash64(h, b)))
    )


def scan_licenses(
    docs: DataFrame,
    notices: tuple[tuple[str, str], ...] = NOTICES,
    id_col: str = "doc_id",
    text_col: str = "text",
    containment: float = CONTAINMENT,
) -> DataFrame:
    """One row for each document and template: ``id_col, template_id, license, containment, first_word, windows``.

    ``containment`` is the best of the windows, ``first_word`` the number of words before
    the first shared shingle, ``windows`` counts the matching windows. Null and
    empty texts match nothing; ties between templates are all reported; rows that
    share an id count as one document; templates without a word are an error.
    """
    spark = docs.sparkSession
    shaped = [(i, name, words_of(text)) for i, (name, text) in enumerate(notices)]
    if not shaped or any(not w for _, _, w in shaped):
        raise ValueError("every notice needs words")
    by_class: dict[tuple[int, int], list] = {}
    for row in shaped:
        by_class.setdefault((class_of(len(row[2])).cap, min(SHINGLE, len(row[2]))), []).append(row)

    every_anchor = sorted({a for _, _, w in shaped for a in anchors(w, containment)})
    texts = docs.select(F.col(id_col), F.lower(F.coalesce(F.col(text_col), F.lit(""))).alias("__text")).where(
        F.col("__text").rlike(r"(?:" + "|".join(map(re.escape, every_anchor)) + ")")
    )
    spelled = materialise(texts.select(id_col, F.regexp_extract_all("__text", F.lit(WORD), F.lit(0)).alias("__words")), "license-words")

    found = []
    for (cap, width), rows in sorted(by_class.items()):
        kind = LengthClass(cap)
        wanted = F.array(*[F.lit(a) for a in sorted({a for _, _, w in rows for a in anchors(w, containment)})])
        bands = max(bands_needed(kind.least_similarity(len(shingles_of(w)), containment)) for _, _, w in rows) if width == SHINGLE else 0
        templates = _templates(spark, rows, bands, width)
        last = F.greatest(F.size("__words") - 1, F.lit(0))
        starts = F.filter(
            F.sequence(F.lit(0), last, F.lit(kind.stride)),
            lambda s: F.arrays_overlap(F.slice("__words", s + 1, kind.window), wanted),  # noqa: B023
        )
        windows = spelled.select(id_col, "__words", F.explode(starts).alias("__start")).select(
            id_col, "__start", shingle_hashes(F.slice("__words", F.col("__start") + 1, kind.window), width).alias("__shingles")
        )
        keyed = _keyed(windows, "__shingles", bands)
        hit = keyed.join(templates, ["__band", "__key"]).withColumn(
            "containment", F.size(F.array_intersect("__shingles", "__template")) / F.size("__template")
        )
        first = F.filter(F.transform("__shingles", lambda h, i: F.when(F.array_contains("__template", h), i)), lambda i: i.isNotNull())
        found.append(
            hit.where(F.col("containment") >= containment).select(
                id_col, "template_id", "license", "containment", "__start", (F.col("__start") + first[0]).alias("__first")
            )
        )
    every = found[0]
    for more in found[1:]:
        every = every.unionByName(more)
    return (
        every.groupBy(id_col, "template_id", "license", "__start")
        .agg(F.max("containment").alias("containment"), F.min("__first").alias("__first"))
        .groupBy(id_col, "template_id", "license")
        .agg(
            F.max("containment").alias("containment"),
            F.min("__first").cast("long").alias("first_word"),
            F.count("*").alias("windows"),
        )
    )


def _keyed(rows: DataFrame, shingles: str, bands: int) -> DataFrame:
    """``rows`` with a row for each band; without bands, for each distinct shingle as the only band's key."""
    if bands:
        return rows.select("*", F.posexplode(min_hashes(F.col(shingles), bands)).alias("__band", "__key"))
    return rows.select("*", F.lit(0).alias("__band"), F.explode(F.array_distinct(F.col(shingles))).alias("__key"))


def _templates(spark: SparkSession, rows: list, bands: int, width: int) -> DataFrame:
    """``__band, __key, template_id, license, __template``: a row for each band of each template."""
    plain = [(i, name, words) for i, name, words in rows]
    listed = spark.createDataFrame(plain, "template_id int, license string, words array<string>")
    hashed = listed.select("template_id", "license", F.array_distinct(shingle_hashes(F.col("words"), width)).alias("__template"))
    keyed = _keyed(hashed, "__template", bands)
    # the list of notices is an argument: its length, and so the broadcast, doesn't grow with the documents
    return F.broadcast(keyed) if len(rows) <= BROADCAST_TEMPLATES else keyed
