"""Licence statements in documents: a paragraph classifier confirmed by templates.

A multinomial logistic regression over word uni- and bigrams tells licence families apart from each
other and from an unknown class. It is fitted on the templates and shortened forms of them; the unknown class
is ``NEGATIVES`` lines of the corpus, chosen by hash from all lines, without those that hold a template, and
sentences that only talk about licences. The least probability at which a family is named is the one that
all but one in a thousand of a held-out half of the unknown class stay below. The vocabulary holds
only n-grams of the templates that the corpus lines do not have, so a paragraph without any of them is
unknown by definition and never leaves the scan. A named paragraph must then contain the greater part
of some template of its family.

A paragraph is a line, or the lines that a hard-wrapped notice covers. For the latter, from every line on
as many words are compared with a template as it has, whatever their line breaks and comment marks; only
documents that have enough of the template's words at all are compared. The words between the first and
the last that the template needs are then classified as a line is. ``paragraph`` is the first line.

Scanning and scoring are DataFrame functions; weights and templates, tables of fixed size, are
broadcast. Nulls and ties: null and empty texts have no paragraph; equal probabilities go to the family
first by name; repeated rows each give their findings. Other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

NEGATIVES = 4000
UNKNOWN = "unknown"

# fixed values: short public notices by family
TEMPLATES = {
    "agpl": (
        "This work is licensed under the GNU Affero General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation",
        "You should have received a copy of the GNU Affero General Public License along with this program.",
        "SPDX-License-Identifier: AGPL-3.0-or-later",
    ),
    "apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        "SPDX-License-Identifier: Apache-2.0",
    ),
    "bsd": (
        "Released under the BSD License.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
        "SPDX-License-Identifier: BSD-3-Clause",
    ),
    "cc0": (
        "This work is dedicated to the public domain under CC0 1.0 Universal.",
        "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
        "SPDX-License-Identifier: CC0-1.0",
    ),
    "cc-by": ("This work is licensed under a Creative Commons Attribution 4.0 International License.", "Licensed under CC BY 4.0.", "SPDX-License-Identifier: CC-BY-4.0"),
    "cc-by-nc": ("This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "Licensed under CC BY-NC 4.0.", "SPDX-License-Identifier: CC-BY-NC-4.0"),
    "cc-by-sa": ("This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "Licensed under CC BY-SA 4.0.", "SPDX-License-Identifier: CC-BY-SA-4.0"),
    "epl": (
        "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0",
        "Licensed under the Eclipse Public License, version 2.0.",
        "SPDX-License-Identifier: EPL-2.0",
    ),
    "gpl": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
        "You should have received a copy of the GNU General Public License along with this program.",
        "SPDX-License-Identifier: GPL-3.0-or-later",
    ),
    "isc": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
        "Licensed under the ISC license.",
        "SPDX-License-Identifier: ISC",
    ),
    "lgpl": (
        "This library is licensed under the GNU Lesser General Public License, version 3.",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
        "SPDX-License-Identifier: LGPL-3.0-or-later",
    ),
    "mit": (
        "Released under the MIT License.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
        "Licensed under the MIT license.",
        "SPDX-License-Identifier: MIT",
    ),
    "mpl": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "SPDX-License-Identifier: MPL-2.0"),
    "unlicense": (
        "This is free and unencumbered software released into the public domain.",
        "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
        "SPDX-License-Identifier: Unlicense",
    ),
}
#: Sentences that name no licence, for the unknown class.
TALK = (
    "The city council issued a driving license to the applicant after the test.",
    "Read the license before you use the software.",
    "Which license should I choose for my source code?",
    "The publisher keeps all rights and gives no permission to copy the work.",
    "Her fishing license expired in March.",
    "The court ruled that the terms of the license agreement were void.",
    "Permission to film in the public library was granted free of charge.",
    "A copy of the report may be obtained from the public office.",
    "The software is free for any person who wants to modify it.",
    "This program is made available by the foundation.",
)
MARKS = ("dnl", "rem")  # comment marks of letters; the others are no words


def _words(text: str) -> list[str]:
    lower = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)
    return [w for w in "".join(c if c.isascii() and c.isalnum() else " " for c in lower).split(" ") if w]


def _grams(words: list[str]) -> set[str]:
    return {*words, *(f"{a} {b}" for a, b in zip(words, words[1:], strict=False))}


@dataclass
class LicenceModel:
    """Families, weights per n-gram and family (the last row is the bias), and the calibrated least probability."""

    families: list[str]
    vocabulary: list[str]
    weights: np.ndarray
    least: float

    def probabilities(self, words: list[str]) -> np.ndarray:
        """What the scan computes, for one paragraph; for tests and calibration."""
        return self.of_grams(_grams(words))

    def of_grams(self, have: set[str]) -> np.ndarray:
        x = np.array([g in have for g in self.vocabulary] + [True], float)
        z = x @ self.weights
        e = np.exp(z - z.max())
        return e / e.sum()


def fit(negatives: list[set[str]], templates: dict[str, tuple[str, ...]] = TEMPLATES, rounds: int = 400, rate: float = 0.5, decay: float = 1e-3) -> LicenceModel:
    """Fit on the templates and the n-grams of a bounded list of other paragraphs."""
    families = [*sorted(templates), UNKNOWN]
    usual = set().union(*negatives[::2])
    positive = [(families.index(f), _words(t)) for f in sorted(templates) for t in templates[f]]
    vocabulary = sorted(set().union(*(_grams(w) for _, w in positive)) - usual)
    column = {g: i for i, g in enumerate(vocabulary)}
    rows, y = [], []

    def add(label: int, have: set[str]) -> None:
        x = np.zeros(len(vocabulary) + 1)
        x[[column[g] for g in have if g in column]] = 1
        x[-1] = 1
        rows.append(x)
        y.append(label)

    for label, words in positive:
        for k in range(8):
            add(label, _grams(words))
            add(label, _grams(words[: max(3, len(words) - k)]))
        for w in words:  # a word of a licence alone names none
            add(len(families) - 1, {w})
    talk = [_grams(_words(t)) for t in TALK]
    for have in [*negatives[::2], *talk[::2]]:
        add(len(families) - 1, have)
    x, y = np.array(rows), np.array(y)
    share = np.bincount(y, minlength=len(families)).astype(float)
    per_row = (1 / np.maximum(share, 1))[y] / len(families)
    weights, speed = np.zeros((x.shape[1], len(families))), np.zeros((x.shape[1], len(families)))
    for _ in range(rounds):
        z = x @ weights
        e = np.exp(z - z.max(1, keepdims=True))
        p = e / e.sum(1, keepdims=True)
        p[np.arange(len(y)), y] -= 1
        speed = 0.9 * speed - rate * (x.T @ (p * per_row[:, None]) + decay * weights)
        weights += speed
    model = LicenceModel(families, vocabulary, weights, 0.5)
    held = sorted((float(model.of_grams(have)[:-1].max()) for have in [*negatives[1::2], *talk[1::2]]), reverse=True)
    model.least = max(0.5, held[len(held) // 1000] + 1e-6)
    return model


def _paragraph_words(text: Column) -> Column:
    lower = F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.filter(F.split(lower, "[^a-z0-9]+"), lambda w: w != "")


def negatives_of(docs: DataFrame, count: int = NEGATIVES, templates: dict[str, tuple[str, ...]] = TEMPLATES, contained: float = 0.8) -> list[set[str]]:
    """What ``count`` lines by hash, whole ones from anywhere in a text, share with the n-grams of the templates.

    Lines that hold a template are none of the unknown class. Documents are thinned by hash to about twice ``count``
    first, so that no task sends more as the table grows.
    """
    known = [_grams(_words(t)) for f in sorted(templates) for t in templates[f]]
    every = F.array(*[F.lit(g) for g in sorted(set().union(*known))])
    thin = docs.select("doc_id", "text").where(F.col("text").isNotNull())
    share = min(1.0, 2 * count / max(1, docs.count()))
    some = thin.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(1_000_000_007)) <= int(share * 1_000_000_007))
    lines = some.select(F.explode(F.split("text", "\n")).alias("p")).where(F.length("p") > 0)
    worded = lines.select(F.xxhash64("p").alias("h"), _paragraph_words(F.col("p")).alias("words"))
    grams = worded.select("h", F.array_sort(F.array_intersect(F.concat("words", _pairs(F.col("words"))), every)).alias("grams"))
    found = [set(r["grams"]) for r in grams.orderBy("h", "grams").limit(count).collect()]
    return [have for have in found if all(len(have & g) < contained * len(g) for g in known)]


def _pairs(words: Column) -> Column:
    pairs = F.transform(F.sequence(F.lit(1), F.size(words) - 1), lambda i: F.concat_ws(" ", F.element_at(words, i), F.element_at(words, i + 1)))
    return F.when(F.size(words) > 1, pairs).otherwise(F.array().cast("array<string>"))


def _named(some: DataFrame, model: LicenceModel, place: list[str]) -> DataFrame:
    """Rows of ``words`` whose best family reaches the least probability: place, words, probability, family."""
    spark, k = some.sparkSession, len(model.families)
    grams = F.array_distinct(F.concat("words", _pairs(F.col("words"))))
    table = spark.createDataFrame([(g, [float(v) for v in w]) for g, w in zip(model.vocabulary, model.weights, strict=False)], "gram string, w array<double>")
    bias = [float(v) for v in model.weights[-1]]
    hits = some.select(*place, "words", F.explode(grams).alias("gram")).join(F.broadcast(table), "gram")
    sums = hits.groupBy(*place).agg(*[F.sum(F.col("w")[i]).alias(f"z{i}") for i in range(k)], F.first("words").alias("words"))
    logit = F.array(*[F.col(f"z{i}") + bias[i] for i in range(k)])
    soft = sums.withColumn("z", logit).withColumn("e", F.transform("z", lambda v: F.exp(v - F.array_max("z"))))
    soft = soft.withColumn("p", F.transform("e", lambda v: v / F.aggregate("e", F.lit(0.0), lambda a, b: a + b)))
    best = F.array_max(F.slice("p", 1, k - 1))
    named = soft.select(*place, "words", best.alias("probability"), F.array_position("p", best).alias("at")).where(F.col("probability") >= model.least)
    names = F.array(*[F.lit(f) for f in model.families])
    return named.withColumn("family", F.element_at(names, F.col("at").cast("int"))).drop("at")


def _step(df: DataFrame, **columns: Column) -> DataFrame:
    """``df`` with ``columns``, each computed once: no later filter is moved below them and doubles their work."""
    made = F.explode(F.array(F.struct(*[c.alias(name) for name, c in columns.items()])))
    return df.select(*[c for c in df.columns if c not in columns], made.alias("_made")).select(*[c for c in df.columns if c not in columns], "_made.*")


def wrapped(docs: DataFrame, model: LicenceModel, templates: dict[str, tuple[str, ...]] = TEMPLATES, contained: float = 0.8) -> DataFrame:
    """Confirmed findings of more than one line: doc_id, paragraph, family, probability, similarity, confirmed.

    ``m`` missing words of a template are at least ``2 m - 1`` missing n-grams, which bounds what a document
    must have. Of findings of a family that share lines the most similar stays, then the
    shortest, then the first.
    """
    known = [(f, w, sorted(_grams(w))) for f in sorted(templates) for w in map(_words, templates[f])]
    every = F.array(*[F.lit(w) for w in sorted({x for _, w, _ in known for x in w})])
    place = ["doc_id", "row", "nth"]
    text = docs.where(F.col("text").contains("\n")).select("doc_id", F.xxhash64("doc_id", "text").alias("row"), F.monotonically_increasing_id().alias("nth"), "text")
    have = _step(text, have=F.array_intersect(_paragraph_words(F.col("text")), every))
    missing = lambda w, g: int(((1 - contained) * len(g) + 1 + 1e-9) // 2)
    enough = [F.when(F.size(F.array_intersect("have", F.array(*[F.lit(x) for x in sorted(set(w))]))) >= len(set(w)) - missing(w, g), F.lit(i)) for i, (_, w, g) in enumerate(known)]
    some = _step(have, t=F.array_compact(F.array(*enough))).where(F.size("t") > 0)
    lines = F.transform(F.split("text", "\n"), lambda p, i: F.struct(i.alias("i"), _paragraph_words(p).alias("w")))
    bare = F.transform(lines, lambda y: F.transform(F.when(F.get(y["w"], F.lit(0)).isin(*MARKS), F.slice(y["w"], F.lit(2), F.size(y["w"]))).otherwise(y["w"]), lambda w: F.struct(w.alias("w"), y["i"].alias("i"))))
    lined = _step(some, lines=F.filter(bare, lambda y: F.size(y) > 0))
    table = docs.sparkSession.createDataFrame([(i, f, len(w), g) for i, (f, w, g) in enumerate(known)], "t int, f string, n int, template array<string>")
    each = lined.select(*place, F.explode("t").alias("t"), "lines").join(F.broadcast(table), "t")
    window = F.transform("lines", lambda y, k: F.slice(F.flatten(F.slice("lines", k + 1, F.col("n") + 1)), F.lit(1), F.size(y) + F.col("n")))
    share = lambda words: F.size(F.array_intersect(F.concat(words, _pairs(words)), F.col("template"))) / F.size("template")
    last = lambda a, g: F.when(F.array_contains(a, g), F.size(a) - F.array_position(F.reverse(F.col(a)), g) + 1)
    first = lambda g: F.when(F.array_contains("words", g), F.array_position("words", g)).otherwise(F.array_position("pairs", g) + 1)
    wide = _step(each.select(*place, "t", "f", "template", F.explode(window).alias("x")), words=F.col("x.w"))
    near = _step(wide, similarity=share(F.col("words"))).where(F.col("similarity") >= contained)
    near = _step(near, pairs=_pairs(F.col("words")))
    near = _step(near, hits=F.array_intersect(F.concat("words", "pairs"), F.col("template")))
    near = _step(near, x=F.slice("x", F.lit(1), F.array_max(F.transform("hits", first)).cast("int")))
    near = _step(near, words=F.col("x.w"), pairs=_pairs(F.col("x.w")))
    near = _step(near, low=F.array_min(F.transform("hits", lambda g: F.coalesce(last("words", g), last("pairs", g)).cast("int"))))
    near = _step(near, x=F.slice("x", F.col("low"), F.size("x")))
    near = _step(near, words=F.col("x.w"), paragraph=F.element_at("x", 1)["i"], end=F.element_at("x", -1)["i"]).where("paragraph < end")
    alone = F.exists(F.array_distinct(F.col("x.i")), lambda i: share(F.transform(F.filter("x", lambda y: y["i"] == i), lambda y: y["w"])) >= contained)
    near = _step(near, alone=alone).where("not alone").groupBy(*place, "t", "f", "paragraph", "end", "words").agg(F.max("similarity").alias("similarity"))
    keys = [*place, "t", "f", "paragraph", "end", "similarity"]
    named = _named(near, model, keys).where("f = family")
    found = named.groupBy(*place, "family").agg(F.collect_list(F.struct("paragraph", "end", "similarity", "probability", F.size("words").alias("n"))).alias("all"))
    rank = lambda y: F.struct(-y["similarity"], y["n"], y["paragraph"], -y["probability"])
    kept = F.filter("all", lambda x: ~F.exists("all", lambda y: (y["paragraph"] <= x["end"]) & (x["paragraph"] <= y["end"]) & (rank(y) < rank(x))))
    return found.select("doc_id", *place[1:], "family", F.explode(kept).alias("o")).select(*place, "family", "o.*").dropDuplicates([*place, "family", "paragraph"]).select("doc_id", "paragraph", "family", "probability", "similarity", F.lit(True).alias("confirmed"))


def scan(docs: DataFrame, model: LicenceModel, templates: dict[str, tuple[str, ...]] = TEMPLATES, contained: float = 0.8) -> DataFrame:
    """Findings in ``doc_id, text``, of lines and of wrapped notices: doc_id, paragraph, family, probability, similarity, confirmed."""
    spark = docs.sparkSession
    single = [g for g in model.vocabulary if " " not in g]
    starts = sorted({*single, *(g.split(" ")[0] for g in model.vocabulary if " " in g and g.split(" ")[0] not in single and g.split(" ")[1] not in single)})
    paragraphs = docs.select("doc_id", F.xxhash64("doc_id", "text").alias("row"), F.monotonically_increasing_id().alias("nth"), F.posexplode(F.split("text", "\n")).alias("paragraph", "p"))
    worded = paragraphs.select("doc_id", "row", "nth", "paragraph", _paragraph_words(F.col("p")).alias("words"))
    some = worded.where(F.arrays_overlap("words", F.array(*[F.lit(w) for w in starts])))
    place = ["doc_id", "row", "nth", "paragraph"]
    known = spark.createDataFrame([(f, sorted(_grams(_words(t)))) for f in sorted(templates) for t in templates[f]], "f string, template array<string>")
    own = F.array_distinct(F.concat("words", _pairs(F.col("words"))))
    compared = _named(some, model, place).withColumn("grams", own).join(F.broadcast(known), F.col("family") == F.col("f"))
    share = F.size(F.array_intersect("grams", "template")) / F.size("template")
    found = compared.groupBy(*place, "family", "probability").agg(F.max(share).alias("similarity"))
    lines = found.select("doc_id", "paragraph", "family", "probability", "similarity", (F.col("similarity") >= contained).alias("confirmed"))
    return lines.unionByName(wrapped(docs, model, templates, contained))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence statements of all ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return scan(docs, fit(negatives_of(docs)))
