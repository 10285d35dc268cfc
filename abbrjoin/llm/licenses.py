"""License scans: a trained paragraph classifier, scored in DataFrame functions only.

A multinomial logistic regression over sparse word n-grams (one to three words) tells licence families from each other
and from text that is no licence. It is trained here from notices of each family, varied by leaving words out, with
sentences of ordinary prose as the unknown class; a temperature fitted on notices and sentences that a first model has not
seen calibrates it. A prediction is confirmed where a template of its family has enough of its neighbouring words
in the paragraph. Lines that a break wraps within a sentence are one paragraph.

Only n-grams with a telling word (one of a notice that is no function word) are features, so a paragraph without telling
words is unknown by its intercept, and texts are cut into paragraphs only where one occurs. Each distinct paragraph is
scored once. Defined results: a null or empty text has no paragraph; each row of documents gives one row, rows of one id
and text included.
"""

from __future__ import annotations

import random
import re
from dataclasses import dataclass
from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.llm.fingerprints import let

UNKNOWN = "unknown"
#: Notices and paragraphs of licence families as they are usually given.
NOTICES: dict[str, list[str]] = {
    "apache": ["Released under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at", "This project is released under Apache 2.0.", "SPDX-License-Identifier: Apache-2.0", "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied."],
    "mit": ["Distributed under the MIT License.", "This software is available under the terms of the MIT license.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction.", "SPDX-License-Identifier: MIT", "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."],
    "bsd": ["Distributed under the BSD License.", "Licensed under the 3-clause BSD license.", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:", "SPDX-License-Identifier: BSD-3-Clause", "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.", "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."],
    "gpl": ["Released under the GNU General Public License, version 3 or later.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation.", "Licensed under the GPL, version 2.", "SPDX-License-Identifier: GPL-3.0-or-later", "You should have received a copy of the GNU General Public License along with this program."],
    "lgpl": ["Licensed under the GNU Lesser General Public License.", "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation.", "Released under the LGPL, version 2.1 or later.", "SPDX-License-Identifier: LGPL-2.1"],
    "mpl": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "Licensed under the Mozilla Public License.", "Released under the MPL 2.0.", "SPDX-License-Identifier: MPL-2.0"],
    "cc": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License.", "Available under CC BY-SA 3.0.", "Creative Commons Attribution-NonCommercial, CC BY-NC-ND 4.0.", "Published under CC0 1.0."],
    "public_domain": ["This work is in the public domain.", "Dedicated to the public domain.", "This is free and unencumbered software released into the public domain.", "Released under the Unlicense."],
    "proprietary": ["Copyright, all rights reserved.", "All rights are reserved by the author.", "Unauthorized copying of this file, via any medium, is strictly prohibited.", "Proprietary and confidential."],
}
#: Function words and other words too common to tell a licence.
COMMON = set("a an and any are as at be by for free from in into is it its may no not of on or person same that the this to under use was were with without you work works version later terms file files copy form forms general international public source code library program project associated".split())
#: Sentences without a licence, for the unknown class, some with telling words in another sense.
OTHER = ["The driver showed his licence at the border and went on.", "Permission to leave was granted in the morning.", "All seats in the first row are reserved for guests.", "The library is open to the public from nine to five.", "She studied at MIT and moved to Berlin later.", "An apache helicopter flew over the domain of the duke.", "General rules are in the public part of the form.", "Copyright law is a subject of the second year.", "The commons are a shared resource of the village.", "Software engineers modify the source and redistribute the work.", "The terms of the agreement were not disclosed.", "The press of the university prints a new book under a licence each spring.", "His warranty was void and the conditions of the sale were implied.", "The foundation published the names of all holders of a permit.", "He was free to use the files in any form."]
DROP, VARIANTS = 0.12, 60
#: Where a paragraph ends: at a line break behind the end of a sentence, before a blank line or before an identifier; any
#: other line break wraps a line.
ENDS = r"(?<=[.!?:;])[ \t]*\r?\n|\r?\n[ \t]*\r?\n|\r?\n(?=[^A-Za-z0-9\n]{0,8}SPDX-)"


def words_of(text: str) -> list[str]:
    return re.findall("[a-z0-9]+", text.lower())


def telling() -> list[str]:
    return sorted({w for family in NOTICES.values() for n in family for w in words_of(n)} - COMMON - {str(i) for i in range(10)})


def grams(words: list[str], tells: set[str]) -> set[str]:
    return {" ".join(words[i : i + k]) for k in (1, 2, 3) for i in range(len(words) - k + 1) if tells & set(words[i : i + k])}


def neighbours(words: list[str]) -> set[str]:
    """The pairs of neighbouring words: a template is compared in them, since its words alone stand in many texts."""
    return {f"{a} {b}" for a, b in zip(words[:-1], words[1:], strict=True)}


@dataclass
class Model:
    classes: list[str]
    features: list[str]
    weights: np.ndarray  # features by classes
    intercept: np.ndarray
    temperature: float


def _softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def _variants(rng: random.Random, tells: set[str], notices: list[tuple[str, int]], sentences: list[str]) -> list[tuple[list[str], int]]:
    """(words, class) of texts made from notices and sentences by leaving words out and putting prose beside them."""
    prose = sorted({w for s in OTHER for w in words_of(s)} - tells)
    texts: list[tuple[list[str], int]] = []
    for notice, c in notices:
        for k in range(VARIANTS):
            own = [w for w in words_of(notice) if k == 0 or rng.random() > DROP]
            around = [rng.choice(prose) for _ in range(rng.choice([0, 0, 4, 12]))]
            texts.append((around + own if rng.random() < 0.5 else own + around, c if len(own) > 1 else 0))
    for sentence in sentences:
        for k in range(3 * VARIANTS):
            own = [w for w in words_of(sentence) if k == 0 or rng.random() > DROP]
            if rng.random() < 0.3:
                own.insert(rng.randrange(len(own) + 1), rng.choice(sorted(tells)))
            texts.append((own, 0))
    return texts


def _matrix(texts: list[tuple[list[str], int]], features: list[str], tells: set[str]) -> np.ndarray:
    at = {g: i for i, g in enumerate(features)}
    x = np.zeros((len(texts), len(features)), np.float32)
    for i, (w, _) in enumerate(texts):
        x[i, [at[g] for g in grams(w, tells) if g in at]] = 1
    return x


def _fitted(texts: list[tuple[list[str], int]], k: int, tells: set[str], steps: int, ridge: float) -> tuple[list[str], np.ndarray, np.ndarray]:
    features = sorted({g for w, _ in texts for g in grams(w, tells)})
    x, y = _matrix(texts, features, tells), np.eye(k, dtype=np.float32)[[c for _, c in texts]]
    w, b = np.zeros((len(features), k), np.float32), np.zeros(k, np.float32)
    for _ in range(steps):
        error = (_softmax(x @ w + b) - y) / len(texts)
        w -= 20.0 * (x.T @ error + ridge * w)
        b -= 20.0 * error.sum(axis=0)
    return features, w, b


@cache
def trained(seed: int = 7, steps: int = 150, ridge: float = 1e-4) -> Model:
    """The model of the notices above; a few thousand variants, so a moment of numpy on the driver.

    The temperature is that of a first model which has seen neither the last notice of any family nor the last sentences.
    """
    rng, tells = random.Random(seed), set(telling())
    classes = [UNKNOWN, *NOTICES]
    notices = [(n, c) for c, family in enumerate(NOTICES.values(), 1) for n in family]
    unseen = [(family[-1], c) for c, family in enumerate(NOTICES.values(), 1)]
    features, w, b = _fitted(_variants(rng, tells, [n for n in notices if n not in unseen], OTHER[:-3]), len(classes), tells, steps, ridge)
    apart = _variants(rng, tells, unseen, OTHER[-3:])
    z = _matrix(apart, features, tells) @ w + b
    own = np.array([c for _, c in apart])
    options = np.linspace(0.5, 8, 76)
    loss = [-np.log(np.maximum(_softmax(z / t)[np.arange(len(own)), own], 1e-12)).mean() for t in options]
    features, w, b = _fitted(_variants(rng, tells, notices, OTHER), len(classes), tells, steps, ridge)
    return Model(classes, features, w, b, float(options[int(np.argmin(loss))]))


def paragraph_words(paragraph: Column) -> Column:
    return F.filter(F.split(F.lower(paragraph), "[^a-z0-9]+"), lambda w: w != "")


def _tells(words: Column) -> Column:
    return F.arrays_overlap(words, F.array(*[F.lit(w) for w in telling()]))


def classify(paragraphs: DataFrame, model: Model | None = None, confirm: float = 0.6) -> DataFrame:
    """paragraph, family, confidence, confirmed of each distinct paragraph that has a telling word."""
    model = model or trained()
    spark: SparkSession = paragraphs.sparkSession
    k = len(model.classes)
    table = spark.createDataFrame([(g, [float(v) for v in row]) for g, row in zip(model.features, model.weights, strict=True)], "gram string, weights array<double>")  # of the model, not of the data
    distinct = paragraphs.select("paragraph").distinct().withColumn("words", paragraph_words(F.col("paragraph")))

    def of(size: int, words: Column) -> Column:
        return F.when(F.size(words) >= size, F.transform(F.sequence(F.lit(1), F.size(words) - (size - 1)), lambda i: F.array_join(F.slice(words, i, size), " "))).otherwise(F.array().cast("array<string>"))

    every = F.array_distinct(F.concat(*[of(n, F.col("words")) for n in (1, 2, 3)]))
    sums = distinct.select("paragraph", F.explode(every).alias("gram")).join(F.broadcast(table), "gram").groupBy("paragraph").agg(*[F.sum(F.col("weights")[c]).alias(f"z{c}") for c in range(k)])
    z = F.array(*[(F.coalesce(F.col(f"z{c}"), F.lit(0.0)) + float(model.intercept[c])) / model.temperature for c in range(k)])
    scored = distinct.join(sums, "paragraph", "left").select("paragraph", "words", z.alias("z"))
    names = F.array(*[F.lit(c) for c in model.classes])
    top = scored.select("paragraph", "words", "z", F.array_max("z").alias("top")).select("paragraph", "words", F.get(names, F.array_position("z", F.col("top")).cast("int") - 1).alias("family"), (1 / F.aggregate("z", F.lit(0.0), lambda a, v: a + F.exp(v - F.col("top")))).alias("confidence"))
    templates = F.create_map(*[x for f, texts in NOTICES.items() for x in (F.lit(f), F.array(*[F.array(*[F.lit(w) for w in sorted(neighbours(words_of(t)))]) for t in texts]))])
    pairs = of(2, F.col("words"))
    likeness = let(F.element_at(templates, F.col("family")), lambda t: let(pairs, lambda p: F.array_max(F.transform(t, lambda own: F.size(F.array_intersect(own, p)) / F.size(own)))))
    return top.select("paragraph", "family", "confidence", F.coalesce(likeness >= confirm, F.lit(False)).alias("confirmed"))


def scan(docs: DataFrame, model: Model | None = None, confirm: float = 0.6) -> DataFrame:
    """doc_id, families (confirmed, sorted), n_paragraphs (with a telling word), n_confirmed, confidence (greatest of a confirmed one, else null)."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    lines = F.when(_tells(paragraph_words(F.col("text"))), F.filter(F.split("text", ENDS), lambda p: _tells(paragraph_words(p)))).otherwise(F.array().cast("array<string>"))
    parts = own.select("doc_id", F.xxhash64("text").alias("h"), F.length("text").alias("n"), F.posexplode_outer(lines).alias("at", "paragraph"))
    known = classify(parts.filter("paragraph is not null"), model, confirm).withColumnRenamed("paragraph", "p")
    # Rows without a paragraph get a key of their own, a number and so no paragraph with a telling word, or one task would have them all.
    joined = parts.join(known, F.coalesce(parts.paragraph, parts.h.cast("string")) == known.p, "left")
    sure = F.col("confirmed") & (F.col("family") != UNKNOWN)
    # Rows of one id and text fall into one group; they were as many as it has first or only lines.
    found = joined.groupBy("doc_id", "h", "n").agg(
        F.count_if(F.coalesce(F.col("at"), F.lit(0)) == 0).alias("rows"), F.array_sort(F.collect_set(F.when(sure, F.col("family")))).alias("families"),
        F.count("paragraph").alias("lines"), F.count_if(sure).alias("hits"), F.max(F.when(sure, F.round("confidence", 6))).alias("confidence"),
    )
    once = found.select("doc_id", "rows", "families", F.expr("lines div rows").alias("n_paragraphs"), F.expr("hits div rows").alias("n_confirmed"), "confidence")
    return once.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows")))).drop("rows", "copy")
