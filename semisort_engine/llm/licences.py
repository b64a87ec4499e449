"""Licence scans: which lines and paragraphs of a text are licence notices, and of which family.

Scanned are lines, and paragraphs (runs of several lines that aren't blank) as wholes, so that a wrapped notice is seen:
it is one row, with its first line's number, in place of its lines. What is said of lines below holds for both.

A line's features are the hashes of its single words and word pairs. A multinomial logistic regression, trained here in
numpy, knows a class for each licence family and one for lines that are no notice. It is sparse: only features of
notices that are rare elsewhere have weights, so scoring is a join of words with a small table, and a line of prose has
no row at all. Scores are calibrated by a temperature that held-back lines set. A line that is a notice, but of no
family with a calibrated chance of ``CERTAIN``, is *unknown*; so is one whose predicted family has no template that the
line resembles (word pairs in common, as a share of the shorter one's, at least ``RESEMBLES``).

Training rows: the templates below, varied by dropped words and surrounding words, against lines of at most
``SAMPLE_TEXTS`` texts of the corpus (taken by a hash of the text; ``SAMPLE_LINES`` different lines at most, by a hash of
the line, ``LINE_CHARS`` characters of each) that resemble no template, and sentences that speak of licences without
being notices. Scoring uses no Python.

Nulls: a null text counts as empty, and has no lines. Rows with equal ids, and rows that are equal throughout, are
separate texts. A text without a notice has no row. With an empty table nothing is returned. Other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from semisort_engine.llm.common import long_array, settled, text_rows
from semisort_engine.operators.semisort import order_is_repeatable

SAMPLE_TEXTS, VARIANTS, CERTAIN, RESEMBLES = 400, 40, 0.5, 0.5
#: Different lines of these texts that may train, and characters of each.
SAMPLE_LINES, LINE_CHARS = 5_000, 2_000
#: How many times the pairs of its best line a wrapped notice shares with its template.
WIDER = 1.25
#: Training lines without any feature.
BARE = 200
#: Features in more than this share of other lines have no weight.
RARE = 0.002
NONE, UNKNOWN = "none", "unknown"

# Usual notices of each family.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "apache-2.0": (
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "Licensed under the Apache License, Version 2.0.",
        "SPDX-License-Identifier: Apache-2.0",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    ),
    "mit": (
        "Released under the MIT License.",
        "SPDX-License-Identifier: MIT",
        "Licensed under the MIT license.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction.",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    ),
    "gpl": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation.",
        "SPDX-License-Identifier: GPL-3.0-or-later",
        "SPDX-License-Identifier: GPL-2.0-only",
        "Released under the GPL, version 2 or later.",
    ),
    "lgpl": (
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License.",
        "Licensed under the GNU Lesser General Public License, version 2.1.",
        "SPDX-License-Identifier: LGPL-2.1-or-later",
    ),
    "agpl": (
        "This program is licensed under the GNU Affero General Public License, version 3.",
        "SPDX-License-Identifier: AGPL-3.0-only",
    ),
    "bsd": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
        "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "Released under the BSD 3-Clause License.",
        "SPDX-License-Identifier: BSD-2-Clause",
    ),
    "mpl-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "SPDX-License-Identifier: MPL-2.0",
        "Licensed under the Mozilla Public License 2.0.",
    ),
    "isc": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.",
        "SPDX-License-Identifier: ISC",
        "Released under the ISC License.",
    ),
    "cc-by": (
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
        "Licensed under CC BY 4.0.",
        "SPDX-License-Identifier: CC-BY-4.0",
    ),
    "cc-by-sa": (
        "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
        "Licensed under CC BY-SA 4.0.",
        "Text is available under the Creative Commons Attribution-ShareAlike License.",
    ),
    "cc-by-nc": (
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
        "Licensed under CC BY-NC 4.0.",
        "SPDX-License-Identifier: CC-BY-NC-4.0",
    ),
    "cc0": (
        "To the extent possible under law, the author has waived all copyright and related rights to this work.",
        "Dedicated to the public domain under CC0 1.0 Universal.",
        "SPDX-License-Identifier: CC0-1.0",
    ),
    "unlicense": ("This is free and unencumbered software released into the public domain.", "SPDX-License-Identifier: Unlicense"),
    "proprietary": ("All rights reserved. No part of this publication may be reproduced without prior written permission of the publisher.", "Proprietary and confidential. Unauthorized copying of this file is strictly prohibited."),
}

# Sentences that name licences but aren't notices.
OTHER = (
    "You need a driving license before you may drive a car.",
    "The license plate of the car was found under the bridge.",
    "He was a student at MIT and later worked for a software company.",
    "The Apache helicopter was first flown in the seventies.",
    "Permission to land was granted by the tower.",
    "The general public was free to use the new library.",
    "The committee discussed copyright law and the public domain for an hour.",
    "Version 2 of the report was published under the new law.",
    "The terms of the contract are subject to change without notice.",
    "Creative work is common in the attribution of art.",
    "A fishing license is required by law in this county.",
    "The software was released in version 3 with many changes.",
)


def words_of(line: Column) -> Column:
    return F.filter(F.split(F.lower(line), "[^\\p{L}\\p{N}]+"), lambda w: w != "")


def pairs_of(words: Column) -> Column:
    n = F.size(words)
    pairs = F.transform(F.sequence(F.lit(0), F.greatest(n - 2, F.lit(0))), lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1)))
    return F.when(n >= 2, pairs).otherwise(F.array().cast("array<bigint>"))


def features_of(words: Column) -> Column:
    return F.array_distinct(F.concat(F.transform(words, lambda w: F.xxhash64(w)), pairs_of(words)))


@dataclass
class Model:
    families: list[str]
    features: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    temperature: float


def fit(lines: list[tuple[list[int], int]], families: list[str], seed: int = 0, steps: int = 400) -> Model:
    """``lines``: features and class; class 0 is no notice. Gradient descent on all rows, weights held small."""
    rng = np.random.default_rng(seed)
    in_notice, elsewhere, n_else = {}, {}, sum(c == 0 for _, c in lines)
    for feats, c in lines:
        count = in_notice if c else elsewhere
        for f in feats:
            count[f] = count.get(f, 0) + 1
    kept = sorted(f for f, n in in_notice.items() if n >= 2 and elsewhere.get(f, 0) <= RARE * n_else)
    at = {f: i for i, f in enumerate(kept)}
    # Lines without a feature all look alike and are never scored: some are enough.
    bare = [line for line in lines if not any(f in at for f in line[0])]
    lines = [line for line in lines if any(f in at for f in line[0])] + bare[:BARE]
    order = rng.permutation(len(lines))
    n_back = len(lines) // 5
    x = np.zeros((len(lines), len(kept)), np.float32)
    for row, (feats, _) in enumerate(lines):
        for f in feats:
            if f in at:
                x[row, at[f]] = 1
    y = np.array([c for _, c in lines])
    train, back = order[n_back:], order[:n_back]
    n_class = len(families) + 1
    w, b = np.zeros((len(kept), n_class), np.float32), np.zeros(n_class, np.float32)
    share = np.bincount(y[train], minlength=n_class).astype(np.float32)
    row_weight = (1 / np.maximum(share, 1))[y[train]]
    row_weight /= row_weight.sum()
    row_weight[y[train] == 0] *= 3
    one_hot = np.eye(n_class, dtype=np.float32)[y[train]]
    xt = x[train]
    for _ in range(steps):
        z = xt @ w + b
        p = np.exp(z - z.max(axis=1, keepdims=True))
        g = (p / p.sum(axis=1, keepdims=True) - one_hot) * row_weight[:, None]
        w -= 20 * (xt.T @ g + 1e-5 * w)
        b -= 2 * g.sum(axis=0)

    def loss(t: float) -> float:
        z = (x[back] @ w + b) / t
        z -= z.max(axis=1, keepdims=True)
        log_p = z - np.log(np.exp(z).sum(axis=1, keepdims=True))
        return float(-(0.98 * log_p[np.arange(len(back)), y[back]] + 0.02 * log_p.mean(axis=1)).mean())

    temperature = float(min(np.geomspace(0.1, 5, 40), key=loss)) if len(back) else 1.0
    return Model(families, np.array(kept, np.int64), w, b, temperature)


def _word_pairs(text: str) -> list[tuple[str, str]]:
    words = text.lower().split()
    return list(zip(words, words[1:]))


def training_lines(df: DataFrame, seed: int = 0) -> tuple[list[tuple[list[int], int]], list[str]]:
    spark, rng = df.sparkSession, np.random.default_rng(seed)
    families = sorted(TEMPLATES)
    n = df.count()
    sample = df.filter(F.pmod(F.xxhash64("text"), F.lit(1 << 30)) < (SAMPLE_TEXTS / max(n, 1)) * (1 << 30))
    prose = sample.select(F.explode(F.split("text", "\n")).alias("line")).select(F.substring("line", 1, LINE_CHARS).alias("line"))
    prose = [r.line for r in prose.filter("line <> ''").distinct().orderBy(F.xxhash64("line"), "line").limit(SAMPLE_LINES).collect()]
    notices = [(t, c + 1) for c, f in enumerate(families) for t in TEMPLATES[f]]
    pairs = {p for t, _ in notices for p in _word_pairs(t)}
    plain = [s for s in [*prose, *OTHER] if sum(p in pairs for p in _word_pairs(s)) < max(2, 0.3 * len(s.split()))]
    rows = [(s, 0) for s in plain]
    around = [w for s in plain[:200] for w in s.split()[:50]] or ["the"]
    for text, c in notices:
        for v in range(VARIANTS):
            words = text.split()
            if v:
                words = [w for w in words if rng.random() > 0.1] or words
                before, after = (list(rng.choice(around, rng.integers(0, 6))) for _ in range(2))
                words = [*before, *words, *after]
            rows.append((" ".join(words), c))
    made = spark.createDataFrame([(i, s) for i, (s, _) in enumerate(rows)], "i int, line string")
    made = made.withColumn("words", words_of(F.col("line")))
    feats = {r.i: list(r.f) for r in made.select("i", features_of(F.col("words")).alias("f")).collect()}
    return [(feats[i], c) for i, (_, c) in enumerate(rows)], families


def train(df: DataFrame) -> Model:
    return fit(*training_lines(df))


def template_table(df: DataFrame) -> DataFrame:
    rows = [(f, i, t) for f, ts in sorted(TEMPLATES.items()) for i, t in enumerate(ts)]
    made = df.sparkSession.createDataFrame(rows, "family string, template int, notice string")
    made = made.withColumn("words", words_of(F.col("notice")))
    return made.select("family", "template", pairs_of(F.col("words")).alias("template_pairs"))


def scan(df: DataFrame, model: Model | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, line, family, chance, template, resemblance, notice``: a row for each line that is a notice."""
    docs = text_rows(df, id_col, text_col)
    model = model or train(docs)
    names = [NONE, *model.families]
    schema = T.StructType([T.StructField("feature", T.LongType()), T.StructField("w", T.ArrayType(T.DoubleType()))])
    # As many rows as the templates have features: a fixed, small table.
    table = df.sparkSession.createDataFrame([(int(f), [float(v) for v in w]) for f, w in zip(model.features, model.weights)], schema)
    # Rows are numbered in the order of the scan; where a repeated task may see another order they are settled first.
    docs = docs if order_is_repeatable(docs) else settled(docs)
    cut = docs.select("doc_id", F.monotonically_increasing_id().alias("row"), F.split("text", "\n").alias("lines"))
    singles = cut.select("doc_id", "row", F.posexplode_outer("lines").alias("line", "notice")).withColumn("last", F.col("line"))
    lines = singles.unionByName(wrapped(cut))
    # Words are a column of their own, and explodes are outer ones: else the arrays are worked out again for each word.
    scored = (
        lines.withColumn("words", words_of(F.col("notice")))
        .select("doc_id", "row", "line", "last", "notice", F.explode_outer(features_of(F.col("words"))).alias("feature"))
        .join(F.broadcast(table), "feature")
        .groupBy("doc_id", "row", "line", "last", "notice")
        .agg(*[F.sum(F.get("w", F.lit(c))).alias(f"s{c}") for c in range(len(names))])
    )
    logits = [(F.col(f"s{c}") + float(model.bias[c])) / model.temperature for c in range(len(names))]
    top = F.greatest(*logits)
    total = reduce(Column.__add__, [F.exp(z - top) for z in logits])
    chances = F.array(*[F.exp(z - top) / total for z in logits])
    best = F.array_max(F.transform(F.slice(F.col("chances"), 2, len(names)), lambda p, i: F.struct(p.alias("chance"), (-i).alias("i"))))
    found = (
        scored.withColumn("chances", chances)
        .filter(F.get("chances", F.lit(0)) < 1 - CERTAIN)
        .withColumn("best", best)
        .select("doc_id", "row", "line", "last", "notice", F.get(F.array(*[F.lit(f) for f in model.families]), -F.col("best.i")).alias("family"), F.col("best.chance").alias("chance"))
    )
    # The templates of the predicted family: at most a handful for each line.
    found = found.withColumn("words", words_of(F.col("notice"))).withColumn("pairs", F.array_distinct(pairs_of(F.col("words"))))
    near = found.join(F.broadcast(template_table(df)), "family", "left")
    shared = F.size(F.array_intersect("pairs", "template_pairs"))
    resembles = shared / F.greatest(F.least(F.size("pairs"), F.size("template_pairs")), F.lit(1))
    best_of = F.max(F.struct(resembles.alias("resemblance"), shared.alias("shared"), (-F.col("template")).alias("t"))).alias("m")
    picked = near.groupBy("doc_id", "row", "line", "last", "notice", "family", "chance").agg(best_of)
    sure = (F.col("chance") >= CERTAIN) & (F.col("m.resemblance") >= RESEMBLES)
    picked = settled(picked.withColumn("confirmed", sure))
    out = whole_notices(picked)
    return out.select(
        "doc_id", "line", F.when(F.col("confirmed"), F.col("family")).otherwise(UNKNOWN).alias("family"), "chance", (-F.col("m.t")).alias("template"), "m.resemblance", "confirmed", "notice"
    )


def wrapped(cut: DataFrame) -> DataFrame:
    """``doc_id, row, line, last, notice`` of paragraphs of several lines that share two word pairs with the templates."""
    blank = lambda i: F.get("lines", i).rlike("^\\s*$")
    places = F.sequence(F.lit(0), F.size("lines") - 1)
    starts = F.filter(places, lambda i: ~blank(i) & F.coalesce(blank(i - 1), F.lit(True)))
    ends = F.filter(places, lambda i: ~blank(i) & F.coalesce(blank(i + 1), F.lit(True)))
    found = cut.withColumn("starts", starts).withColumn("ends", ends)
    spans = F.filter(F.zip_with("starts", "ends", lambda a, b: F.struct(a.alias("a"), b.alias("b"))), lambda x: x.b > x.a)
    found = found.select("doc_id", "row", "lines", F.explode_outer(spans).alias("x")).filter("x is not null")
    found = found.select("doc_id", "row", F.col("x.a").alias("line"), F.col("x.b").alias("last"), F.array_join(F.slice("lines", F.col("x.a") + 1, F.col("x.b") - F.col("x.a") + 1), "\n").alias("notice"))
    made = cut.sparkSession.createDataFrame([(t,) for ts in TEMPLATES.values() for t in ts], "notice string")
    known = sorted({h for r in made.select(pairs_of(words_of(F.col("notice"))).alias("p")).collect() for h in r.p})
    # Out of an explode, else the filter is pushed down and works the words out again for each pair.
    found = found.select("*", F.explode_outer(F.array(words_of(F.col("notice")))).alias("words"))
    return found.filter(F.size(F.array_intersect(pairs_of(F.col("words")), long_array(known))) >= 2).drop("words")


def whole_notices(picked: DataFrame) -> DataFrame:
    """A paragraph stands for its lines when it is confirmed and shares clearly more (``WIDER``) with its template than
    any one line of it with the same family's; else its lines stand for themselves."""
    wide, single = picked.filter("last > line and confirmed"), picked.filter("last = line")
    part = single.select(F.col("doc_id").alias("i"), F.col("row").alias("r"), F.col("line").alias("at"), F.col("family").alias("f"), F.col("m.shared").alias("s"))
    inside = F.col("doc_id").eqNullSafe(F.col("i")) & (F.col("row") == F.col("r")) & F.col("at").between(F.col("line"), F.col("last")) & (F.col("f") == F.col("family"))
    covered = wide.join(part, inside & (F.col("s") * WIDER > F.col("m.shared")), "left_anti")
    over = covered.select(F.col("doc_id").alias("i"), F.col("row").alias("r"), F.col("line").alias("a"), F.col("last").alias("b"), F.col("family").alias("f"))
    under = F.col("doc_id").eqNullSafe(F.col("i")) & (F.col("row") == F.col("r")) & F.col("line").between(F.col("a"), F.col("b")) & ((F.col("f") == F.col("family")) | ~F.col("confirmed"))
    return covered.unionByName(single.join(over, under, "left_anti"))


def licence_lines(df: DataFrame) -> DataFrame:
    """Rows of the query."""
    found = scan(df)
    return found.select("doc_id", F.col("line").cast("bigint").alias("line"), "family", F.round("chance", 6).alias("chance"), "template", F.round("resemblance", 6).alias("resemblance"), "confirmed")
