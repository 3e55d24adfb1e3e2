"""Licence paragraphs: a trained n-gram classifier, with templates to confirm what it says.

A paragraph is a run of lines with words that ends at a blank line or with a line that closes a sentence, so a notice
wrapped over lines is one paragraph. It is described by its distinct word unigrams and bigrams. Multinomial logistic
regression with an L1 penalty, fitted on the driver, knows one class per family and one for paragraphs that aren't a
notice. Its probabilities are calibrated by a temperature chosen on held-out paragraphs; the best family is given if its
probability reaches ``MIN_PROBABILITY`` and the paragraph shares at least ``MIN_OVERLAP`` of some template of that family
(bigrams), else the paragraph is unknown. Paragraphs that the classifier takes for no notice aren't listed.
Training paragraphs are ``N_TRAINING`` variations of the templates below: words dropped, added, changed, cases mixed,
prose around them, and paragraphs without a licence made of the same words.

Only paragraphs that hold one of ``needed_words`` are classified. These words are derived from the templates so that no
paragraph without any of them shares enough of a template: it could come out as unknown at best.

The scan itself is built-in functions only; the sparse weights travel as one literal map of at most a few hundred
n-grams.

Defined cases: a null text is an empty one (no paragraphs); repeated rows give a row each; other columns aren't read;
an empty table gives no rows.
"""

from __future__ import annotations

import re
from functools import lru_cache
from random import Random

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm import spans
from strfac.llm.common import table

N_TRAINING, SEED = 3000, 5
MIN_PROBABILITY, MIN_OVERLAP = 0.6, 0.5
PENALTY, STEPS, RATE = 2e-4, 400, 0.5

# Short forms of the families' notices.
TEMPLATES = {
    "apache-2.0": ["Licensed under the Apache License, Version 2.0.", "This file is licensed to you under the Apache License, Version 2.0", "SPDX-License-Identifier: Apache-2.0", "Distributed under the Apache 2.0 license."],
    "mit": ["Released under the MIT License.", "Licensed under the MIT License", "SPDX-License-Identifier: MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software", "This project is available under the MIT license."],
    "gpl-3.0": ["This work is licensed under the GNU General Public License, version 3.", "Licensed under the GPL v3.", "SPDX-License-Identifier: GPL-3.0", "GNU General Public License version 3 or later", "Distributed under the terms of the GNU GPL version 3."],
    "gpl-2.0": ["Licensed under the GNU General Public License, version 2.", "Licensed under the GPL v2.", "SPDX-License-Identifier: GPL-2.0"],
    "lgpl": ["Licensed under the GNU Lesser General Public License, version 2.1.", "SPDX-License-Identifier: LGPL-3.0", "Released under the GNU LGPL."],
    "bsd": ["Licensed under the BSD License.", "Released under the 3-clause BSD license.", "SPDX-License-Identifier: BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted"],
    "mpl-2.0": ["Licensed under the Mozilla Public License, Version 2.0.", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "SPDX-License-Identifier: MPL-2.0"],
    "cc-by": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License.", "Creative Commons Attribution license"],
    "cc-by-nc": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "CC BY-NC-SA 4.0 license"],
    "cc-by-sa": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "Text is available under the Creative Commons Attribution-ShareAlike License"],
    "cc0": ["Released under CC0 1.0.", "To the extent possible under law, the author has waived all copyright and related rights", "This work is dedicated to the public domain under CC0."],
    "proprietary": ["All rights reserved.", "Copyright (c) 2020 Example Inc. All rights reserved.", "No part of this publication may be reproduced without permission of the copyright holder."],
}
# Paragraphs that use such words without being a notice.
MENTIONS = ["He lost his driving license on the road.", "The license plate was found under the car.", "They released the version in spring.", "Copyright law is taught at the public school.", "You need a fishing licence to do this work.", "The rights of the public are reserved for the court.", "Permission was granted to use the hall.", "The attribution of the painting is common.", "A software license costs a lot of money.", "We reserved a table in the domain of the king."]
FILLER = "the of and to in is on for that with as it was by at from this an be are have not you all or we can more when there been one would who so out up about get which their time will other new some any only".split()
PARAGRAPH = r"[^\S\n]*+\S[^\n]*+(?:(?<![.!?:;])(?<![.!?:;][\"')\]”»\s])\n[^\S\n]*+\S[^\n]*+)*+"
EVERYDAY = "mit may free under form forms without source code public copy available author work this project text file part person international released distributed version no to use 1.0 2.0 3 4.0 2 4".split()
WORDS = r"[a-z0-9]++(?:[.-][a-z0-9]++)*+"
FAMILIES = [*TEMPLATES, "none"]


def grams(text: str) -> set[str]:
    words = re.findall(WORDS, text.lower())
    return {*words, *(f"{a} {b}" for a, b in zip(words, words[1:]))}


def bigrams(text: str) -> set[str]:
    return {g for g in grams(text) if " " in g}


@lru_cache(1)
def needed_words() -> list[str]:
    """Words of the templates, rare ones first choice, such that of every template's bigrams fewer than the needed share lack all of them."""
    wanted = [bigrams(t) for ts in TEMPLATES.values() for t in ts]
    chosen: set[str] = set()
    while open_ := [left for b in wanted if len(left := [g for g in b if not chosen & set(g.split())]) >= MIN_OVERLAP * len(b)]:
        gain: dict[str, int] = {}
        for left in open_:
            for w in {w for g in left for w in g.split()}:
                gain[w] = gain.get(w, 0) + 1
        chosen.add(max(sorted(gain), key=lambda w: (w not in FILLER and w not in EVERYDAY, gain[w], len(w))))
    return sorted(chosen)


def training(n: int, seed: int) -> list[tuple[str, str]]:
    """Paragraphs and their families."""
    r, out = Random(seed), []
    for i in range(n):
        family = FAMILIES[i % len(FAMILIES)] if i % 3 else "none"
        words = r.choice(MENTIONS if family == "none" else TEMPLATES[family]).split()
        if family == "none" and r.random() < 0.4:
            words = r.sample(words + r.choice(TEMPLATES[r.choice(FAMILIES[:-1])]).split(), min(len(words), 8)) + r.choices(FILLER, k=r.randint(3, 15))
            r.shuffle(words)
        words = [w for w in words if r.random() > 0.04]
        for _ in range(r.choice([0, 0, 0, 1, 2, 6])):
            words.insert(r.choice([0, len(words)]), r.choice(FILLER))
        if r.random() < 0.3:  # prose that a missing full stop joins to the paragraph
            words = r.choices(FILLER + [w for m in MENTIONS for w in m.split()], k=r.randint(4, 25)) + words
        text = " ".join(words)
        out.append((text.upper() if r.random() < 0.05 else text, family))
    return out


def matrix(texts: list[str], names: dict[str, int]) -> np.ndarray:
    x = np.zeros((len(texts), len(names) + 1), np.float32)
    x[:, -1] = 1
    for i, t in enumerate(texts):
        for g in grams(t):
            if g in names:
                x[i, names[g]] = 1
    return x


class Model:
    def __init__(self, weights: dict[str, list[float]], bias: list[float]):
        self.weights, self.bias = weights, bias

    def probabilities(self, text: str) -> np.ndarray:
        z = np.array(self.bias) + sum((np.array(self.weights[g]) for g in sorted(grams(text)) if g in self.weights), np.zeros(len(FAMILIES)))
        p = np.exp(z - z.max())
        return p / p.sum()


@lru_cache(2)
def fitted(n: int = N_TRAINING, seed: int = SEED) -> Model:
    """Proximal gradient ascent, then the temperature that the last quarter of the paragraphs likes best."""
    rows = training(n, seed)
    cut = n * 3 // 4
    counts: dict[str, int] = {}
    for t, _ in rows[:cut]:
        for g in grams(t):
            counts[g] = counts.get(g, 0) + 1
    names = {g: i for i, g in enumerate(sorted(g for g, c in counts.items() if c >= 5))}
    x, y = matrix([t for t, _ in rows[:cut]], names), np.array([FAMILIES.index(f) for _, f in rows[:cut]])
    w, truth = np.zeros((x.shape[1], len(FAMILIES))), np.eye(len(FAMILIES))[y]
    for _ in range(STEPS):
        z = x @ w
        p = np.exp(z - z.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        w += RATE * (x.T @ (truth - p)) / cut * 4
        w[:-1] = np.sign(w[:-1]) * np.maximum(np.abs(w[:-1]) - RATE * PENALTY * 4, 0)
    z = matrix([t for t, _ in rows[cut:]], names) @ w
    held = np.array([FAMILIES.index(f) for _, f in rows[cut:]])

    def loss(s: float) -> float:
        q = z * s
        q = q - q.max(1, keepdims=True)
        return float((np.log(np.exp(q).sum(1)) - q[np.arange(len(q)), held]).mean())

    scale = min((0.25 * 1.15**k for k in range(25)), key=loss)
    w = np.round(w * scale, 4)
    kept = {g: w[i].tolist() for g, i in names.items() if np.abs(w[i]).max() > 0}
    return Model(kept, w[-1].tolist())


def classified(paragraph: Column, model: Model) -> Column:
    """A struct (family, probability, confirmed) of a paragraph's text."""
    # a map of literals is worked out by the optimizer; a parsed one would be parsed again for every paragraph
    listed = lambda ws: f"array({','.join(f'{w}D' for w in ws)})"
    lookup = F.expr(f"map({','.join(f'{spans._sql(g)},{listed(ws)}' for g, ws in model.weights.items())})")
    kinds = F.array(*(F.lit(f) for f in FAMILIES))
    words = lambda ws: f"array({','.join(map(spans._sql, sorted(ws)))})"
    templates = F.expr(f"map({','.join(f'{spans._sql(f)},array({chr(44).join(words(bigrams(t)) for t in ts)})' for f, ts in TEMPLATES.items())})")

    def judged(s: Column) -> Column:
        words = s["words"]
        pairs = F.zip_with(F.slice(words, 1, F.greatest(F.size(words) - 1, F.lit(0))), F.slice(words, 2, F.size(words)), lambda a, b: F.concat_ws(" ", a, b))
        known = F.filter(F.transform(F.array_sort(F.array_distinct(F.concat(words, pairs))), lambda g: F.element_at(s["lookup"], g)), lambda v: v.isNotNull())
        z = F.aggregate(known, F.array(*(F.lit(float(b)) for b in model.bias)), lambda acc, v: F.zip_with(acc, v, lambda p, q: p + q))
        top = F.array_max(z)
        total = F.aggregate(z, F.lit(0.0), lambda acc, v: acc + F.exp(v - F.array_max(z)))
        family = F.element_at(kinds, F.array_position(z, top).cast("int"))
        shared = F.exists(F.coalesce(F.element_at(s["templates"], family), F.array().cast("array<array<string>>")), lambda t: F.size(F.array_intersect(t, pairs)) >= MIN_OVERLAP * F.size(t))
        return F.struct(family.alias("family"), (1 / total).alias("probability"), shared.alias("confirmed"))

    made = F.struct(F.regexp_extract_all(F.lower(paragraph), F.lit(WORDS), F.lit(0)).alias("words"), lookup.alias("lookup"), templates.alias("templates"))
    return F.transform(F.array(made), judged)[0]


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: key and ``paragraphs``: start, end, text, family ("unknown" if not sure), probability, confirmed."""
    model = fitted()
    found = docs.select(F.col(id_col).cast("long").alias(id_col), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    needed = rf"(?i)(?<![a-z0-9.-])(?:{'|'.join(re.escape(w) for w in needed_words())})(?![a-z0-9])"
    found = found.withColumn("lines", spans.find("text", PARAGRAPH, "license", 0, F.col("text").rlike(needed), lambda s: s["text"].rlike(needed)))
    judged = F.transform("lines", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["text"].alias("text"), classified(s["text"], model).alias("c")))
    sure = lambda s: (s["c"]["probability"] >= MIN_PROBABILITY) & s["c"]["confirmed"]
    listed = F.filter(judged, lambda s: s["c"]["family"] != "none")
    return found.select(id_col, F.transform(listed, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["text"].alias("text"), F.when(sure(s), s["c"]["family"]).otherwise("unknown").alias("family"), s["c"]["probability"].alias("probability"), s["c"]["confirmed"].alias("confirmed"))).alias("paragraphs"))


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"))
    known = F.filter("paragraphs", lambda p: p["family"] != "unknown")
    return found.select(
        "doc_id",
        F.size("paragraphs").cast("long").alias("n_paragraphs"),
        F.size(known).cast("long").alias("n_licensed"),
        F.array_join(F.array_sort(F.array_distinct(F.transform(known, lambda p: p["family"]))), ",").alias("families"),
        F.array_join(F.transform("paragraphs", lambda p: F.concat_ws(":", p["family"], p["start"].cast("string"), p["end"].cast("string"))), ",").alias("spans"),
    )
