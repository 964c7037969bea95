"""Licence scan: a trained paragraph classifier, confirmed by templates.

Paragraphs are the lines of a text without comment marks, where hard-wrapped lines are joined
again: a line of ``WRAPPED`` characters that ends no sentence goes on in the next one.  Their
word 1- to 3-grams (lower case, numbers folded) feed a sparse multinomial logistic regression whose classes are licence families and
*unknown*.  It is trained on the short public phrases below, varied by dropped, added and
exchanged words, against paragraphs of ordinary text from a hash sample of the documents.  A
held-out part of the variations fits a temperature and an offset of the unknown class, so
that the probabilities are calibrated.  A family that reaches ``CONFIDENT`` is confirmed if
the paragraph shares enough word pairs with a template of that family.

A paragraph without any gram that speaks for a family more than for the unknown class is
unknown; a word of every such gram is in the vocabulary, so that a paragraph without these words
needs no scoring.  Among the others, those whose families all stay below ``CONFIDENT`` though one
is likelier than the unknown class are reported as unknown.  Nulls, empty texts and empty lines
give no row; repeated rows give repeated results, an empty table an empty one; of equally likely
families the first in the list is taken.  All lines of a text are read, whole.
"""

from __future__ import annotations

import re
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import arrowtext as at

FIT_ROWS = 800
VARIATIONS = 60
CONFIDENT = 0.6
SHARED_PAIRS = 0.3
WRAPPED = (40, 120)
UNKNOWN = "unknown"

#: Customary short phrases of public licences.
TEMPLATES = {
    "MIT": ("Released under the MIT License.", "Licensed under the MIT license.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files", "SPDX-License-Identifier: MIT", "Distributed under the MIT License. See LICENSE for more information."),
    "Apache": ("Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.", "SPDX-License-Identifier: Apache-2.0", "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS"),
    "GPL": ("This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation", "SPDX-License-Identifier: GPL-3.0-or-later", "Released under the GNU GPL, version 2 or later."),
    "LGPL": ("This library is licensed under the GNU Lesser General Public License, version 2.1.", "SPDX-License-Identifier: LGPL-2.1-only", "you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License"),
    "AGPL": ("Licensed under the GNU Affero General Public License, version 3.", "SPDX-License-Identifier: AGPL-3.0-only", "you can redistribute it under the terms of the GNU Affero General Public License"),
    "BSD": ("Licensed under the BSD 3-Clause License.", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "SPDX-License-Identifier: BSD-3-Clause", "Released under the 2-clause BSD license."),
    "MPL": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "Licensed under the Mozilla Public License, version 2.0.", "SPDX-License-Identifier: MPL-2.0"),
    "ISC": ("Licensed under the ISC License.", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted", "SPDX-License-Identifier: ISC"),
    "CC-BY-NC": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "SPDX-License-Identifier: CC-BY-NC-4.0"),
    "CC-BY-SA": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "SPDX-License-Identifier: CC-BY-SA-4.0"),
    "CC-BY": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License.", "SPDX-License-Identifier: CC-BY-4.0"),
    "Public-Domain": ("This is free and unencumbered software released into the public domain.", "Dedicated to the public domain under CC0 1.0 Universal.", "SPDX-License-Identifier: CC0-1.0"),
    "Proprietary": ("All rights reserved. Unauthorized copying of this file is strictly prohibited.", "Proprietary and confidential. All rights reserved.", "No part of this work may be reproduced without written permission of the copyright holder."),
}
#: Ordinary sentences that use some of the same words.
NEAR_MISSES = (
    "Your driving license expires next year.", "The public library opens at nine.", "She had permission to leave early.", "The general public was not admitted.", "All rights and duties of the members are described below.",
    "A copy of the letter was found in the file.", "The software was released in version 2 last week.", "This work is dedicated to my parents.", "He studied at MIT for four years.", "The Apache helicopter landed.", "The creative team shares common ideas.",
    "You may use this file to sharpen tools.", "The source of the river is unknown.", "Free of charge for children under six.", "The foundation published its annual report.", "Distributed systems are hard.", "The terms of the agreement are as follows.",
)

_words = re.compile(r"[^\W_]+").findall
_number = re.compile(r"\d+").sub
_comment = re.compile(r"^\s*(?:#+|//+|/\*+|\*+/?|--+|;+|%+|<!--|\"\"\")\s?|\s*(?:\*/|-->)\s*$").sub


def words_of(line: str) -> list[str]:
    return _words(_number("0", line.lower()))


def paragraphs(text: str):
    """(number of the first line, paragraph, its lines) of a text; lines count from 0."""
    held: list[str] = []
    first = 0
    for n, line in enumerate(text.split("\n")):
        line = _comment("", line).strip()
        if not held:
            first = n
        if line:
            held.append(line)
        if held and (not line or not WRAPPED[0] <= len(line) <= WRAPPED[1] or line[-1] in ".!?:;"):
            yield first, " ".join(held), held
            held = []
    if held:
        yield first, " ".join(held), held


def grams(words: list[str]) -> set:
    return {" ".join(words[i : i + n]) for n in (1, 2, 3) for i in range(len(words) - n + 1)}


class Model(NamedTuple):
    classes: list
    index: dict  # gram -> row of weights
    weights: np.ndarray
    bias: np.ndarray
    temperature: float
    vocabulary: frozenset | None  # a word of every gram that speaks for some family; None: score all


def variations(line: str, r: np.random.Generator, noise: list[str]) -> list[str]:
    w = line.split()
    kind = r.integers(4)
    if kind == 0 and len(w) > 5:
        w = [x for x in w if r.random() > 0.12]
    elif kind == 1:
        w = [*r.choice(noise, int(r.integers(1, 5))), *w, *r.choice(noise, int(r.integers(0, 5)))]
    elif kind == 2:
        w = ["Copyright", "(c)", str(r.integers(1990, 2026)), str(r.choice(noise)), *w]
    else:
        w = [x if r.random() > 0.08 else str(r.choice(noise)) for x in w]
    return w


def train(ordinary: list[str], seed: int = 5, rounds: int = 150) -> Model:
    r = np.random.default_rng(seed)
    classes = [UNKNOWN, *TEMPLATES]
    noise = [w for x in ordinary for w in x.split()[:40]] or ["the", "of", "and"]
    rows, label = [], []
    for k, lines in enumerate(TEMPLATES.values(), 1):
        for line in lines:
            rows.append(grams(words_of(line)))
            label.append(k)
            for _ in range(VARIATIONS // len(lines)):
                rows.append(grams(words_of(" ".join(variations(line, r, noise)))))
                label.append(k)
    for line in [*ordinary, *NEAR_MISSES * 6]:
        rows.append(grams(words_of(line)))
        label.append(0)
    label = np.array(label)
    held = r.random(len(rows)) < 0.25
    count: dict[str, int] = {}
    for x, y, h in zip(rows, label, held):
        if not h:
            for g in x:
                count[g] = count.get(g, 0) + (y > 0)
    index = {g: i for i, g in enumerate(sorted(g for g, c in count.items() if c >= 3))}
    n, k = len(rows), len(classes)
    at_ = [[index[g] for g in x if g in index] for x in rows]
    row = np.repeat(np.arange(n), [len(a) for a in at_])
    col = np.array([c for a in at_ for c in a], np.int64)
    val = np.repeat(1 / np.sqrt(np.maximum(1, [len(x) for x in rows])), [len(a) for a in at_])
    w, b = np.zeros((len(index), k)), np.zeros(k)
    fit = ~held
    share = np.bincount(label[fit], minlength=k)
    weight = (np.where(label == 0, 1.0, share[0] / np.maximum(1, share[label]) / 4) * fit)[:, None]
    y = np.eye(k)[label]

    def logits(w, b):
        z = np.zeros((n, k))
        np.add.at(z, row, w[col] * val[:, None])
        return z + b

    mw, mb = np.zeros_like(w), np.zeros_like(b)
    for _ in range(rounds):
        z = logits(w, b)
        p = np.exp(z - z.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        d = (p - y) * weight / weight.sum()
        gw = np.zeros_like(w)
        np.add.at(gw, col, d[row] * val[:, None])
        mw = 0.9 * mw + gw + 1e-5 * w
        mb = 0.9 * mb + d.sum(0)
        w, b = w - 6.0 * mw, b - 6.0 * mb
    z = logits(w, b)[held]
    best, temperature = np.inf, 1.0
    for t in np.geomspace(0.25, 4, 25):  # calibration: the held-out temperature
        q = z / t
        loss = float((np.log(np.exp(q - q.max(1, keepdims=True)).sum(1)) + q.max(1) - q[np.arange(len(q)), label[held]]).mean()) if len(q) else 0.0
        if loss < best:
            best, temperature = loss, float(t)
    speaking = sorted((g for g, i in index.items() if w[i, 1:].max() > w[i, 0]), key=lambda g: (g.count(" "), g))
    vocabulary: set = set()
    for g in speaking:
        words = g.split()
        if vocabulary.isdisjoint(words):
            vocabulary.add(max(words, key=len))
    return Model(classes, index, w, b, temperature, frozenset(vocabulary) if b[1:].max() <= b[0] else None)


def classify(line: str, model: Model, words: list[str] | None = None) -> tuple[str, float]:
    """(family or unknown, its calibrated probability)."""
    words = words_of(line) if words is None else words
    g = grams(words)
    hit = [model.index[x] for x in g if x in model.index]
    z = (model.weights[hit].sum(0) / np.sqrt(max(1, len(g))) + model.bias) / model.temperature
    p = np.exp(z - z.max())
    p /= p.sum()
    k = int(np.argmax(p))
    return model.classes[k], float(p[k])


_pairs = {f: [{" ".join(w[i : i + 2]) for i in range(len(w) - 1)} for w in map(words_of, lines)] for f, lines in TEMPLATES.items()}


def template_share(words: list[str], family: str) -> float:
    """Largest share of a template's word pairs that the paragraph holds."""
    own = {" ".join(words[i : i + 2]) for i in range(len(words) - 1)}
    return max((len(own & t) / len(t) for t in _pairs.get(family, ()) if t), default=0.0)


def fit(docs: DataFrame, text_col: str = "text", fit_rows: int = FIT_ROWS) -> Model:
    """Ordinary paragraphs come from a hash sample; those with two words of a template in a row
    that mention a licence are left out of the negatives."""
    rows = docs.select(F.col(text_col).alias("text")).where(F.length("text") > 0)
    total = rows.count()
    if not total:
        return train([])
    line = F.element_at(F.split("text", "\n"), F.pmod(F.xxhash64("text"), F.size(F.split("text", "\n"))).cast("int") + 1)
    got = rows.where(at.unit_hash("text") < min(1.0, fit_rows / total)).select(line.alias("line")).distinct().collect()
    ordinary = sorted(r.line for r in got if r.line and max(template_share(words_of(r.line), f) for f in TEMPLATES) < 0.25)
    return train(ordinary)


def scan(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, paragraph, family, probability, template_share, confirmed) of every paragraph whose
    most likely class is a family, unknown where its probability stays below CONFIDENT;
    ``paragraph`` is the paragraph's first line, from 0.  Of joined lines none of which is confirmed
    together, those confirmed alone are reported instead."""
    kept = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    held = docs.sparkSession.sparkContext.broadcast(tuple(model))

    def run(batches):
        m = Model(*held.value)

        def scored(line):
            words = words_of(line)
            if m.vocabulary is not None and m.vocabulary.isdisjoint(words):
                return None
            family, p = classify(line, m, words)
            if family == UNKNOWN:
                return None
            share, sure = template_share(words, family), p >= CONFIDENT
            return family if sure else UNKNOWN, p, share, sure and share >= SHARED_PAIRS

        for b in at.sub_batches(batches, 1024):
            out = []
            for d, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                for i, whole, lines in paragraphs(text or ""):
                    row = scored(whole)
                    # Lines that stand by themselves, joined by mistake, are read one by one.
                    alone = [(i + k, r) for k, x in enumerate(lines) if (r := scored(x)) and r[3]] if len(lines) > 1 and not (row and row[3]) else []
                    out += [(d, k, *r) for k, r in alone or ([(i, row)] if row else [])]
            c = list(zip(*out)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), pa.array(c[1], pa.int64()), pa.array(c[2], pa.string()), pa.array(c[3], pa.float64()), pa.array(c[4], pa.float64()), pa.array(c[5], pa.bool_())], names=["doc_id", "paragraph", "family", "probability", "template_share", "confirmed"])

    return kept.mapInArrow(at.frugal(run), "doc_id long, paragraph long, family string, probability double, template_share double, confirmed boolean")
