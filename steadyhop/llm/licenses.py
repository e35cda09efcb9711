"""Licence scans: a trained paragraph classifier, calibrated, and confirmed by comparison with templates.

The classifier is a multinomial logistic regression on word n-grams (one and two words), weighted by one over the root of the
number of words. It is trained here: on the templates below, altered by a fixed rule (words left out, put in, cut off), against
lines of the corpus and mixtures of the templates' words as the unknown class. A temperature calibrates its probabilities; it is
fitted on what a first training did not see: parts of templates, other words around them, and a fifth of the corpus lines and
mixtures. A paragraph is of no family where the unknown class or no class reaches one half. A prediction is confirmed where the
paragraph holds at least ``CONFIRM`` of the word pairs of some template of the family.

A text is read by blocks, its runs of lines that are not blank. Within a block, lines that look like a licence, with up to ``GAP``
others between two of them, are joined to a paragraph, which is classified and compared as a whole, so a notice may be wrapped
at any width. Where each of these lines confirms a family by itself, or some confirms another one as well as the whole does its
own, they are findings of their own; neighbouring lines of one family are one finding.

Training sees at most ``SAMPLE`` corpus documents of at most ``MOST_CHARS`` characters, by the hash of their ids; lines in them
that a template confirms are left out of the unknown class.
Defined cases: null and blank texts have no paragraphs; rows with null ids are scanned and keep the null; an empty table gives no
rows; other columns are not read.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small

# Notices by which works are put under a licence, by family.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License.',
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        'distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.',
    ),
    "mit": (
        "Released under the MIT License.",
        "Licensed under the MIT license. See LICENSE file in the project root for full license information.",
        'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction',
        "including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    ),
    "gpl-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    "gpl-2.0": (
        "This work is licensed under the GNU General Public License, version 2.",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License version 2 as published by the Free Software Foundation.",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    ),
    "lgpl": (
        "This library is licensed under the GNU Lesser General Public License, version 2.1.",
        "you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
    ),
    "bsd": (
        "Released under the BSD 3-Clause License.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
        "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    ),
    "isc": (
        "Released under the ISC License.",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    ),
    "mpl-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    ),
    "cc-by-nc-4.0": (
        "Licensed under CC BY-NC 4.0.",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
    ),
    "cc-by-4.0": (
        "Licensed under CC BY 4.0.",
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    ),
    "public-domain": (
        "This is free and unencumbered software released into the public domain.",
        "Released into the public domain under CC0 1.0 Universal.",
    ),
}
UNKNOWN = "unknown"
FAMILIES = (UNKNOWN, *TEMPLATES)
#: Most corpus documents that training sees, and their most characters; altered copies of a template.
SAMPLE, MOST_CHARS, ALTERED = 400, 20_000, 150
#: Of these documents' lines: most that are taken as unknown, most of which pieces are, most whose words are put into copies, and how many of each's.
PLAIN, PIECES, SPARE_LINES, SPARE_WORDS = 3000, 1000, 200, 20
#: Share of a template's word pairs that confirms a family; lines that may stand between lines that look like a licence.
CONFIRM, GAP = 0.6, 2
WORD = re.compile(r"\w+(?:[.-]\w+)*")


def words_of(paragraph: str) -> list[str]:
    return WORD.findall(paragraph.lower())


def grams(ws: list[str]) -> list[str]:
    return [*ws, *map(" ".join, zip(ws, ws[1:], strict=False))]


PAIRS = {f: [(frozenset(zip(w, w[1:], strict=False)), len(w)) for w in map(words_of, ts)] for f, ts in TEMPLATES.items()}


def similarity(ws: list[str], family: str) -> float:
    """Greatest share of a template's word pairs that the words hold."""
    own = set(zip(ws, ws[1:], strict=False))
    return max((len(own & p) / len(p) for p, _ in PAIRS[family]), default=0.0)


def _altered(words: list[str], k: int, spare: list[str]) -> list[str]:
    """The k-th altered copy: up to a fifth of the words left out, some put in before and after, or cut off."""
    h = lambda *x: xxhash.xxh64_intdigest(repr((k, *x)))
    kept = [w for i, w in enumerate(words) if h("out", i) % 100 >= (k % 4) * 6] or words
    before = [spare[h("b", i) % len(spare)] for i in range(h("nb") % (1 + k % 6))] if spare else []
    after = [spare[h("a", i) % len(spare)] for i in range(h("na") % (1 + k % 6))] if spare else []
    if k % 5 == 4 and len(kept) > 8:
        kept = kept[: max(6, len(kept) * (5 + h("cut") % 5) // 10)]
    return before + kept + after


def _part(words: list[str], k: int, spare: list[str]) -> list[str]:
    """The k-th part of a template: six tenths of its words in a row, with others before and after."""
    h = lambda *x: xxhash.xxh64_intdigest(repr((k, *x)))
    n = max(min(len(words), 4), len(words) * 6 // 10)
    at = h("at") % (len(words) - n + 1)
    around = [spare[h("w", i) % len(spare)] for i in range(h("n") % 5)] if spare else []
    return [*around[::2], *words[at : at + n], *around[1::2]]


@dataclass
class Model:
    vocabulary: dict[str, int]
    weights: np.ndarray  # n-grams x families
    bias: np.ndarray
    temperature: float = 1.0

    def features(self, ws: list[str]) -> tuple[list[int], float]:
        get = self.vocabulary.get
        at = {i for i in map(get, ws) if i is not None}
        if len(at) > 1:
            at |= {i for i in map(get, map(" ".join, zip(ws, ws[1:], strict=False))) if i is not None}
        return sorted(at), 1 / np.sqrt(max(1, len(ws)))

    def probabilities(self, ws: list[str]) -> np.ndarray:
        at, scale = self.features(ws)
        z = (self.bias + self.weights[at].sum(0) * scale) / self.temperature
        e = np.exp(z - z.max())
        return e / e.sum()

    def label(self, ws: list[str]) -> tuple[str, float]:
        return label_of(self.probabilities(ws))


def label_of(p: np.ndarray) -> tuple[str, float]:
    best = int(p.argmax())
    return (FAMILIES[best], float(p[best])) if best and p[best] >= 0.5 else (UNKNOWN, float(p[0]))


def _descend(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Weights and bias of the regression, classes weighing alike, by gradient descent with momentum."""
    share = np.bincount(y, minlength=len(FAMILIES))
    weight = (1 / np.maximum(share, 1))[y].astype(np.float32)[:, None] / len(FAMILIES)
    hot = np.eye(len(FAMILIES), dtype=np.float32)[y]
    w, b = np.zeros((x.shape[1], len(FAMILIES)), np.float32), np.zeros(len(FAMILIES), np.float32)
    vw, vb = np.zeros_like(w), np.zeros_like(b)
    for _ in range(250):
        z = x @ w + b
        p = np.exp(z - z.max(1, keepdims=True))
        d = (p / p.sum(1, keepdims=True) - hot) * weight
        vw, vb = 0.9 * vw - 20.0 * (x.T @ d + 1e-5 * w), 0.9 * vb - 2.0 * d.sum(0)
        w, b = w + vw, b + vb
    return w, b


def _temperature(z: np.ndarray, y: np.ndarray) -> float:
    """The temperature under which labels that training did not see are likeliest, classes weighing alike."""
    share = np.bincount(y, minlength=len(FAMILIES))
    weight = (1 / np.maximum(share, 1))[y]

    def loss(t: float) -> float:
        s = z / t
        return float((weight * (np.log(np.exp(s - s.max(1, keepdims=True)).sum(1)) + s.max(1) - s[np.arange(len(s)), y])).sum())

    return min((0.25 * 1.25**k for k in range(16)), key=loss)


def fit(lines: list[str]) -> Model:
    """A model from the templates and corpus lines, of which those that a template confirms are left out."""
    plain = [w for w in map(words_of, lines) if w and all(similarity(w, f) < CONFIRM for f in TEMPLATES)]
    spare = [w for ws in plain[:SPARE_LINES] for w in ws[:SPARE_WORDS]]
    own = {f: [words_of(t) for t in ts] for f, ts in TEMPLATES.items()}
    every = [w for ts in own.values() for t in ts for w in t]
    mixed = [[every[xxhash.xxh64_intdigest(f"{k}|{i}") % len(every)] for i in range(4 + k % 20)] for k in range(600)]
    unknown = [*plain[:PLAIN], *mixed, *(w[k % 7 : k % 7 + 3 + k % 9] for k, w in enumerate(plain[:PIECES]))]
    # (words, class, held out of the first training)
    rows = [(_altered(t, k, spare), FAMILIES.index(f), False) for f, ts in own.items() for t in ts for k in range(ALTERED)]
    rows += [(_part(t, k, spare), FAMILIES.index(f), True) for f, ts in own.items() for t in ts for k in range(ALTERED // 5)]
    rows += [(w, 0, k % 5 == 0) for k, w in enumerate(unknown)]
    names = sorted({g for ts in own.values() for t in ts for g in grams(t)})
    model = Model({g: i for i, g in enumerate(names)}, np.zeros((0, 0)), np.zeros(0))
    x = np.zeros((len(rows), len(names)), np.float32)
    for i, (ws, _, _) in enumerate(rows):
        at, scale = model.features(ws)
        x[i, at] = scale
    y, held = np.array([r[1] for r in rows]), np.array([r[2] for r in rows])
    w, b = _descend(x[~held], y[~held])
    heat = _temperature(x[held] @ w + b, y[held])
    seen = np.array([not out or not label for _, label, out in rows])  # the second training sees all unknown lines, and no parts
    return Model(model.vocabulary, *_descend(x[seen], y[seen]), heat)


def training_lines(docs: DataFrame, key: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> list[str]:
    """Lines of at most ``sample`` documents of at most ``MOST_CHARS`` characters, by the least hashes of their ids."""
    t, h = F.col(f"`{text}`"), F.xxhash64(F.col(f"`{key}`"))
    usable = docs.where(F.length(t).between(1, MOST_CHARS))
    n = usable.count()
    # some ten times as many rows as are wanted have a hash under the bound, so a task keeps few texts however many tasks there are
    bound = min(1.0, 10 * sample / max(1, n))
    low = usable.where(F.shiftrightunsigned(h, 11) <= F.lit(int(bound * ((1 << 53) - 1))))
    rows = low.select(h.alias("h"), t.alias("t")).orderBy("h", F.xxhash64("t")).limit(sample).collect()
    return [x for r in rows for x in r["t"].split("\n") if x.strip()]


Finding = tuple[int, int, str, float, float, bool]


def _line_by_line(at: list[int], ws: dict[int, list[str]], probabilities: dict[int, np.ndarray]) -> list[Finding]:
    """Findings of lines by themselves, neighbours of one family being one."""
    out: list[Finding] = []
    for i in at:
        family, p = label_of(probabilities[i])
        if family == UNKNOWN:
            continue
        s = similarity(ws[i], family)
        if out and out[-1][1] == i - 1 and out[-1][2] == family:
            a, _, _, q, r, _ = out.pop()
            out.append((a, i, family, max(p, q), max(r, s), max(r, s) >= CONFIRM))
        else:
            out.append((i, i, family, p, s, s >= CONFIRM))
    return out


def findings(model: Model, text: str) -> list[Finding]:
    """(first line, last line, family, probability, similarity, confirmed) of each paragraph of a family."""
    ws: dict[int, list[str]] = {}
    probabilities: dict[int, np.ndarray] = {}
    runs: list[list[int]] = []
    block, last_block = 0, -1
    for i, line in enumerate(text.split("\n")):
        own = words_of(line)
        if not own:
            block += not line.strip()
            continue
        ws[i] = own
        p = model.probabilities(own)
        if p[0] >= 0.5:
            continue
        probabilities[i] = p
        if runs and last_block == block and i - runs[-1][-1] <= GAP + 1:
            runs[-1].append(i)
        else:
            runs.append([i])
        last_block = block
    out: list[Finding] = []
    for at in runs:
        alone = _line_by_line(at, ws, probabilities)
        if len(at) > 1:
            whole = [w for i in range(at[0], at[-1] + 1) for w in ws.get(i, ())]
            family, p = model.label(whole)
            lines = [(f, similarity(ws[i], f) if f != UNKNOWN else 0.0) for i in at for f, _ in [label_of(probabilities[i])]]
            others = max((s for f, s in lines if f != family and s >= CONFIRM), default=0.0)
            if family != UNKNOWN and not all(s >= CONFIRM for _, s in lines) and (s := similarity(whole, family)) > others:
                alone = [(at[0], at[-1], family, p, s, s >= CONFIRM)]
        out += alone
    return out


RESULT = "doc_id long, first_line int, last_line int, family string, probability double, similarity double, confirmed boolean"


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> DataFrame:
    """A row for every finding of every document."""
    model = fit(training_lines(docs, key, text, sample))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small(batches):
            rows = [(k, *f) for k, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for f in findings(model, t or "")]
            types = (pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.float64(), pa.float64(), pa.bool_())
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 7, types, strict=True)],
                ["doc_id", "first_line", "last_line", "family", "probability", "similarity", "confirmed"],
            )

    return docs.select(F.col(f"`{key}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text")).mapInArrow(run, RESULT)
