"""Licence scan with a trained paragraph classifier.

A paragraph (a line of the text, and a block of lines between blank lines, for wrapped notices) is
the set of its word n-grams, n from 1 to 3, that occur in any template. A multinomial logistic regression over these sparse features, trained here in numpy on
altered copies of the templates, names its licence family or ``unknown``. The unknown class is
trained on fixed near-misses and on a bounded sample of paragraphs of the corpus without licence
words (``BACKGROUND``), and calibrated on copies left out of training: a temperature makes
probabilities match frequencies, and the acceptance level is the smallest that lets at most
``FALSE_RATE`` of the held-out background through. A prediction counts only if a template of the
family confirms it: the share of the template's n-grams that the paragraph holds must reach
``AGREE``; others are reported as unconfirmed. A block's hit is added if its lines have none of that family.

Cases: a null or empty text has no hit; very long paragraphs are read whole; repeated rows get
equal results; a paragraph leaves unscored only if an upper bound of every family's score, from the
trained weights of its n-grams, lies below the unknown class; extra columns are not read; an empty
table gives an empty one.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sparkmatch.llm.workers import hash_sample, small_batches, trimmed

BACKGROUND, COPIES, ROUNDS, FALSE_RATE, AGREE = 1500, 30, 220, 0.001, 0.6
UNKNOWN = "unknown"
_WORDS = re.compile(r"[a-z0-9]+(?:\.[0-9]+)*").findall

# Notices by which licences of each family are usually declared.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "MIT": (
        "Released under the MIT License.",
        "This project is licensed under the terms of the MIT license.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
        "SPDX-License-Identifier: MIT",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "You may obtain a copy of the License at http www.apache.org licenses LICENSE 2.0",
        "SPDX-License-Identifier: Apache-2.0",
    ),
    "GPL": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 2 of the License, or any later version.",
        "Released under the GPL version 3. See the GNU General Public License for more details.",
        "SPDX-License-Identifier: GPL-3.0-or-later",
    ),
    "LGPL": (
        "This library is free software; licensed under the GNU Lesser General Public License, version 2.1.",
        "Distributed under the LGPL, the GNU Lesser General Public License.",
        "SPDX-License-Identifier: LGPL-2.1-only",
    ),
    "AGPL": (
        "Licensed under the GNU Affero General Public License, version 3.",
        "Released under the AGPL, the GNU Affero General Public License.",
        "SPDX-License-Identifier: AGPL-3.0-only",
    ),
    "BSD": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Use of this source code is governed by a BSD-style license.",
        "Released under the BSD 3-Clause License. Distributed under the 2-Clause BSD License.",
        "SPDX-License-Identifier: BSD-3-Clause",
    ),
    "MPL-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "Licensed under the Mozilla Public License, version 2.0.",
        "SPDX-License-Identifier: MPL-2.0",
    ),
    "ISC": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
        "Released under the ISC License.",
    ),
    "CC0": (
        "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work under CC0 1.0 Universal.",
        "Dedicated to the public domain under Creative Commons Zero CC0 1.0.",
        "This is free and unencumbered software released into the public domain.",
    ),
    "CC-BY": (
        "Licensed under CC BY 4.0.",
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    ),
    "CC-BY-SA": (
        "Licensed under CC BY-SA 4.0.",
        "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    ),
    "CC-BY-NC": (
        "Licensed under CC BY-NC 4.0.",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
    ),
    "proprietary": (
        "All rights reserved. No part of this work may be reproduced without prior written permission.",
        "Confidential and proprietary. Unauthorized copying of this file is strictly prohibited.",
    ),
}
# Notices too short to confirm a family by themselves: trained on, so that they are found, and reported as unconfirmed.
SHORT = {"proprietary": ("All rights reserved.",)}
NEAR_MISSES = (
    "The driver showed a license at the gate.", "A licence fee is due for the radio each year.", "The apache tribe lived in the south west.",
    "The general public was free to use the library.", "Please read the terms and conditions of the hotel.", "He had no permission to enter the building.",
    "The version of the story that she told.", "Copies of the book are free of charge.", "Distribution of the software is hard.", "The work is done and the rights are clear.",
    "mit der zeit und mit dem hund", "see the source for more", "by and by the work was done", "a copy of the file", "the public domain of the town",
)
LICENCE_WORDS = re.compile(r"licen|copyright|warrant|gnu|gpl|mozilla|apache|spdx|creative|commons|permi|proprietary|reserved|redistribut|domain|cc0|bsd", re.I)


def grams(text: str) -> set[str]:
    w = _WORDS(text.lower())
    return {*w, *map(" ".join, zip(w, w[1:])), *map(" ".join, zip(w, w[1:], w[2:]))}


class Scanner:
    """The trained model: plain arrays and dictionaries, small enough to travel with the tasks."""

    def __init__(self, background: list[str], seed: int = 11):
        rng = np.random.default_rng(seed)
        self.families = [*TEMPLATES, UNKNOWN]
        self.templates = {f: [grams(t) for t in ts] for f, ts in TEMPLATES.items()}
        self.column = {g: i for i, g in enumerate(sorted(set().union(*(g for ts in self.templates.values() for g in ts))))}
        words: dict[str, set[str]] = {}
        for f, ts in self.templates.items():
            for g in ts:
                for w in g:
                    words.setdefault(w, set()).add(f)
        pool = np.array(" ".join([*NEAR_MISSES, *background]).split() or ["x"])
        texts, y = [], []
        for k, (f, ts) in enumerate(TEMPLATES.items()):
            for t in (*ts, *SHORT.get(f, ())):
                texts.append(t)
                y.append(k)
                for _ in range(COPIES - 1):
                    w = t.split()
                    kept = [x for x in w if rng.random() > 0.06] or w
                    pad = [" ".join(rng.choice(pool, rng.integers(0, 25))) for _ in range(2)]
                    texts.append(f"{pad[0]} {' '.join(kept)} {pad[1]}")
                    y.append(k)
        negative = [*NEAR_MISSES * 6, *background, *(" ".join(rng.choice(pool, rng.integers(1, 40))) for _ in range(600))]
        texts += negative
        y += [len(self.families) - 1] * len(negative)
        x, target = np.stack([self.features(t) for t in texts]), np.array(y)
        held = rng.random(len(texts)) < 0.25
        self.weights = self._fit(x[~held], target[~held])
        logits = x[held] @ self.weights[:-1] + self.weights[-1]
        self.heat = min((self._loss(logits / h, target[held]), h) for h in np.linspace(0.3, 3, 28))[1]
        p = self._probability(logits)[target[held] == len(self.families) - 1]
        top = np.sort(p[:, :-1].max(axis=1)) if len(p) else np.zeros(1)
        self.level = float(max(0.5, top[min(len(top) - 1, int(np.ceil(len(top) * (1 - FALSE_RATE))))]))
        lead = self.weights[:, :-1] - self.weights[:, -1:]
        self.gain = dict(zip(self.column, np.maximum(lead[:-1].max(axis=1), 0).tolist()))  # columns are numbered in this order
        self.start = float(lead[-1].max())

    def features(self, text: str) -> np.ndarray:
        out = np.zeros(len(self.column), np.float32)
        out[[self.column[g] for g in grams(text) if g in self.column]] = 1
        return out

    def _fit(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        k = len(self.families)
        x = np.concatenate([x, np.ones((len(x), 1), np.float32)], axis=1)
        share = np.bincount(y, minlength=k)
        weight = (len(y) / (k * np.maximum(1, share)))[y].astype(np.float32)
        w, m, v = (np.zeros((x.shape[1], k), np.float32) for _ in range(3))
        for t in range(1, ROUNDS + 1):
            p = x @ w
            p = np.exp(p - p.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(y)), y] -= 1
            g = x.T @ (p * weight[:, None]) / len(y) + 1e-4 * w
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            w -= 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-6)
        return w

    @staticmethod
    def _loss(logits: np.ndarray, y: np.ndarray) -> float:
        z = logits - logits.max(axis=1, keepdims=True)
        return float((np.log(np.exp(z).sum(axis=1)) - z[np.arange(len(y)), y]).mean()) if len(y) else 0.0

    def _probability(self, logits: np.ndarray) -> np.ndarray:
        z = logits / self.heat
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)

    def agreement(self, family: str, present: set[str]) -> float:
        """Of the best template: share of its n-grams that the paragraph holds."""
        return max(len(t & present) / len(t) for t in self.templates[family])

    def paragraph(self, text: str) -> tuple[str, float, float] | None:
        """(family, probability, agreement), or None for the unknown class."""
        return self.judge(self.present(text))

    def present(self, text: str) -> set[str]:
        """The n-grams of the text that are features; every word of a feature is one itself, so other words only part the runs."""
        gain, out, one, two = self.gain, set(), None, None
        for w in _WORDS(text.lower()):
            if w not in gain:
                one = two = None
                continue
            out.add(w)
            if one is not None:
                if (g := f"{one} {w}") in gain:
                    out.add(g)
                if two is not None and (g := f"{two} {one} {w}") in gain:
                    out.add(g)
            one, two = w, one
        return out

    def judge(self, present: set[str]) -> tuple[str, float, float] | None:
        if not present or self.start + sum(map(self.gain.__getitem__, present)) < -1e-3:
            return None
        p = self._probability((self.weights[[self.column[g] for g in sorted(present)]].sum(axis=0) + self.weights[-1])[None])[0]
        k = int(p.argmax())
        if k == len(self.families) - 1 or p[k] < self.level:
            return None
        return self.families[k], float(p[k]), self.agreement(self.families[k], present)


def fit(docs: DataFrame, text_col: str = "text", limit: int = BACKGROUND) -> Scanner:
    """Train with at most ``limit`` paragraphs of the corpus as background, the first by their hash, less those with licence words."""
    lines = docs.select(F.explode(F.split(text_col, "\n")).alias("p")).filter((F.length("p") > 0) & (F.length("p") <= 2000))
    sample = hash_sample(lines, F.xxhash64("p"), ["p"], limit)
    return Scanner(sorted(r["p"] for r in sample.collect() if not LICENCE_WORDS.search(r["p"])))


def paragraphs(model: Scanner, parts: list[str]) -> list[tuple[int, int, tuple[str, float, float]]]:
    """(first line, number of lines, hit) of the lines and of the blocks between blank lines that tell more than their lines."""
    out, edges = [], [i for i, p in enumerate(parts) if not p.strip()]
    for begin, end in zip([-1, *edges], [*edges, len(parts)]):
        here = [model.present(p) for p in parts[begin + 1 : end]]
        hits = [(begin + 1 + i, 1, hit) for i, x in enumerate(here) if (hit := model.judge(x)) is not None]
        out += hits
        if sum(map(bool, here)) < 2:
            continue
        block = model.paragraph("\n".join(parts[begin + 1 : end]))
        if block is not None and not any(h[0] == block[0] and (h[2] >= AGREE or block[2] < AGREE) for _, _, h in hits):
            out.append((begin + 1, end - begin - 1, block))
    return out


HIT = T.StructType([T.StructField("paragraph", T.IntegerType()), T.StructField("lines", T.IntegerType()), T.StructField("family", T.StringType()), T.StructField("probability", T.DoubleType()), T.StructField("agreement", T.DoubleType()), T.StructField("confirmed", T.BooleanType())])


def scan(docs: DataFrame, model: Scanner, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_paragraphs, hits): every paragraph with a licence family, confirmed by a template or not."""
    import pyarrow as pa

    kind = pa.list_(pa.struct([("paragraph", pa.int32()), ("lines", pa.int32()), ("family", pa.string()), ("probability", pa.float64()), ("agreement", pa.float64()), ("confirmed", pa.bool_())]))

    def run(batches):
        for big in batches:
            for s in range(0, big.num_rows, 1000):
                batch = big.slice(s, 1000)
                count, hits = [], []
                for text in batch.column(1).to_pylist():
                    parts = text.split("\n") if text else []
                    found = [{"paragraph": i, "lines": n, "family": f, "probability": round(p, 6), "agreement": round(a, 6), "confirmed": a >= AGREE} for i, n, (f, p, a) in paragraphs(model, parts)]
                    count.append(len(parts))
                    hits.append(found)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(count, pa.int64()), pa.array(hits, kind)], ["doc_id", "n_paragraphs", "hits"])

    schema = T.StructType([T.StructField("doc_id", docs.schema[id_col].dataType), T.StructField("n_paragraphs", T.LongType()), T.StructField("hits", T.ArrayType(HIT))])
    small_batches(docs.sparkSession)
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(trimmed(run), schema)
