"""Licence notices by a trained paragraph classifier.

A sparse multinomial logistic regression over hashed word n-grams tells licence families from
ordinary text.  It is trained on notices written out below, varied by a seeded rule, and on a
bounded sample of the corpus's own paragraphs without a licence word as the unknown class; a
temperature fitted on examples set aside calibrates the probabilities.  A prediction counts as
confirmed when the paragraph also covers most of one of the family's notices word for word.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UNKNOWN = "unknown"
BUCKETS = 1 << 14
SAMPLE = 2000
EXAMPLE = 400
REMEMBERED = 200_000
CONFIDENT = 0.5
COVERED = 0.6
TOKEN = re.compile(r"[a-z0-9]+(?:\.[0-9]+)*")
ANCHOR = r"(?i)licen[cs]|copyright|permission|warranty|redistribut|all rights reserved|public domain|spdx"

#: Notices of each family, as such notices are commonly worded (fixed values).
NOTICES: dict[str, list[str]] = {
    "apache-2.0": [
        "Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "SPDX-License-Identifier: Apache-2.0", "This software is released under the Apache 2.0 license.",
    ],
    "mit": [
        "Released under the MIT License.", "Licensed under the MIT license.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction.",
        "SPDX-License-Identifier: MIT",
    ],
    "gpl-3.0": [
        "This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License.",
        "SPDX-License-Identifier: GPL-3.0-or-later", "Released under the GPL version 3.",
    ],
    "gpl-2.0": ["This program is free software; you can redistribute it under the terms of the GNU General Public License version 2.", "SPDX-License-Identifier: GPL-2.0-only", "Released under the GPL version 2."],
    "lgpl": ["This library is free software under the terms of the GNU Lesser General Public License.", "Licensed under the GNU Lesser General Public License, version 2.1.", "SPDX-License-Identifier: LGPL-2.1-only"],
    "agpl": ["Licensed under the GNU Affero General Public License, version 3.", "SPDX-License-Identifier: AGPL-3.0-only"],
    "bsd": [
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.", "Use of this source code is governed by a BSD-style license.",
        "Released under the BSD 3-Clause License.", "SPDX-License-Identifier: BSD-3-Clause",
    ],
    "mpl-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "SPDX-License-Identifier: MPL-2.0", "Released under the Mozilla Public License, version 2.0."],
    "cc-by": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License.", "Text is available under CC BY."],
    "cc-by-sa": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "Text is available under CC BY-SA."],
    "cc-by-nc": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "Available under CC BY-NC for non-commercial use."],
    "public-domain": ["This is free and unencumbered software released into the public domain.", "Dedicated to the public domain under CC0 1.0 Universal.", "No rights reserved; this work is in the public domain."],
    "proprietary": ["All rights reserved.", "Copyright by the authors, all rights reserved; no part may be reproduced without written permission.", "Confidential and proprietary; unauthorised copying is prohibited."],
}


def tokens(paragraph: str) -> list[str]:
    return TOKEN.findall(paragraph.lower())


class WordHashes(dict):
    """Words' 32-bit hashes, remembered up to a bound."""

    def __missing__(self, word: str) -> int:
        if len(self) >= REMEMBERED:
            self.clear()
        self[word] = found = xxhash.xxh32_intdigest(word)
        return found


def grams(texts: list[list[str]], hashes: WordHashes) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of each text's 1-, 2- and 3-grams, every bucket once, the rest filled with BUCKETS; and their numbers."""
    lengths = np.array([len(words) for words in texts], np.int64)
    inside = np.arange(max(1, lengths.max(initial=1)))[None, :] < lengths[:, None]
    one = np.zeros(inside.shape, np.uint64)
    one[inside] = [hashes[w] for words in texts for w in words]
    rows, held, gram = [], [], np.zeros_like(one)
    for n in range(min(3, one.shape[1])):
        # Wraps at 64 bits; the high half is mixed into the low before the remainder.
        gram = (gram[:, : one.shape[1] - n] * np.uint64(0x9E3779B97F4A7C15) + one[:, n:] + np.uint64(n + 1)) if n else one + np.uint64(1)
        mixed = (gram ^ (gram >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        rows.append(((mixed ^ (mixed >> np.uint64(32))) % np.uint64(BUCKETS)).astype(np.int32))
        held.append(inside[:, n:])
    out = np.sort(np.where(np.hstack(held), np.hstack(rows), BUCKETS), axis=1)
    out[:, 1:][out[:, 1:] == out[:, :-1]] = BUCKETS
    return out, (out < BUCKETS).sum(axis=1)


@dataclass
class Classifier:
    families: list[str]  # the last is the unknown class
    weight: np.ndarray  # buckets x families, most rows zero
    bias: np.ndarray
    temperature: float = 1.0

    def __post_init__(self):
        self.shingles = [[set(zip(w, w[1:])) or {tuple(w)} for w in map(tokens, NOTICES.get(f, []))] for f in self.families]
        self.padded = np.vstack((self.weight, np.zeros((1, len(self.families)), self.weight.dtype)))
        self.hashes = WordHashes()

    def __getstate__(self):
        return {k: v for k, v in vars(self).items() if k not in ("padded", "hashes", "shingles")}

    def __setstate__(self, state):
        vars(self).update(state)
        self.__post_init__()

    def judge(self, texts: list[list[str]]) -> tuple[np.ndarray, np.ndarray]:
        """Each text's likeliest family and its probability: every n-gram once, the sum divided by the root of their number."""
        best, probability = np.empty(len(texts), np.int64), np.empty(len(texts))
        for at in range(0, len(texts), 512):
            rows, n = grams(texts[at : at + 512], self.hashes)
            z = (self.padded[rows].sum(axis=1) / np.sqrt(np.maximum(1, n))[:, None] + self.bias) / self.temperature
            p = np.exp(z - z.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            best[at : at + 512], probability[at : at + 512] = p.argmax(axis=1), p.max(axis=1)
        return best, probability

    def covered(self, words: list[str], family: int) -> float:
        """The largest share of one of the family's notices, in word pairs, that the paragraph has."""
        own = set(zip(words, words[1:])) or {tuple(words)}
        return max((len(own & s) / len(s) for s in self.shingles[family]), default=0.0)


def train(background: list[str], steps: int = 250) -> Classifier:
    families = [*NOTICES, UNKNOWN]
    random = np.random.default_rng(5)
    ordinary = [w for w in map(tokens, background) if w] or [["lorem"]]
    examples: list[tuple[list[str], int, bool]] = []
    for k, notices in enumerate(NOTICES.values()):
        for notice in notices:
            words = tokens(notice)
            for copy in range(24):
                kept = [w for w in words if copy == 0 or random.random() > 0.06]
                if copy % 3 == 1:  # inside other text
                    around = ordinary[random.integers(len(ordinary))]
                    cut = random.integers(len(around) + 1)
                    kept = [*around[max(0, cut - 8) : cut], *kept, *around[cut : cut + 8]]
                examples.append((kept, k, copy % 6 == 5))
    examples += [(w, len(families) - 1, i % 4 == 3) for i, w in enumerate(ordinary)]
    hashes = WordHashes()
    rows = [found[found < BUCKETS] for w, _, _ in examples for found in grams([w], hashes)[0]]
    used = np.unique(np.concatenate(rows))
    x = np.zeros((len(rows), len(used)), np.float32)
    for i, r in enumerate(rows):
        x[i, np.searchsorted(used, r)] = 1 / np.sqrt(max(1, len(r)))
    y, aside = np.array([k for _, k, _ in examples]), np.array([a for _, _, a in examples])
    share = (1 / np.bincount(y, minlength=len(families))[y]).astype(np.float32)[:, None]
    target = np.eye(len(families), dtype=np.float32)[y]
    weight, bias = np.zeros((len(used), len(families)), np.float32), np.zeros(len(families), np.float32)

    def softmax(z):
        p = np.exp(z - z.max(axis=1, keepdims=True))
        return p / p.sum(axis=1, keepdims=True)

    xt, st, tt = x[~aside], share[~aside] / share[~aside].sum(), target[~aside]
    for _ in range(steps):
        pull = st * (tt - softmax(xt @ weight + bias))
        weight += 40 * (xt.T @ pull)
        bias += 4 * pull.sum(axis=0)
        weight = np.sign(weight) * np.maximum(0, np.abs(weight) - 2e-4)  # sparsity
    z = x[aside] @ weight + bias
    best = min(np.geomspace(0.25, 4, 17), key=lambda t: -np.log(np.maximum(1e-9, softmax(z / t)[np.arange(len(z)), y[aside]]))[:, None].T.dot(share[aside])[0, 0]) if aside.any() else 1.0
    full = np.zeros((BUCKETS, len(families)), np.float32)
    full[used] = weight
    return Classifier(families, full, bias, float(best))


def learn(docs: DataFrame, sample: int = SAMPLE) -> Classifier:
    """The unknown class's examples: of ``sample`` documents, by least hash of the id, the first EXAMPLE characters of the first line without a licence word."""
    lines = docs.filter(F.col("text").isNotNull()).select(F.xxhash64("doc_id").alias("h"), F.try_element_at(F.filter(F.split("text", "\n"), lambda x: (F.length(x) > 40) & ~x.rlike(ANCHOR)), F.lit(1)).alias("line"))
    # Hashes are uniform: a threshold takes about twice the sample, so that tasks don't each send a whole one.
    n = docs.count()
    near = lines.filter((F.col("h").cast("double") / F.lit(2.0**64) + 0.5) <= min(1.0, (2.0 * sample + 64) / max(1, n)))
    rows = near.filter("line is not null").select("h", F.substring("line", 1, EXAMPLE).alias("line")).orderBy("h", "line").limit(sample).collect()
    return train([r["line"] for r in rows])


def notices(docs: DataFrame, classifier: Classifier | None = None) -> DataFrame:
    """(doc_id, paragraph, family, probability, coverage, confirmed): every family that a paragraph is told to have.

    Paragraphs are runs of lines between blank ones.  Each line is judged, and so is the whole run, for notices wrapped
    over lines; anything longer than 40 words in windows of 40, one each 20 words.  Of a paragraph and family the window
    that covers most of a notice counts (then the likelier, then the earlier); ``paragraph`` is the line it begins in, from 0.
    Null and empty texts, and texts without notices, give no rows; repeated rows give theirs each.
    """
    model = classifier or learn(docs)
    known = len(model.families) - 1
    strong = frozenset(w for notice in NOTICES.values() for n in notice for w in tokens(n))

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, windows, owners = [], [], []

            def settle():
                told: dict[tuple, tuple] = {}
                for (doc, run, at), part, family, probability in zip(owners, windows, *model.judge(windows)):
                    if family != known and probability >= CONFIDENT:
                        rank = (model.covered(part, family), float(probability), -at)
                        told[doc, run, family] = max(told.get((doc, run, family), rank), rank)
                for (doc, _, family), (share, probability, at) in told.items():
                    out.append((doc[1], -at, model.families[family], probability, share, share >= COVERED))
                windows.clear()
                owners.clear()

            def put(doc, run: int, words: list[str], lines: list[int]):
                # An n-gram outside the notices' words can only speak for ordinary text.
                if words and len(strong.intersection(words)) >= min(2, len(words)):
                    for k, part in enumerate(_windows(words)):
                        windows.append(part)
                        owners.append((doc, run, lines[min(20 * k, len(lines) - 1)]))

            for row, (doc, text) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1))):
                held: list[tuple[int, list[str]]] = []
                for at, line in enumerate([*(text.as_py() or "").split("\n"), ""]):
                    if line and not line.isspace():
                        held.append((at, tokens(line)))
                        continue
                    for k, words in held:
                        put((row, doc), at, words, [k])
                    if len(held) > 1:
                        put((row, doc), at, [w for _, words in held for w in words], [k for k, words in held for _ in words])
                    held = []
                    if len(windows) >= 4096:
                        settle()
            settle()
            yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*out) if out else [[]] * 6, (pa.int64(), pa.int32(), pa.string(), pa.float64(), pa.float64(), pa.bool_()))], names=["doc_id", "paragraph", "family", "probability", "coverage", "confirmed"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(read, "doc_id long, paragraph int, family string, probability double, coverage double, confirmed boolean")


def _windows(words: list[str], width: int = 40) -> list[list[str]]:
    """A paragraph; a long one as overlapping windows, so that a notice inside it isn't drowned."""
    return [words[at : at + width] for at in range(0, max(1, len(words) - width // 2), width // 2)]
