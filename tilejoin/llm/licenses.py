"""License scans: a trained classifier of paragraphs, with an unknown class, confirmed by templates.

A paragraph is a line of text.  Its features are word 1-, 2- and 3-grams that occur in the license templates
(sparse: about two thousand).  Multinomial logistic regression tells the license families and "none" apart;
it is trained on random excerpts of the templates (cropped, with words dropped or replaced) against
paragraphs of ordinary text.  Confidence is calibrated by one temperature on excerpts that training did
not see.  A paragraph that is a license but of no sure family becomes "unknown": it has license vocabulary
while the best family stays under the threshold that keeps 99 % of held-out excerpts.  A predicted family
is confirmed when the paragraph's word 3-grams are contained in that family's templates; unconfirmed ones
count as unknown too.

Paragraphs without a telling license word or an n-gram of a template cannot score above "none" and are passed over.

Defined results: null or empty text has no license; repeated lines and repeated rows count each; many families in one text
are listed in order of name; texts are read whole, however long; an empty table gives an empty one.  Columns of the
input pass through; one with the name of a new column needs ``prefix``, else ``scan`` raises.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

#: Phrases of public licenses by family, as license notices use them.
TEMPLATES = {
    "Apache-2.0": """Licensed under the Apache License, Version 2.0. | Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. | You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 | Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. | SPDX-License-Identifier: Apache-2.0 | This project is released under the Apache 2.0 license.""",
    "MIT": """Released under the MIT License. | This project is licensed under the MIT License. | Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software | The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. | SPDX-License-Identifier: MIT""",
    "BSD": """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met | Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. | Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. | Licensed under the BSD 3-Clause License. | SPDX-License-Identifier: BSD-3-Clause | This software is released under the BSD license.""",
    "GPL": """This work is licensed under the GNU General Public License, version 3. | This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. | You should have received a copy of the GNU General Public License along with this program. | Licensed under the GNU GPL v2. | SPDX-License-Identifier: GPL-3.0-or-later""",
    "LGPL": """This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version. | Licensed under the GNU Lesser General Public License, version 3. | SPDX-License-Identifier: LGPL-2.1-only""",
    "AGPL": """This program is licensed under the GNU Affero General Public License, version 3. | under the terms of the GNU Affero General Public License as published by the Free Software Foundation | SPDX-License-Identifier: AGPL-3.0-only""",
    "MPL": """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. | If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/. | Licensed under the Mozilla Public License, version 2.0. | SPDX-License-Identifier: MPL-2.0""",
    "CC-BY": """This work is licensed under a Creative Commons Attribution 4.0 International License. | Licensed under CC BY 4.0. | Content is available under the Creative Commons Attribution License. | SPDX-License-Identifier: CC-BY-4.0""",
    "CC-BY-SA": """This work is licensed under the Creative Commons Attribution-ShareAlike 4.0 International License. | Licensed under CC BY-SA 4.0. | Text is available under the Creative Commons Attribution-ShareAlike License; additional terms may apply. | SPDX-License-Identifier: CC-BY-SA-4.0""",
    "CC-BY-NC": """This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License. | Licensed under CC BY-NC 4.0. | SPDX-License-Identifier: CC-BY-NC-4.0 | Licensed under CC BY-NC-ND 4.0.""",
    "CC0": """To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work. | CC0 1.0 Universal Public Domain Dedication. | SPDX-License-Identifier: CC0-1.0 | Released under CC0 1.0.""",
    "Unlicense": """This is free and unencumbered software released into the public domain. | Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. | SPDX-License-Identifier: Unlicense""",
    "ISC": """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. | Licensed under the ISC License. | SPDX-License-Identifier: ISC""",
    "Proprietary": """All rights reserved. | No part of this publication may be reproduced, distributed, or transmitted in any form or by any means without the prior written permission of the publisher. | This document is proprietary and confidential. | Unauthorized copying of this file, via any medium, is strictly prohibited.""",
}
#: Ordinary sentences, some of which use license words in another sense.
ORDINARY = """She renewed her driver license last week and paid the fee. | The committee published its report on the general public. | You may use the kitchen after six in the evening. | The software was slow, so we sold the old version of it. | He asked for permission to leave the room. | The rights of the people were not discussed in this form. | The following conditions were observed in the binary star system. | Without any warranty the machine was hard to sell. | In the city there is a library with many works of art. | They distribute food and clothes free of charge to any person in need. | The law was changed in 2004 and again in the spring. | It was a matter of attribution and credit among the authors. | The creative work of the commons was shared by all. | A copy of the letter was obtained by the journalist. | Version two of the story is longer than the first. | The fox jumps over the lazy dog and runs into the wood. | Apache helicopters were seen over the valley. | The public domain of the king reached the sea."""
#: Words too common to open a paragraph for the classifier.
COMMON = frozenset("a above all an and any are as at be been but by can can't do each for form free from had has have he her his if in including into is it its last law made may met must name no not of on one or other our out part person she so software that the their them there these they this to under use used using was we were which with without work you your and/or purpose".split())
NONE, UNKNOWN = "none", "unknown"
WORD = re.compile(r"[a-z0-9][a-z0-9.+/-]*")
LINE = re.compile(r"[^\r\n]+")


def words_of(paragraph: str) -> list[str]:
    return [w.rstrip(".-/") for w in WORD.findall(paragraph.lower())]


def grams(words: list[str], sizes=(1, 2, 3)) -> set[str]:
    return {" ".join(words[i : i + n]) for n in sizes for i in range(len(words) - n + 1)}


def pieces(text: str) -> list[list[str]]:
    return [words_of(p) for p in text.split(" | ")]


def excerpts(words: list[str], rng: np.random.Generator, n: int, filler: list[str]) -> list[list[str]]:
    """Random excerpts: a crop of at least five words or all, some words dropped or replaced."""
    out = []
    for _ in range(n):
        size = int(rng.integers(min(5, len(words)), len(words) + 1))
        at = int(rng.integers(0, len(words) - size + 1))
        noise = rng.random(size)
        part = [w if x > 0.08 else filler[int(rng.integers(len(filler)))] for w, x in zip(words[at : at + size], noise) if x > 0.04]
        out.append(part or words[at : at + size])
    return out


class Classifier:
    """Families of licenses, learned from the templates; the same on every executor."""

    def __init__(self, each: int = 14, rounds: int = 200, l2: float = 2e-4, seed: int = 3):
        rng = np.random.default_rng(seed)
        self.classes = [NONE, *TEMPLATES]
        self.template = {k: [grams(p, (1, 2, 3)) for p in pieces(v)] for k, v in TEMPLATES.items()}
        vocabulary = sorted({g for sets in self.template.values() for s in sets for g in s})
        self.index = {g: i for i, g in enumerate(vocabulary)}
        self.gate = {w for w in vocabulary if " " not in w and w not in COMMON and not w.replace(".", "").isdigit() and len(w) > 1}
        ordinary = pieces(ORDINARY)
        filler = sorted({w for p in ordinary for w in p})
        rows, y = [], []
        for k, name in enumerate(self.classes):
            for p in ordinary if name == NONE else pieces(TEMPLATES[name]):
                made = [p, *excerpts(p, rng, each, filler)]
                if name == NONE:  # license words strewn over ordinary text
                    made += [[*q, *(rng.choice(sorted(self.gate), 1))] for q in made[:6]]
                rows += made
                y += [k] * len(made)
        order = rng.permutation(len(rows))
        test, learn = order[: len(rows) // 5], order[len(rows) // 5 :]
        x = np.zeros((len(rows), len(vocabulary) + 1), np.float32)
        for i, r in enumerate(rows):
            x[i, self.features(r)] = 1
            x[i, -1] = 1
            x[i] /= self.norm(r)
        y = np.array(y)
        weight = 1 / np.bincount(y[learn], minlength=len(self.classes))[y[learn]]
        weight /= weight.sum()
        one = np.eye(len(self.classes), dtype=np.float32)[y[learn]]
        w = np.zeros((x.shape[1], len(self.classes)), np.float32)
        v = w.copy()
        for k in range(rounds):
            p = softmax(x[learn] @ v)
            new = v - 20.0 * (x[learn].T @ ((p - one) * weight[:, None]) + l2 * v / 10)
            v, w = new + k / (k + 3) * (new - w), new
        self.weights = w
        held = x[test] @ w
        self.temperature = min((0.05, 0.1, 0.2, 0.35, 0.5, 0.75, 1.0, 1.5, 2.0), key=lambda t: -np.log(softmax(held / t)[np.arange(len(test)), y[test]] + 1e-9).mean())
        sure = softmax(held / self.temperature)
        self.accuracy = float((sure.argmax(1) == y[test]).mean())
        right = (sure.argmax(1) == y[test]) & (y[test] > 0)
        self.threshold = float(np.quantile(sure.max(1)[right], 0.01)) if right.any() else 0.5

    def features(self, words: list[str]) -> list[int]:
        return [self.index[g] for g in grams(words) if g in self.index]

    @staticmethod
    def norm(words: list[str]) -> float:
        """All n-grams count, so a few license words in a long paragraph weigh little."""
        return float(np.sqrt(3 * len(words) + 1))

    def classify(self, words: list[str]) -> tuple[str, float, bool]:
        """Family, its calibrated probability, and whether a template confirms it.

        A prediction that no template confirms counts as unknown if the paragraph has at least two
        telling license words, else as none.
        """
        found = self.features(words)
        if not found:
            return NONE, 1.0, False
        z = (self.weights[found].sum(0) + self.weights[-1]) / self.norm(words)
        p = softmax(z[None, :] / self.temperature)[0]
        k = int(p.argmax())
        if k == 0:
            return NONE, float(p[0]), False
        name = self.classes[k]
        mine = grams(words, (min(3, len(words)),))
        if p[k] >= self.threshold and any(2 * len(mine & t) >= len(mine) or len(mine & t) >= 6 for t in self.template[name]):
            return name, float(p[k]), True
        return (UNKNOWN if len(self.gate.intersection(words)) > 1 else NONE), float(1 - p[0]), False


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


@lru_cache(1)
def classifier() -> Classifier:
    return Classifier()


FOUND = [("n_paragraphs", T.LongType()), ("n_license", T.LongType()), ("n_confirmed", T.LongType()), ("families", T.StringType()), ("score", T.DoubleType())]
SPANS = "array<struct<line:int,family:string,score:double,confirmed:boolean>>"


def inspect(text: str, model: Classifier) -> tuple[int, list[dict]]:
    """Paragraphs in the text, and those that are licenses."""
    low = text.lower()
    paragraphs = LINE.findall(low)
    out = []
    gated = any(w in low for w in _stems(model))
    for i, p in enumerate(paragraphs):
        words = words_of(p)
        # Without a gate word only a template can confirm, which takes a common n-gram of this length.
        if (gated and not model.gate.isdisjoint(words)) or not grams(words, (min(3, len(words)),)).isdisjoint(model.index):
            name, score, confirmed = model.classify(words)
            if name != NONE:
                out.append({"line": i, "family": name, "score": score, "confirmed": confirmed})
    return len(paragraphs), out


@lru_cache(1)
def _stems(model: Classifier) -> tuple[str, ...]:
    """Few strings such that every gate word holds one of them."""
    left, stems = set(model.gate), []
    for n in (4, 3, 2):
        words = sorted(left)
        while words:
            count: dict[str, int] = {}
            for w in words:
                for s in {w[i : i + n] for i in range(len(w) - n + 1)}:
                    count[s] = count.get(s, 0) + 1
            if not count:
                break
            best = max(count, key=lambda s: (count[s], s))
            stems.append(best)
            words = [w for w in words if best not in w]
        left = {w for w in left if not any(s in w for s in stems)}
    return tuple(stems)


def scan(docs: DataFrame, text_col: str = "text", prefix: str = "") -> DataFrame:
    """The columns of ``docs`` but the text, and n_paragraphs, n_license, n_confirmed, families, score, spans."""
    others = [c for c in docs.columns if c != text_col]
    extra = [T.StructField(prefix + n, t) for n, t in FOUND] + [T.StructField(prefix + "spans", T._parse_datatype_string(SPANS))]
    if {f.name for f in extra} & set(others):
        raise ValueError("a column has the name of a new one; give a prefix")
    schema = T.StructType([docs.schema[c] for c in others] + extra)
    span_type = pa.list_(pa.struct([("line", pa.int32()), ("family", pa.string()), ("score", pa.float64()), ("confirmed", pa.bool_())]))

    model = classifier()  # small: it travels with the tasks

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                made = [inspect(t or "", model) for t in part.column(text_col).to_pylist()]
                cols = [
                    pa.array([n for n, _ in made], pa.int64()), pa.array([len(s) for _, s in made], pa.int64()), pa.array([sum(x["confirmed"] for x in s) for _, s in made], pa.int64()),
                    pa.array([",".join(sorted({x["family"] for x in s})) for _, s in made], pa.string()), pa.array([max((x["score"] for x in s), default=0.0) for _, s in made], pa.float64()), pa.array([s for _, s in made], span_type),
                ]
                yield pa.RecordBatch.from_arrays([part.column(c) for c in others] + cols, names=schema.names)

    return docs.mapInArrow(run, schema)


def query(docs: DataFrame) -> DataFrame:
    return scan(docs.select("doc_id", "text")).drop("spans")
