"""Licence families of paragraphs: a trained classifier whose predictions a template comparison confirms.

A paragraph is a block of lines between blank ones, its wrapped lines joined. Windows of several widths slide over all
of its words. Each is a bag of hashed word one-, two- and three-grams, which a multinomial logistic regression
assigns to a licence family or to an unknown class; running sums of the grams' weights make a window cost the
same whatever its width. The model is trained here on worn copies of the templates within other words, on ordinary
paragraphs and on pieces too small to tell a licence, and its temperature is calibrated on other worn copies. A
prediction stands if its probability passes the bound and the window has enough of the word pairs of one of its
family's templates; of overlapping windows the one nearest to a template stands.

Cases: null and empty texts have no paragraphs and no family; a null doc_id is kept; repeated rows
repeat their result; an empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from roamzone.llm.common import arrow_map, id_text

# Statements by which texts name a licence, and paragraphs of the licences, by family.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "MIT": (
        "Released under the MIT License.",
        "This project is licensed under the terms of the MIT license.",
        "SPDX-License-Identifier: MIT",
        "MIT License",
        "Licensing: MIT",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files to deal in the Software without restriction",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    ),
    "ISC": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
        "SPDX-License-Identifier: ISC",
        "ISC License",
        "Licensing: ISC",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "SPDX-License-Identifier: Apache-2.0",
        "Apache License",
        "Licensing: Apache 2.0",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    ),
    "GPL": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
        "SPDX-License-Identifier: GPL-3.0-or-later",
        "GNU General Public License",
        "Distributed under GPLv3.",
        "Under the GPLv3.",
        "Licensing: GPL",
        "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
        "You should have received a copy of the GNU General Public License along with this program.",
    ),
    "LGPL": (
        "This library is licensed under the GNU Lesser General Public License, version 2.1.",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
        "SPDX-License-Identifier: LGPL-2.1-only",
        "GNU Lesser General Public License",
        "Licensing: LGPL",
        "You should have received a copy of the GNU Lesser General Public License along with this library.",
    ),
    "AGPL": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation",
        "SPDX-License-Identifier: AGPL-3.0-only",
        "GNU Affero General Public License",
        "Licensing: AGPL",
    ),
    "BSD": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Licensed under the BSD 3-Clause License.",
        "SPDX-License-Identifier: BSD-3-Clause",
        "BSD License",
        "BSD 3-Clause License",
        "Licensing: BSD",
        "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ),
    "MPL-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
        "SPDX-License-Identifier: MPL-2.0",
        "Mozilla Public License",
        "Licensing: MPL 2.0",
    ),
    "EPL": (
        "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0",
        "SPDX-License-Identifier: EPL-2.0",
        "Eclipse Public License",
    ),
    "BSL-1.0": (
        "Distributed under the Boost Software License, Version 1.0.",
        "SPDX-License-Identifier: BSL-1.0",
        "Boost Software License",
    ),
    "zlib": (
        "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.",
        "SPDX-License-Identifier: Zlib",
        "zlib License",
    ),
    "CC-BY-NC": (
        "Licensed under CC BY-NC 4.0.",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
    ),
    "CC-BY": (
        "Licensed under CC BY 4.0.",
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    ),
    "CC-BY-SA": (
        "Licensed under CC BY-SA 4.0.",
        "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    ),
    "Public domain": (
        "This is free and unencumbered software released into the public domain.",
        "Dedicated to the public domain under the CC0 1.0 Universal license.",
    ),
}
#: Paragraphs that name no licence of these families but share words with such statements.
ORDINARY = (
    "The license plate of the car was found near the public library.",
    "All rights reserved by the owner of the house and the garden.",
    "He asked for permission to use the software at work on version two.",
    "Copyright law differs between countries and changes over time.",
    "Distribution of the goods under the terms of the contract is subject to delay.",
    "A driver needs a licence to work in the general area of public transport.",
    "The apache helicopter and the gnu are not related to any commons.",
    "Proprietary license: use is limited to the licensed company only.",
    "Students at MIT wrote the program, and the foundation published the results.",
    "The warranty covers parts for a particular purpose, without any fee.",
    "Without further notice the software version may change; see the list of conditions below.",
    "Public domain names are sold by registrars under general rules.",
)
UNKNOWN = "unknown"
CLASSES = (*TEMPLATES, UNKNOWN)
#: Lines with such a word that no statement covers count as unknown ones; nothing else rests on it.
TRIGGER = re.compile(r"(?i)licen[sc]e|spdx|permission|redistribut|free software|public domain")
WORD = re.compile(r"[a-z0-9]+(?:\.[0-9]+)*")
BUCKETS = 1 << 14


def words(paragraph: str) -> list[str]:
    return WORD.findall(paragraph.lower())


#: Words of the sliding windows; a paragraph shorter than one is a window of its own.
WIDTHS = (4, 8, 16, 32, 64)
ODD = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)
_hashes: dict[str, int] = {}


def word_hashes(tokens: list[str]) -> np.ndarray:
    """64-bit hashes; a worker process keeps those of the words it has met, up to a bound."""
    import xxhash

    if len(_hashes) > 500_000:
        _hashes.clear()
    for w in tokens:
        if w not in _hashes:
            _hashes[w] = xxhash.xxh64_intdigest(w)
    return np.array([_hashes[w] for w in tokens], np.uint64)


def gram_places(tokens: list[str]) -> list[np.ndarray]:
    """Bucket of each one-, two- and three-gram."""
    h, out = word_hashes(tokens), []
    for n in (1, 2, 3):
        g = np.full(max(0, len(h) - n + 1), n, np.uint64)
        for i in range(n):
            g = (g ^ h[i : i + len(g)]) * np.uint64(ODD[i])
            g ^= g >> np.uint64(29)
        out.append((g % np.uint64(BUCKETS)).astype(np.int64))
    return out


def grams(tokens: list[str]) -> np.ndarray:
    return np.concatenate(gram_places(tokens))


def share_of(template: set, tokens: list[str]) -> float:
    """Share of a template's word pairs that the words have."""
    return len(template.intersection(zip(tokens, tokens[1:], strict=False))) / len(template)


PAIRS = {f: [set(zip(w, w[1:], strict=False)) for w in map(words, t)] for f, t in TEMPLATES.items()}


def worn_copies(seed: int, per_template: int) -> tuple[list[list[str]], list[int]]:
    """Templates with words dropped and surrounded by others, ordinary paragraphs, and pieces of templates of which
    less than two fifths of any template are left."""
    rng = np.random.default_rng(seed)
    common = sorted({w for t in ORDINARY for w in words(t)} | {w for t in TEMPLATES.values() for s in t for w in words(s)})
    noise = lambda n: [str(w) if rng.random() < 0.6 else f"w{rng.integers(5000)}" for w in rng.choice(common, n)]
    samples, classes = [], []
    sources = [(k, t) for k, family in enumerate(TEMPLATES) for t in TEMPLATES[family]] + [(len(TEMPLATES), t) for t in ORDINARY]
    for k, template in sources:
        own = words(template)
        for copy in range(per_template * (1 if k < len(TEMPLATES) else 3)):
            tokens = [w for w in own if copy == 0 or rng.random() > 0.08]
            around = int(rng.integers(1, max(9, len(own))))
            if copy % 3 == 1:
                tokens = [*noise(around), *tokens]
            if copy % 3 == 2:
                tokens = [*tokens, *noise(around)]
            if k == len(TEMPLATES) and copy % 2:
                tokens = [str(w) for w in rng.permutation(tokens)]
            samples.append([str(w) for w in tokens])
            classes.append(k)
            if k < len(TEMPLATES) and copy % 3 == 0 and len(own) > 6:
                begin = int(rng.integers(0, len(own) - 3))
                piece = [*noise(int(rng.integers(0, 6))), *own[begin : begin + int(rng.integers(2, max(3, len(own) // 3)))], *noise(int(rng.integers(0, 6)))]
                if max(share_of(t, piece) for family in PAIRS.values() for t in family) < 0.4:
                    samples.append(piece)
                    classes.append(len(TEMPLATES))
    return samples, classes


class Classifier:
    def __init__(self, weights: np.ndarray, bias: np.ndarray, temperature: float, bound: float, confirm: float):
        self.weights, self.bias, self.temperature, self.bound, self.confirm = weights, bias, temperature, bound, confirm

    def softmax(self, sums: np.ndarray, n_grams: np.ndarray) -> np.ndarray:
        z = (sums / np.sqrt(np.maximum(1, n_grams))[:, None] + self.bias) / self.temperature
        e = np.exp(z - z.max(axis=1, keepdims=True))
        return e / e.sum(axis=1, keepdims=True)

    def probabilities(self, tokens: list[str]) -> np.ndarray:
        g = grams(tokens)
        return self.softmax(self.weights[g].sum(axis=0)[None], np.array([len(g)]))[0]

    def agreement(self, family: str, tokens: list[str]) -> float:
        """Largest share of a template's word pairs that the paragraph has."""
        return max(share_of(t, tokens) for t in PAIRS[family])

    def paragraph(self, text: str) -> tuple[str, float, float]:
        """Family (or unknown), probability, agreement with the family's templates."""
        return self.judge(words(text))

    def judge(self, tokens: list[str]) -> tuple[str, float, float]:
        p = self.probabilities(tokens)
        k = int(p.argmax())
        if CLASSES[k] == UNKNOWN:
            return UNKNOWN, float(p[k]), 0.0
        agreed = self.agreement(CLASSES[k], tokens)
        return (CLASSES[k] if p[k] >= self.bound and agreed >= self.confirm else UNKNOWN), float(p[k]), agreed

    def predictions(self, tokens: list[str]) -> list[tuple[int, int, str, float]]:
        """(begin, end, family, probability) of all windows that aren't unknown."""
        n = len(tokens)
        sums = [np.concatenate([np.zeros((1, len(CLASSES)), np.float32), np.cumsum(self.weights[g], axis=0)]) for g in gram_places(tokens)]
        begins, ends = [], []
        for width in WIDTHS:
            begin = np.arange(0, max(1, n - width + width // 4), max(1, width // 4))
            begins.append(begin)
            ends.append(np.minimum(begin + width, n))
            if width >= n:
                break
        begin, end = np.concatenate(begins), np.concatenate(ends)
        total, held = np.zeros((len(begin), len(CLASSES)), np.float32), np.zeros(len(begin), np.int64)
        for k, s in enumerate(sums):
            until = np.maximum(end - k, begin)
            until, since = np.minimum(until, len(s) - 1), np.minimum(begin, len(s) - 1)
            total += s[until] - s[since]
            held += until - since
        p = self.softmax(total, held)
        best = p.argmax(axis=1)
        own = p[np.arange(len(p)), best]
        at = np.flatnonzero((best < len(CLASSES) - 1) & (own >= self.bound))
        return [(int(begin[i]), int(end[i]), CLASSES[best[i]], float(own[i])) for i in at]

    def statements(self, tokens: list[str]) -> list[tuple[int, int, str, float, float]]:
        """(begin, end, family, probability, agreement) of the predictions that a template confirms and that don't
        overlap, those nearest to a template first, longer before shorter ones."""
        met = set()
        pairs = list(zip(tokens, tokens[1:], strict=False))
        for begin, end, family, p in self.predictions(tokens) if pairs else ():
            for template in PAIRS[family]:
                # a window may cut a template off: words beside it may complete it
                reach = range(max(0, begin - len(template) // 2), min(len(pairs), max(end, begin + len(template)) + len(template) // 2))
                at = [i for i in reach if pairs[i] in template]
                agreed = len({pairs[i] for i in at}) / len(template)
                if agreed >= self.confirm and at[0] < end and at[-1] + 2 > begin:
                    met.add((-agreed, at[0] - at[-1], at[0], family, p))
        found: list[tuple[int, int, str, float, float]] = []
        for minus, length, begin, family, p in sorted(met, key=lambda x: (*x[:3], -x[4], x[3])):
            end = begin - length + 2
            if all(end <= b or e <= begin for b, e, *_ in found):
                found.append((begin, end, family, p, -minus))
        return found


def paragraphs(text: str) -> Iterator[list[str]]:
    """The lines of each block between blank lines."""
    for blank, block in groupby(text.split("\n"), lambda line: not line.strip()):
        if not blank:
            yield list(block)


def train(per_template: int = 16, rounds: int = 120, bound: float = 0.5, confirm: float = 0.6, seed: int = 7) -> Classifier:
    samples, classes = worn_copies(seed, per_template)
    x = [grams(s) for s in samples]
    used, place = np.unique(np.concatenate(x), return_inverse=True)
    dense = np.zeros((len(x), len(used)), np.float32)
    lengths = np.array([len(g) for g in x])
    np.add.at(dense, (np.repeat(np.arange(len(x)), lengths), place), np.repeat(1 / np.sqrt(np.maximum(1, lengths)), lengths))
    y = np.eye(len(CLASSES), dtype=np.float32)[classes]
    local, b = np.zeros((len(used), len(CLASSES)), np.float32), np.zeros(len(CLASSES), np.float32)
    squares = np.full_like(local, 1e-6)
    for _ in range(rounds):
        z = dense @ local + b
        p = np.exp(z - z.max(axis=1, keepdims=True))
        r = (p / p.sum(axis=1, keepdims=True) - y) / len(x)
        g = dense.T @ r + 1e-5 * local
        squares += g * g
        local -= 0.3 * g / np.sqrt(squares)
        b -= 0.3 * r.sum(axis=0)
    w = np.zeros((BUCKETS, len(CLASSES)), np.float32)
    w[used] = local
    model = Classifier(w, b, 1.0, bound, confirm)
    held, truth = worn_copies(seed + 1, 6)  # the temperature that makes held-out worn copies likeliest

    def loss(temperature: float) -> float:
        model.temperature = temperature
        return -sum(np.log(max(1e-12, model.probabilities(s)[c])) for s, c in zip(held, truth, strict=True))

    model.temperature = min((0.5, 0.7, 1.0, 1.4, 2.0, 3.0), key=loss)
    return model


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: its most confirmed family (null if none), all families, how many windows were licence
    statements, how many lines beside them only looked like one, and the best statement's figures."""
    schema = "doc_id long, family string, families array<string>, n_statements long, n_unknown long, probability double, agreement double"

    shipped = docs.sparkSession.sparkContext.broadcast(train())  # 0.7 MB, whatever the input

    def make():
        model = shipped.value

        def one(text: bytes | None) -> tuple:
            found, unknown = [], 0
            for lines in paragraphs(text.decode()) if text else ():
                of_line = list(map(words, lines))
                stand = model.statements([w for line in of_line for w in line])
                found += [(agreed, p, family) for _, _, family, p, agreed in stand]
                at = 0
                for line, own in zip(lines, of_line, strict=True):
                    if TRIGGER.search(line) and all(at + len(own) <= b or e <= at for b, e, *_ in stand):
                        unknown += 1
                    at += len(own)
            best = max(found, default=(None, None, None))
            return best[2], sorted({f for _, _, f in found}), len(found), unknown, best[1], best[0]

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            rows = [one(x) for x in batch.column(1).cast(pa.binary()).to_pylist()]
            kinds = (pa.string(), pa.list_(pa.string()), pa.int64(), pa.int64(), pa.float64(), pa.float64())
            return pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)]], [x.split()[0] for x in schema.split(", ")])

        return step

    return arrow_map(id_text(docs, id_col, text_col), make, schema)
