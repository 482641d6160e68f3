"""Licence scan: a trained paragraph classifier over sparse word n-grams with a calibrated unknown class,
whose predictions a template comparison confirms."""

from __future__ import annotations

import random
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from seqmine.llm.common import slices, table, tidy

UNKNOWN = "unknown"
# Short notices of licence families, as their texts print them.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "MIT": (
        "Released under the MIT License.",
        "Licensed under the MIT License",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
        "SPDX-License-Identifier: MIT",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND",
        "SPDX-License-Identifier: Apache-2.0",
    ),
    "GPL-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version.",
        "SPDX-License-Identifier: GPL-3.0-or-later",
    ),
    "LGPL": (
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
        "Licensed under the GNU Lesser General Public License, version 2.1",
    ),
    "AGPL-3.0": ("Licensed under the GNU Affero General Public License, version 3", "SPDX-License-Identifier: AGPL-3.0"),
    "BSD": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Released under the 3-Clause BSD License",
        "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    ),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "Licensed under the Mozilla Public License 2.0"),
    "CC-BY-NC": (
        "Licensed under CC BY-NC 4.0.",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
    ),
    "CC-BY": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    "CC-BY-SA": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "CC0": ("This work has been dedicated to the public domain under CC0 1.0 Universal.", "To the extent possible under law, the author has waived all copyright and related rights"),
    "ISC": ("Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",),
    "Unlicense": ("This is free and unencumbered software released into the public domain.",),
    "Proprietary": ("All rights reserved.", "Copyright (c) 2020 The Authors. All rights reserved.", "Unauthorized copying of this file, via any medium, is strictly prohibited. Proprietary and confidential."),
}
#: Sentences that use the words of licences without being one: examples of the unknown class.
LOOKALIKES = (
    "He renewed his driving license last week.",
    "The public library will release a general report in version 3 of the plan.",
    "She asked for permission to use the source of the river.",
    "All members have rights and copies of the notice were distributed free of charge.",
    "The software company was founded without restriction on any person.",
    "This work is part of the general public debate.",
    "The author reserved a table, and all rights to complain.",
    "Terms and conditions of the agreement may be published in any medium.",
    "The foundation is free to the public.",
    "Released last year, the film was licensed for all regions.",
    "A common creative international team won the attribution dispute.",
)
# Other wordings of the same families and of sentences that are no notices. The classifier never trains on
# them: its threshold is calibrated here.
HELD_APART: dict[str, tuple[str, ...]] = {
    "MIT": ("This project is distributed under the terms of the MIT license, see LICENSE.", "MIT License. Copyright (c) 2019 the contributors.", "Use of this source code is governed by an MIT-style license"),
    "Apache-2.0": ("This file is licensed to you under the Apache License, Version 2.0 by the contributors.", "Apache License 2.0, see http://www.apache.org/licenses/LICENSE-2.0", "You may obtain a copy of the Apache License at the address below"),
    "GPL-3.0": ("This package is distributed under the terms of the GNU General Public License version 3.", "You should have received a copy of the GNU General Public License along with this program.", "Released under GNU GPL-3.0-or-later, the General Public License."),
    "LGPL": ("You can use this library under the GNU Lesser General Public License, version 2.1 or later.", "See the GNU Lesser General Public License for more details."),
    "AGPL-3.0": ("This server is free software under the GNU Affero General Public License version 3.", "See the GNU Affero General Public License for details."),
    "BSD": ("This code is released under the BSD license, with redistribution in source and binary forms permitted.", "Licensed under the 3-Clause BSD License, see LICENSE file"),
    "MPL-2.0": ("This file is available under the Mozilla Public License, version 2.0.", "If a copy of the MPL was not distributed with this file, see the Mozilla Public License."),
    "CC-BY-NC": ("Content is available under a Creative Commons Attribution-NonCommercial 4.0 license.", "Text under CC BY-NC 4.0 unless noted."),
    "CC-BY": ("Content is available under a Creative Commons Attribution 4.0 International License unless noted.", "Data licensed CC BY 4.0"),
    "CC-BY-SA": ("Text is available under the Creative Commons Attribution-ShareAlike 4.0 International License.", "Images licensed CC BY-SA 4.0"),
    "CC0": ("Dedicated to the public domain under CC0 1.0.", "The author waived all copyright under CC0 1.0 Universal"),
    "ISC": ("Permission to use, copy, modify and distribute this software for any purpose is granted with or without fee.",),
    "Unlicense": ("This is free and unencumbered software in the public domain.",),
    "Proprietary": ("Copyright 2021. All rights reserved worldwide.", "Confidential and proprietary. Unauthorized copying is strictly prohibited."),
}
APART_LOOKALIKES = (
    "The general told the public that version 3 of the plan was free.",
    "Permission was granted to copy the old file in the library.",
    "He lost his license and the right to work.",
    "The source of the notice is the city's public records.",
    "A free copy of the book is included with every purpose-built box.",
    "Rights of way are reserved for walkers in the common.",
    "The foundation released a statement under strict terms and conditions.",
    "Creative people share work with an international team.",
    "The binary star redistributed its mass to other forms.",
    "Software without restriction may be used by any person with a file.",
)
_STOP = frozenset("a an and any are as at be by can following for from in is it its last may of on or provided shall that the this to under use was were will with you".split())
_WORD = re.compile(r"[a-z0-9]+(?:[.\-][a-z0-9]+)*")
#: Share of a template's word pairs a paragraph must hold for the template to confirm its family.
CONFIRM = 0.6


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def grams(words: list[str]) -> set[str]:
    """Words and word pairs that hold at least one content word."""
    out = {w for w in words if w not in _STOP}
    out.update(f"{a} {b}" for a, b in zip(words, words[1:], strict=False) if a not in _STOP or b not in _STOP)
    return out


@dataclass
class LicenceModel:
    families: list[str]
    vocabulary: dict[str, int]
    weights: np.ndarray
    bias: np.ndarray
    threshold: float
    templates: dict[str, list[frozenset[str]]]

    def __post_init__(self):
        self.content = frozenset(w for w in self.vocabulary if " " not in w)

    def probabilities(self, paragraph_grams: set[str]) -> np.ndarray:
        at = [i for g in paragraph_grams if (i := self.vocabulary.get(g)) is not None]
        z = self.bias + self.weights[at].sum(axis=0)
        z = np.exp(z - z.max())
        return z / z.sum()

    def classify(self, paragraph: str) -> tuple[str, float, bool]:
        """(family or unknown, its probability, confirmed by a template). A paragraph without any word of the
        vocabulary has no feature: the bias alone, which is the unknown class."""
        if self.content.isdisjoint(_WORD.findall(paragraph.lower())):
            return UNKNOWN, 1.0, False
        g = grams(words_of(paragraph))
        p = self.probabilities(g)
        k = int(p.argmax())
        if self.families[k] == UNKNOWN or p[k] < self.threshold:
            return UNKNOWN, float(p[self.families.index(UNKNOWN)]), False
        family = self.families[k]
        covered = max(len(t & g) / len(t) for t in self.templates[family])
        return family, float(p[k]), covered >= CONFIRM


def _examples(seed: int, notices: dict[str, tuple[str, ...]], lookalikes: tuple[str, ...]) -> list[tuple[set[str], str]]:
    """Notices and lookalikes with words lost and other words around them; deterministic."""
    rnd = random.Random(seed)
    filler = [w for s in lookalikes for w in words_of(s)]
    syllables = "ta re on ti er an des le mo sch ien ver que los".split()
    invent = lambda: "".join(rnd.choice(syllables) for _ in range(rnd.randint(1, 4)))
    out = []
    for family, texts in [*notices.items(), (UNKNOWN, lookalikes)]:
        for text in texts:
            base = words_of(text)
            for k in range(24):
                drop = 0 if k == 0 or len(base) < 6 else rnd.choice((0, 0.05, 0.15))
                kept = [w for w in base if rnd.random() >= drop]
                around = [invent() if rnd.random() < 0.7 else rnd.choice(filler) for _ in range(rnd.choice((0, 0, 5, 20)))]
                cut = rnd.randint(0, len(around))
                out.append((grams(around[:cut] + kept + around[cut:]), family))
    for _ in range(600):
        out.append((grams([invent() if rnd.random() < 0.5 else rnd.choice(filler) for _ in range(rnd.randint(1, 40))]), UNKNOWN))
    return out


def train(seed: int = 7, rounds: int = 400, rate: float = 2.0, ridge: float = 1e-3) -> LicenceModel:
    """Softmax regression by full-batch gradient steps on the templates; the threshold is the least with 99 % precision
    on the wordings held apart."""
    data, fresh = _examples(seed, TEMPLATES, LOOKALIKES), _examples(seed + 1, HELD_APART, APART_LOOKALIKES)
    families = [*TEMPLATES, UNKNOWN]
    vocabulary = {g: i for i, g in enumerate(sorted({g for texts in TEMPLATES.values() for t in texts for g in grams(words_of(t))}))}
    x, y = np.zeros((len(data), len(vocabulary)), np.float32), np.zeros((len(data), len(families)), np.float32)
    for k, (g, family) in enumerate(data):
        x[k, [i for w in g if (i := vocabulary.get(w)) is not None]] = 1
        y[k, families.index(family)] = 1
    share = y / y.sum(axis=0) / len(families)  # classes weigh the same
    w, b = np.zeros((x.shape[1], y.shape[1]), np.float32), np.zeros(y.shape[1], np.float32)
    for _ in range(rounds):
        z = x @ w + b
        p = np.exp(z - z.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        d = (p - y) * share.sum(axis=1, keepdims=True)
        w -= rate * len(families) * (x.T @ d + ridge * w / len(families))
        b -= rate * len(families) * d.sum(axis=0)
    templates = {f: [frozenset(grams(words_of(t))) for t in texts] for f, texts in TEMPLATES.items()}
    model = LicenceModel(families, vocabulary, w, b, 0.0, templates)
    right = []
    for g, family in fresh:
        p = model.probabilities(g)
        if families[k := int(p.argmax())] != UNKNOWN:
            right.append((float(p[k]), families[k] == family))
    for t in (0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9):
        taken = [ok for p, ok in right if p >= t]
        model.threshold = t
        if taken and sum(taken) / len(taken) >= 0.99:
            break
    return model


def paragraphs(text: str) -> list[list[str]]:
    """Runs of lines that are not blank."""
    out: list[list[str]] = [[]]
    for line in text.split("\n"):
        if line.strip():
            out[-1].append(line)
        elif out[-1]:
            out.append([])
    return out if out[-1] else out[:-1]


def notices(text: str, model: LicenceModel) -> list[tuple[str, float, bool]]:
    """(family, probability, confirmed) of each notice of a whole text.

    A paragraph is judged as a whole and line by line. If a template confirms the whole, but no line of that family by
    itself, the paragraph is one notice, wrapped over its lines; confirmed lines are notices of their own. What no
    template confirms is a suspicion, and is left out where the paragraph has a confirmed notice of that family."""
    found: list[tuple[str, float, bool]] = []
    for lines in paragraphs(text):
        if model.content.isdisjoint(_WORD.findall("\n".join(lines).lower())):
            continue
        here = [c for line in lines if (c := model.classify(line))[0] != UNKNOWN]
        if len(lines) > 1:
            whole = model.classify(" ".join(lines))
            if whole[2] and not any(ok and f == whole[0] for f, _, ok in here):
                here.append(whole)
        sure = {f for f, _, ok in here if ok}
        found += [c for c in here if c[2] or c[0] not in sure]
    return found


SCANNED = "doc_id long, families string, suspected string, n_notices long, n_confirmed long, probability double"


def scan_documents(docs: DataFrame, model: LicenceModel) -> DataFrame:
    """Per row: the licence families that a template confirms and those only suspected (sorted, comma-separated; empty
    if none), the number of notices, how many are confirmed, and the highest probability (0 if none).

    Null text counts as empty; null ids stay null; rows that repeat are scanned alike; other columns are not read; an
    empty table gives no rows. Families that fit equally come in the order of the templates."""

    def run(batches):
        for batch in slices(batches, 1_000):
            rows: list[list] = [[], [], [], [], []]
            for text in batch.column(1).to_pylist():
                found = notices(text or "", model)
                sure = {f for f, _, ok in found if ok}
                values = (",".join(sorted(sure)), ",".join(sorted({f for f, _, _ in found} - sure)), len(found), sum(ok for _, _, ok in found), max((p for _, p, _ in found), default=0.0))
                for col, v in zip(rows, values, strict=True):
                    col.append(v)
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(rows[0], pa.string()), pa.array(rows[1], pa.string()), pa.array(rows[2], pa.int64()), pa.array(rows[3], pa.int64()), pa.array(rows[4], pa.float64())], [f.split()[0] for f in SCANNED.split(", ")])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), SCANNED)


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_documents(table(spark, sf_dir, "documents"), train())
