"""License scan: a trained paragraph classifier with an unknown class, confirmed against templates.

Features are the distinct word unigrams and bigrams of a paragraph.  A sparse
multinomial logistic regression over the license families, ``unknown`` and
``none`` is fitted on the driver: families on the templates below and on their
names in the usual forms of notices, alone and among other sentences; ``unknown``
on the same forms with made-up names; ``none`` on prose that uses the same words
and grants nothing (``prose``) and on a bounded sample of the corpus's own
paragraphs (``max_negatives``).

Calibration uses what the fit has not seen: some forms of notices and a tenth of
the prose are held out, and the temperature makes the model as sure of these, on
average, as it is right.  Families left out altogether, in three more fits, show
what an unseen licence looks like, which sets the probability below which a
licence paragraph is ``unknown``.  A prediction is ``confirmed`` if the paragraph
holds most of a template of the family.

Scanning uses DataFrame functions only.  A paragraph is a line with the lines that
go on with its sentence: a line break after a letter or a comma is a wrap, with
the comment marks that may follow it.  Each paragraph is judged by the model.  A
bound from above on what its n-grams can add, taken in the row for all families
together and then for each, spares the paragraphs that are ``none`` the full scores.  The weights
are broadcast; their number is bounded by the templates, whatever the corpus
holds.  ``CUES`` choose the sampled negatives only.

Defined cases: null and empty texts have no paragraphs and are ``none``; rows that
repeat an id are documents of their own; null ids are kept; an empty table gives
an empty result; other columns are not read.
"""

from __future__ import annotations

import random
import re
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, smallest_hashes, text_of

CUES = r"(?i)licen[cs]|copyright|\(c\)|©|public domain|warrant|redistribut|creative commons|cc[ -]by|cc0|all rights reserved|permission is hereby|spdx|proprietary"
WORDS = r"[a-z]+|[0-9]+"

#: A line break inside a sentence, with the comment mark of the next line.
WRAP = r"(?<![.!?:;\s])[ \t\r]*\n[ \t]*(?:(?://+|#+|\*+|--+)[ \t]*)?(?=\S)"

# fixed values: short public notices of licence families
TEMPLATES = {
    "apache": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND.",
        "SPDX-License-Identifier: Apache-2.0", "Available under the Apache 2.0 licence.", "Available under Apache-2.0",
    ),
    "mit": (
        "Released under the MIT License.", "This project is licensed under the MIT License, see the LICENSE file for details.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction.",
        "SPDX-License-Identifier: MIT", "Released under the terms of the MIT licence.", "MIT licensed.", "Released under the MIT.",
    ),
    "gpl": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 2 of the License, or any later version.",
        "SPDX-License-Identifier: GPL-3.0-or-later", "Licensed under the GPL version 2.", "Released under GPLv2+", "Distributed under the GNU GPL, version 3 or later.", "Licensed under GPLv3.", "under the terms of the GNU General Public License",
    ),
    "lgpl": (
        "This library is licensed under the GNU Lesser General Public License, version 2.1.",
        "This library is free software; you can redistribute it under the terms of the GNU Lesser General Public License.",
        "SPDX-License-Identifier: LGPL-2.1-only", "Licensed under the LGPL version 3.", "Released under LGPLv3+",
    ),
    "agpl": ("Licensed under the GNU Affero General Public License, version 3.", "SPDX-License-Identifier: AGPL-3.0-only", "Licensed under the AGPL version 3.", "Released under AGPLv3."),
    "bsd": (
        "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.",
        "Released under the 3-Clause BSD License.", "SPDX-License-Identifier: BSD-3-Clause", "SPDX-License-Identifier: BSD-2-Clause", "Licensed under the BSD license.",
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ),
    "mpl": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "SPDX-License-Identifier: MPL-2.0", "Licensed under the Mozilla Public License, version 2.0.", "Licensed under MPL 2.0."),
    "epl": ("This program is made available under the terms of the Eclipse Public License 2.0.", "SPDX-License-Identifier: EPL-2.0", "Licensed under the Eclipse Public License, version 1.0.", "Licensed under EPL 2.0."),
    "isc": ("Licensed under the ISC License.", "SPDX-License-Identifier: ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted."),
    "zlib": ("Licensed under the zlib License.", "SPDX-License-Identifier: Zlib", "This software is provided as-is, without any express or implied warranty; in no event will the authors be held liable for any damages arising from its use."),
    "boost": ("Distributed under the Boost Software License, Version 1.0.", "SPDX-License-Identifier: BSL-1.0", "Licensed under the Boost Software License."),
    "gfdl": ("Permission is granted to copy, distribute and/or modify this document under the terms of the GNU Free Documentation License, Version 1.3.", "SPDX-License-Identifier: GFDL-1.3-or-later", "Licensed under the GNU Free Documentation License."),
    "ofl": ("This Font Software is licensed under the SIL Open Font License, Version 1.1.", "SPDX-License-Identifier: OFL-1.1", "Licensed under the Open Font License."),
    "cc-by-nc": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "This work is licensed under CC BY-NC-SA 4.0.", "SPDX-License-Identifier: CC-BY-NC-4.0"),
    "cc-by-nd": ("Licensed under CC BY-ND 4.0.", "This work is licensed under a Creative Commons Attribution-NoDerivatives 4.0 International License.", "SPDX-License-Identifier: CC-BY-ND-4.0"),
    "cc-by-sa": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "Text is available under the Creative Commons Attribution-ShareAlike License.", "SPDX-License-Identifier: CC-BY-SA-4.0"),
    "cc-by": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License.", "SPDX-License-Identifier: CC-BY-4.0"),
    "public-domain": (
        "This work is dedicated to the public domain under CC0 1.0 Universal.", "This is free and unencumbered software released into the public domain.",
        "SPDX-License-Identifier: CC0-1.0", "The author has placed this work in the public domain.", "To the extent possible under law, the author has waived all copyright and related rights to this work.",
    ),
    "proprietary": (
        "Copyright (c) 2020 Example Corp. All rights reserved.", "All rights reserved. No part of this publication may be reproduced without prior written permission of the publisher.",
        "This software is proprietary and confidential; unauthorized copying is strictly prohibited.", "All rights reserved.", "Copyright 2019 by the authors, all rights reserved.",
    ),
}
NONE, UNKNOWN = "none", "unknown"
# fixed values: how the families are called in running text
NAMES = {
    "apache": ("Apache License 2.0", "Apache License, Version 2.0", "Apache 2.0 licence", "Apache-2.0", "Apache License"), "mit": ("MIT License", "MIT licence", "MIT", "MIT/X11 license"),
    "gpl": ("GNU General Public License", "GNU General Public License, version 2", "GNU GPL v3", "GPLv2", "GPL-3.0-only", "GPL", "GPL version 3 or later"), "lgpl": ("GNU Lesser General Public License", "GNU LGPL", "LGPLv3", "LGPL-2.1", "Lesser GPL"),
    "agpl": ("GNU Affero General Public License", "GNU AGPL", "AGPLv3", "AGPL-3.0"), "bsd": ("BSD License", "BSD licence", "3-Clause BSD License", "2-clause BSD license", "BSD-3-Clause", "New BSD License"),
    "mpl": ("Mozilla Public License", "Mozilla Public License 2.0", "MPL 2.0", "MPL-1.1"), "epl": ("Eclipse Public License", "Eclipse Public License 2.0", "EPL 1.0", "EPL-2.0"), "isc": ("ISC License", "ISC licence", "ISC"),
    "zlib": ("zlib License", "zlib/libpng license", "Zlib"), "boost": ("Boost Software License", "Boost Software License 1.0", "BSL-1.0", "Boost License"), "gfdl": ("GNU Free Documentation License", "GFDL", "GFDL-1.3", "Free Documentation License"),
    "ofl": ("SIL Open Font License", "Open Font License", "OFL-1.1"), "cc-by-nc": ("CC BY-NC 4.0", "CC BY-NC-SA 3.0", "Creative Commons Attribution-NonCommercial License", "CC-BY-NC-4.0", "CC BY-NC-ND"),
    "cc-by-nd": ("CC BY-ND 4.0", "Creative Commons Attribution-NoDerivatives License", "CC-BY-ND-3.0"), "cc-by-sa": ("CC BY-SA 4.0", "CC BY-SA 3.0", "Creative Commons Attribution-ShareAlike License", "CC-BY-SA"),
    "cc-by": ("CC BY 4.0", "CC BY 3.0", "CC BY", "Creative Commons Attribution License", "Creative Commons Attribution 4.0 International License", "CC-BY-4.0"),
    "public-domain": ("CC0 1.0 Universal", "CC0", "CC0-1.0", "Unlicense", "public domain dedication"),
}
#: How notices name a licence; the last ones are held out of the fit.
FORMS = (
    "Licensed under the {}.", "Released under the {}.", "Distributed under the terms of the {}.", "This work is licensed under {}.", "SPDX-License-Identifier: {}", "You may use this software under the {}.", "The code is under the {}.",
    "Available under {}.", "made available under the terms of the {}", "{} applies to all files.", "See the {} for details.", "Permission is granted to copy it under the {}, see the file.", "This library is free software under the {}.", "published under the {} unless noted",
    "This project uses the {}.", "Subject to the {}.", "you may obtain a copy of the {} at the address below", "Covered by the {}.", "It may be shared under {}.", "under the terms of the {} as published by", "The server is governed by the {}.",
)
HELD_FORMS = 4
MADE_UP = ("{} License", "{} Public License", "{} Public License, version {}", "{} Community License {}", "{} Shared Source License, revision {}", "{} Open Licence {}.0", "{}-{}.0", "{} Software License, v. {}", "{} General License", "{} licence")
# fixed values: parts of sentences that use the words of notices and grant nothing
SUBJECTS = ("The museum", "Her brother", "A small company", "The committee", "The university", "Every author", "The new minister", "Nobody here", "The old software", "This library", "The program", "A judge", "The publisher", "Our team")
DEEDS = ("lost its licence after", "renewed the license for", "asked for permission to show", "wrote a book about the history of copyright and", "granted the money for", "distributed food without warning during", "offers a warranty for", "redistributed the land after", "holds the rights to", "is free to use", "reserved a table for", "published the source of", "discussed the terms of", "pays a licence fee for", "modified the conditions of", "will be held liable for", "made available a copy of")
THINGS = ("the fight.", "the paintings.", "the engine, in three years.", "the public school.", "poor families in the county.", "fishing in the lake.", "the work of a photographer.", "the election, said the mayor.", "the software industry.", "this file and that file.", "the beach in the public domain.", "the second version of the song.", "a general meeting, without limitation.", "the common good.", "the source of the river.")
PROSE = (
    "She got her driving licence in the spring and a fishing license in the summer.", "The licensing board met on Monday to hear the complaint.", "A warranty covers the engine for three years.", "He wrote a book about the history of copyright in Europe.",
    "Poetic license lets the author change the order of events.", "Her license to practise medicine was renewed last year.", "The warrant was signed by a judge in the county.", "Copyright law is taught in the second year.", "He lost his driving licence last year.",
    "Version 2 of the report is free of errors and is available in the library.", "See the file for details of the terms and conditions of sale.",
)


def prose(n: int, rng: random.Random) -> list[str]:
    """``PROSE`` and sentences put together from the parts."""
    return [*PROSE, *(f"{rng.choice(SUBJECTS)} {rng.choice(DEEDS)} {rng.choice(THINGS)}" for _ in range(n))]


def strange_names(n: int, rng: random.Random) -> list[str]:
    """Names of licences that do not exist."""
    name = lambda: " ".join("".join(rng.choice("bcdfgklmnprstvz") + rng.choice("aeiou") for _ in range(rng.randint(2, 4))).title() for _ in range(rng.randint(1, 2)))
    return [MADE_UP[i % len(MADE_UP)].format(name(), rng.randint(1, 9)) for i in range(n)]


def ngrams(text: str) -> list[str]:
    words = re.findall(WORDS, text.lower())
    return sorted(set(words) | {f"{a} {b}" for a, b in zip(words, words[1:], strict=False)})


def _variants(text: str, rng: random.Random, around: list[str], n: int = 6) -> list[str]:
    """The text, and shortened forms of it that stand among other sentences."""
    words, out = text.split(), [text]
    for _ in range(n):
        drop = max(1, len(words) // 6)
        at = rng.randrange(max(1, len(words) - drop + 1))
        kept = words[:at] + words[at + drop :] if len(words) > 8 and rng.random() < 0.5 else list(words)
        more = [rng.choice(around) for _ in range(rng.choice((0, 0, 1, 1, 2, 8)))]
        before = rng.randint(0, len(more))
        out.append(" ".join([*more[:before], *kept, *more[before:]]))
    return out


def _softmax(z: np.ndarray) -> np.ndarray:
    z = np.exp(z - z.max(axis=1, keepdims=True))
    return z / z.sum(axis=1, keepdims=True)


def _fit(rows: list[tuple[list[str], int]], vocabulary: dict[str, int], classes: int, rounds: int = 150, ridge: float = 2e-5, step: float = 0.05) -> np.ndarray:
    """Weights (features + bias, classes) by gradient descent with a step for each weight (running first and second moments)."""
    x = np.zeros((len(rows), len(vocabulary) + 1), np.float32)
    y = np.zeros((len(rows), classes), np.float32)
    for i, (grams, label) in enumerate(rows):
        x[i, [vocabulary[g] for g in grams if g in vocabulary]] = 1.0
        x[i, -1] = 1.0
        y[i, label] = 1.0
    share = np.sqrt(np.maximum(y.sum(axis=0), 1))
    weight = (y @ (1.0 / share))[:, None]
    weight /= weight.sum()
    w = np.zeros((x.shape[1], classes), np.float32)
    first, second = np.zeros_like(w), np.zeros_like(w)
    for i in range(1, rounds + 1):
        slope = x.T @ (weight * (_softmax(x @ w) - y)) + ridge * w
        first, second = 0.9 * first + 0.1 * slope, 0.999 * second + 0.001 * slope**2
        w -= step * (first / (1 - 0.9**i)) / (np.sqrt(second / (1 - 0.999**i)) + 1e-6)
    return w.astype(np.float64)


@dataclass
class Model:
    families: list[str]  # without none, which has the last place
    weights: dict[str, list[float]]  # by n-gram, a weight for each class
    bias: list[float]
    temperature: float
    least: float  # a licence paragraph of a smaller probability is unknown

    def classify(self, text: str) -> tuple[str, float]:
        """Family and probability of a paragraph, as the scan gives them."""
        z = np.array(self.bias)
        for g in ngrams(text):
            if g in self.weights:
                z = z + self.weights[g]
        p = _softmax(z[None, :] / self.temperature)[0]
        best = int(p[:-1].argmax())
        if p[-1] >= p[best]:
            return NONE, float(p[-1])
        return (self.families[best] if p[best] >= self.least else UNKNOWN), float(p[best])


def paragraphs_of(text: str) -> list[str]:
    """The lines of a text, wrapped ones joined."""
    return re.sub(WRAP, " ", text).split("\n")


def likeness(grams: set[str], template: set[str]) -> float:
    """How much of a template a paragraph holds."""
    return len(grams & template) / max(1, len(template))


def train(negatives: list[str] = (), seed: int = 7) -> Model:
    """Fits and calibrates on the templates, made-up notices, ``prose`` and the negatives given."""
    rng = random.Random(seed)
    families = [*TEMPLATES, UNKNOWN]
    unknown, none = len(TEMPLATES), len(families)
    plain = [*prose(250, rng), *negatives]
    texts: list[tuple[str, int, bool]] = []  # text, class, held out of the fit
    for label, family in enumerate(TEMPLATES):
        texts += [(v, label, False) for t in TEMPLATES[family] for v in _variants(t, rng, plain, 5)]
        for i, form in enumerate(FORMS):
            held = i >= len(FORMS) - HELD_FORMS
            texts += [(v, label, held) for name in NAMES.get(family, ()) for v in _variants(form.format(name), rng, plain, 0 if held or i % 3 else 1)]
    for i, name in enumerate(strange_names(260, rng)):
        form = i % len(FORMS)
        texts += [(v, unknown, form >= len(FORMS) - HELD_FORMS) for v in _variants(FORMS[form].format(name), rng, plain, 1)]
    quiet = [*plain, *(" ".join(rng.choice(plain) for _ in range(rng.randint(2, 12))) for _ in range(200)), *[""] * 40]
    texts += [(t, none, i % 10 == 9) for i, t in enumerate(quiet)]
    rows = [(ngrams(t), y, held) for t, y, held in texts]
    known = {g for t, y, _ in texts if y < unknown for g in ngrams(t)} & ({g for f in TEMPLATES.values() for t in f for g in ngrams(t)} | {g for form in FORMS for f in NAMES.values() for n in f for g in ngrams(form.format(n))})
    vocabulary = {g: i for i, g in enumerate(sorted(known | {g for t in prose(250, random.Random(seed)) for g in ngrams(t)}))}
    w = _fit([(g, y) for g, y, held in rows if not held], vocabulary, none + 1)

    def scores(grams, w):
        return w[[vocabulary[g] for g in grams if g in vocabulary]].sum(axis=0) + w[-1]

    z = np.array([scores(g, w) for g, _, held in rows if held])
    labels = np.array([y for _, y, held in rows if held])
    # whole families left out, in three turns: they show what an unseen licence looks like
    strange = []
    for turn in range(3):
        gone = set(range(turn, unknown, 3))
        part = _fit([(g, y) for g, y, held in rows if y not in gone and not held], vocabulary, none + 1, rounds=60)
        strange += [scores(g, part) for g, y, _ in rows if y in gone]
    # calibrated: as sure, on average, as it is right
    share_right = (z.argmax(axis=1) == labels).mean()
    temperature = min((0.4, 0.5, 0.6, 0.7, 0.85, 1.0, 1.2, 1.4, 1.7, 2.0, 2.8, 4.0), key=lambda t: abs(_softmax(z / t).max(axis=1).mean() - share_right))
    right = _softmax(z / temperature)
    right = np.where(right.argmax(axis=1) == labels, right.max(axis=1), 1.0)  # what is wrong anyway sets no level
    away = _softmax(np.array(strange) / temperature)
    away = np.where(away.argmax(axis=1) < unknown, away[:, :unknown].max(axis=1), 0.0)
    levels = np.arange(0.3, 0.9, 0.02)
    # keep nearly all of the known, then as few of the strange as can be
    least = float(levels[int(np.argmax([(right >= t).mean() * 3 + (away < t).mean() for t in levels]))])
    return Model(families, {g: [float(v) for v in w[i]] for g, i in vocabulary.items()}, [float(v) for v in w[-1]], float(temperature), least)


def paragraph_grams(paragraph: Column) -> Column:
    words = F.regexp_extract_all(F.lower(paragraph), F.lit(WORDS), F.lit(0))

    def grams(w: Column) -> Column:
        most = F.greatest(F.size(w) - 1, F.lit(0))
        return F.array_distinct(F.concat(w, F.zip_with(F.slice(w, 1, most), F.slice(w, 2, most), lambda a, b: F.concat(a, F.lit(" "), b))))

    # in a lambda, the words are taken once and not once for each pair
    return F.element_at(F.transform(F.array(words), grams), 1)


def may_be_licence(paragraph: Column, model: Model) -> Column:
    """False only where the model says ``none``: no family can reach it with the n-grams there are.

    First all families together: what the n-grams add at most for any against
    ``none`` must make up for the bias.  Then each family by its own gains.
    """
    import xxhash

    place = lambda g: xxhash.xxh64_intdigest(g.encode(), 42)  # noqa: E731  as F.xxhash64
    size = 1 << (4 * len(model.weights) + 1).bit_length()
    families = range(len(model.bias) - 1)
    # one table a family, by hash; n-grams that share a place have the largest of their gains
    tables = np.full((len(families), size), -np.inf)
    for g, w in model.weights.items():
        at = place(g) & (size - 1)
        tables[:, at] = np.maximum(tables[:, at], np.array(w[:-1]) - w[-1])
    tables[np.isinf(tables)] = 0.0
    # folded to a literal once, not built for every paragraph
    literal = lambda table: F.split(F.lit(",".join(map(repr, table.tolist()))), ",").cast("array<double>")
    need = [model.bias[-1] - model.bias[f] - 1e-6 for f in families]

    def reaches(places: Column, table: np.ndarray, least: float) -> Column:
        gains = literal(table)
        return F.aggregate(places, F.lit(0.0), lambda s, at: s + F.element_at(gains, at)) >= least

    def judged(places: Column) -> Column:
        some = reaches(places, tables[0], need[0])
        for f in families[1:]:
            some = some | reaches(places, tables[f], need[f])
        return reaches(places, tables.max(axis=0), min(need)) & some

    known = F.filter(paragraph_grams(paragraph), lambda g: g.isin(list(model.weights)))
    places = F.transform(known, lambda g: (F.xxhash64(g).bitwiseAND(F.lit(size - 1)) + 1).cast("int"))
    # in a lambda, the n-grams are looked up once and not for each family
    return F.element_at(F.transform(F.array(places), judged), 1)


LONGEST_NEGATIVE = 1000


def sample_negatives(docs: DataFrame, id_col: str, text_col: str, max_negatives: int) -> list[str]:
    """First lines of 20 to ``LONGEST_NEGATIVE`` characters without a cue word, of the documents of the smallest id hashes."""
    line = F.substring_index(text_of(text_col), "\n", 1)
    rows = docs.select(F.col(id_col).alias("id"), line.alias("line")).where(~F.col("line").rlike(CUES) & F.length("line").between(20, LONGEST_NEGATIVE))
    return [r.line for r in smallest_hashes(rows, "id", max_negatives, docs.count()).collect()]


def scan(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", least_shared: float = 0.6) -> tuple[DataFrame, DataFrame]:
    """Paragraphs ``row, id, place, paragraph, family, probability, shared, confirmed``, and documents ``row, id, n_cued``.

    Paragraphs that cannot be a licence's are left out; ``n_cued`` counts the others.
    """
    spark = docs.sparkSession
    lines = F.filter(F.split(F.regexp_replace(text_of(text_col), WRAP, " "), "\n"), lambda p: may_be_licence(p, model))
    base = docs.select(F.col(id_col).alias("id"), lines.alias("lines")).withColumn("row", F.monotonically_increasing_id())
    base = Scratch(spark, "licenses").keep(base)
    paragraphs = base.select("row", "id", F.posexplode("lines").alias("place", "paragraph"))
    grams = paragraphs.select("row", "place", F.explode_outer(paragraph_grams(F.col("paragraph"))).alias("gram"))
    classes = [*model.families, NONE]
    flat = [(f, j, set(ngrams(t))) for f in model.families for j, t in enumerate(TEMPLATES.get(f, ()))]
    rows = [(g, w, [i for i, (_, _, s) in enumerate(flat) if g in s]) for g, w in model.weights.items()]
    # as many rows as the templates have n-grams
    table = F.broadcast(spark.createDataFrame(rows, "gram string, w array<double>, within array<int>"))
    hits = grams.join(table, "gram", "left")
    sums = [F.sum(F.col("w")[i]).alias(f"z{i}") for i in range(len(classes))]
    shared = [F.sum(F.array_contains("within", i).cast("int")).alias(f"s{i}") for i in range(len(flat))]
    scored = hits.groupBy("row", "place").agg(*sums, *shared)
    z = F.array(*[(F.coalesce(F.round(f"z{i}", 9), F.lit(0.0)) + model.bias[i]) / model.temperature for i in range(len(classes))])
    scored = scored.withColumn("z", z).withColumn("top", F.array_max("z"))
    scored = scored.withColumn("e", F.transform("z", lambda v: F.exp(v - F.col("top")))).withColumn("all", F.aggregate("e", F.lit(0.0), lambda s, v: s + v))
    none = F.col("e")[len(model.families)] / F.col("all")
    ranked = F.slice("e", 1, len(model.families))
    best = F.array_position(ranked, F.array_max(ranked)).cast("int")
    likely = F.array_max(ranked) / F.col("all")
    scored = scored.withColumn("best", best)
    names = F.array(*map(F.lit, model.families))
    family = F.when(none >= likely, NONE).when(likely >= model.least, F.element_at(names, F.col("best"))).otherwise(UNKNOWN)
    probability = F.when(none >= likely, none).otherwise(likely)
    likeness = F.array(*[F.coalesce(F.col(f"s{i}"), F.lit(0)) / max(1, len(s)) for i, (_, _, s) in enumerate(flat)])
    owner = F.array(*[F.lit(model.families.index(f) + 1) for f, _, _ in flat])
    mine = F.array_max(F.zip_with(likeness, owner, lambda v, o: F.when(o == F.col("best"), v).otherwise(0.0)))
    scored = scored.select("row", "place", family.alias("family"), probability.alias("probability"), mine.alias("shared"))
    scored = scored.withColumn("confirmed", ~F.col("family").isin(NONE, UNKNOWN) & (F.col("shared") >= least_shared))
    return paragraphs.join(scored, ["row", "place"]), base.select("row", "id", F.size("lines").cast("long").alias("n_cued"))


def license_report(docs: DataFrame, model: Model | None = None, id_col: str = "doc_id", text_col: str = "text", max_negatives: int = 300) -> DataFrame:
    """One row per document: id, ``families`` (of its licence paragraphs, by name, joined by commas; ``none`` if it has none), ``n_paragraphs``, ``n_confirmed``, ``probability`` (the largest)."""
    model = model or train(sample_negatives(docs, id_col, text_col, max_negatives))
    paragraphs, documents = scan(docs, model, id_col, text_col)
    found = paragraphs.where(F.col("family") != NONE).groupBy("row")
    found = found.agg(F.array_join(F.array_sort(F.collect_set("family")), ",").alias("families"), F.count(F.lit(1)).alias("n_paragraphs"), F.sum(F.col("confirmed").cast("long")).alias("n_confirmed"), F.max("probability").alias("probability"))
    return documents.join(found, "row", "left").select(
        F.col("id").alias(id_col), F.coalesce("families", F.lit(NONE)).alias("families"), F.coalesce("n_paragraphs", F.lit(0)).cast("long").alias("n_paragraphs"),
        F.coalesce("n_confirmed", F.lit(0)).cast("long").alias("n_confirmed"), F.round(F.coalesce("probability", F.lit(0.0)), 6).alias("probability"),
    )
