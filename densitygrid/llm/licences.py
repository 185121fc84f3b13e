"""Licence scans: a trained paragraph classifier, confirmed by templates.

Paragraphs are the lines of a text, and its blocks of several lines between blank ones, so that a wrapped notice is seen whole. They
are bags of word 1- and 2-grams. A multinomial logistic regression with a penalty that leaves few weights, fitted on the driver
to the templates below (with words dropped and added, and ordinary sentences as the unknown
class), gives each family a score. One temperature calibrates the probabilities: it is fitted to scores that models gave to whole
templates that they had not seen. A paragraph is of a family only if that probability is high enough, and the
predicted family is confirmed if a template of it shares enough of its grams with the paragraph.

Everything that touches the corpus is DataFrame expressions. No word list decides what is scored: every word has a bound on what it can add
to any family's lead over the unknown class, by its own weight and those of the grams that it answers for, and a text or paragraph whose words'
bounds together stay below the lead of the least probability that is reported cannot have a row. All others are scored exactly, by a join with
the table of weights. That table, the bounds and the templates are of fixed size.
"""

from __future__ import annotations

import json
from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import materialise, read

UNKNOWN = "unknown"

# Notices of licence families, as commonly written.
TEMPLATES = {
    "mit": (
        "Released under the MIT License.",
        "Licensed under the MIT license.",
        "This project is distributed under the terms of the MIT License.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction.",
        "SPDX-License-Identifier: MIT",
        "MIT License",
        "Available under the MIT licence.",
        'The software is provided "as is", without warranty of any kind, express or implied, including but not limited to the warranties of merchantability, fitness for a particular purpose and noninfringement.',
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
        'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND.',
    ),
    "apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "This project is released under the Apache 2.0 license.",
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        "SPDX-License-Identifier: Apache-2.0",
        "Available under Apache 2.0.",
        "Released under the Apache License 2.0.",
        "This code is under Apache-2.0.",
        'Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, without warranties or conditions of any kind, either express or implied.',
    ),
    "gpl": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation.",
        "Released under the GPL v3.",
        "You should have received a copy of the GNU General Public License along with this program.",
        "SPDX-License-Identifier: GPL-3.0-or-later",
        "This code is GPLv3.",
        "Distributed under the GPLv2 or later.",
        "Available under the GPL.",
        "This program is distributed in the hope that it will be useful, but without any warranty; see the GNU General Public License for more details.",
        "GPL-2.0-only",
        "GPLv3",
        "GPLv2",
    ),
    "lgpl": (
        "This library is licensed under the GNU Lesser General Public License, version 2.1.",
        "This library is free software; you can redistribute it under the terms of the GNU Lesser General Public License.",
        "Released under the LGPL.",
        "SPDX-License-Identifier: LGPL-2.1-only",
        "This code is LGPLv3.",
        "Distributed under the LGPLv2.1.",
        "LGPL-3.0-or-later",
        "See the GNU Lesser General Public License for more details.",
        "LGPLv3",
        "LGPLv2.1",
    ),
    "agpl": (
        "This program is licensed under the GNU Affero General Public License, version 3.",
        "Released under the AGPL v3.",
        "SPDX-License-Identifier: AGPL-3.0-only",
        "Released under AGPLv3.",
        "This code is AGPLv3.",
        "Available under the AGPL.",
        "AGPL-3.0-or-later",
        "See the GNU Affero General Public License for more details.",
        "AGPLv3",
        "Licensed under AGPLv3.",
    ),
    "bsd": (
        "Licensed under the BSD 3-Clause License.",
        "Released under the BSD license.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.",
        "SPDX-License-Identifier: BSD-3-Clause",
        "BSD-3-Clause",
        "BSD 2-Clause License",
        "Distributed under BSD 3-Clause terms.",
        "Available under the new BSD licence.",
        'This software is provided by the copyright holders and contributors "as is" and any express or implied warranties are disclaimed.',
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ),
    "mpl-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "Licensed under the Mozilla Public License 2.0.",
        "SPDX-License-Identifier: MPL-2.0",
        "MPL-2.0",
        "Released under the MPL 2.0.",
        "Available under the Mozilla Public License.",
        "If a copy of the MPL was not distributed with this file, you can obtain one at https://mozilla.org/MPL/2.0/.",
    ),
    "cc-by": (
        "Licensed under CC BY 4.0.",
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
        "Available under the Creative Commons Attribution license.",
        "CC BY 4.0",
        "CC-BY-4.0",
        "This article is published under a CC BY license.",
        "Distributed under the Creative Commons Attribution 3.0 license.",
    ),
    "cc-by-sa": (
        "Licensed under CC BY-SA 4.0.",
        "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
        "Text is available under the Creative Commons Attribution-ShareAlike License.",
        "CC BY-SA 4.0",
        "CC-BY-SA-3.0",
        "Content is shared under a CC BY-SA license.",
        "Distributed under the Creative Commons Attribution-ShareAlike 3.0 license.",
    ),
    "cc-by-nc": (
        "Licensed under CC BY-NC 4.0.",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
        "Available under the Creative Commons Attribution NonCommercial license.",
        "CC BY-NC 4.0",
        "CC-BY-NC-4.0",
        "Content is shared under a CC BY-NC license.",
        "Distributed under the Creative Commons Attribution-NonCommercial 3.0 license.",
    ),
    "public-domain": (
        "This is free and unencumbered software released into the public domain.",
        "Dedicated to the public domain under CC0 1.0 Universal.",
        "To the extent possible under law, the author has waived all copyright and related rights to this work.",
        "Released into the public domain.",
        "This work is in the public domain.",
        "CC0-1.0",
        "Available under CC0.",
    ),
    "proprietary": (
        "Copyright. All rights reserved.",
        "All rights reserved. No part of this publication may be reproduced without the prior written permission of the publisher.",
        "Proprietary and confidential. Unauthorized copying of this file is strictly prohibited.",
        "All rights reserved.",
        "This document is confidential and proprietary.",
        "Copyright 2020 the publisher. All rights reserved worldwide.",
        "No part of this work may be copied or distributed without permission of the copyright owner.",
    ),
}
ORDINARY = (
    "The driver lost his license after the second offence.",
    "A fishing license can be bought at the town hall.",
    "She has a license to practise medicine in two states.",
    "The city council reviewed the licence fees for taxis.",
    "He asked for permission to leave the room early.",
    "The software was slow and crashed twice during the demonstration.",
    "Public transport in the city is free for students.",
    "The Apache helicopter landed near the river.",
    "They studied at MIT and later moved to the coast.",
    "The copyright dispute between the two bands went to court.",
    "Read the terms of the contract before you sign it.",
    "The work was redistributed among the other members of the team.",
    "The warranty covers parts and labour for two years.",
    "A general meeting of the public library is held every version of the year.",
    "The author thanks everyone who read an early copy of this book.",
    "Please modify the file and send a copy to the office.",
    "The foundation supports free concerts in the park.",
    "Rights and duties of citizens are listed in the law.",
    "All source material was published by the university.",
    "This page describes how the program is used.",
    "It was published in the spring under a new title.",
    "The general opinion of the public is that prices will rise.",
    "You may leave the file on the table if you want.",
    "The program starts at seven and is free of charge.",
    "They walked under the bridge and into the park.",
    "Any person may attend the meeting of the society.",
    "The new version of the song is longer than the first.",
    "The project was released from its contract in March.",
    "Available rooms are listed on the second page.",
    "The names of the contributors appear at the end of the report.",
    "In no event was the plan discussed without the mayor.",
    "He is a professor at a private institute in the north.",
    "All conditions of the sale were met by the buyer.",
    "See the following pages for more details.",
    "The attribution of the painting to the master is in doubt.",
    "A clause in the agreement was added by the union.",
    "Many creative people live in the commons near the lake.",
    "The international commercial fair opens in May.",
    "The foundation of the house is made of stone.",
    "The library was named after its founder.",
)
# Sentences of usual words, in several languages.
PLAIN = (
    "He is no more than an only child, and she was only one of us, than which there is nothing an hour could change.",
    "Er ging mit seiner Schwester in die Stadt und kam mit dem Zug zurück.",
    "Mit der Zeit wurde das Wetter besser als man gedacht hatte.",
    "Die Kinder spielen mit dem Hund im Garten und es ist warm.",
    "Wir haben das Buch von ihm mit großer Freude gelesen.",
    "La maison de ma mère est près de la gare et de la rivière.",
    "Il a perdu une clé et ne peut pas entrer par la porte.",
    "El libro que me dio su padre no está en la mesa de la casa.",
    "Los niños van a la escuela por la mañana con sus amigos.",
    "That is the one that they were in when it was on the way to us.",
    "This is as it was and as it is, and there is no one else in it.",
    "You can do that with any of them if it is not in use at the time.",
    "It is in the way, or it may be for the best that they are of use.",
    "What is the use of this, and who are the people that were with it?",
    "Call 555 0100 or write to the office at 12 Main Street before 4 pm on 3 May 2019.",
    "On page 2 of 3 the number 0 stands for none and 1 for one, 4 is too many.",
    "Please see the file for use in the other parts of the work.",
    "By and by the work of the day was done, by hand and with care.",
    "No part of the road was free of snow, without any sign of spring.",
    "All of it is there, and all copies of it are with the person who has the rest.",
    "Under the table there was a copy of the paper from the day before.",
)
#: What the unknown class is made of.
UNRELATED = (*ORDINARY, *PLAIN)
WORDS = r"[^\p{L}\p{N}]+"


def words_of(text: str) -> list[str]:
    """The Python twin of :func:`word_column`, for fitting."""
    import regex

    return [w for w in regex.split(WORDS, text.lower()) if w]


def word_column(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), WORDS), lambda w: w != "")


def grams_of(words: list[str]) -> set[str]:
    return {*words, *(f"{a} {b}" for a, b in zip(words, words[1:], strict=False))}


def pair_column(words: Column) -> Column:
    return F.zip_with(words, F.slice(words, 2, F.greatest(F.size(words) - 1, F.lit(0))), lambda a, b: F.when(b.isNotNull(), F.concat_ws(" ", a, b)))


def gram_column(words: Column) -> Column:
    return F.array_distinct(F.concat(words, F.filter(pair_column(words), lambda g: g.isNotNull())))


def examples(texts: list[tuple[str, int]], copies: int, seed: int) -> list[tuple[set[str], int]]:
    """Labelled bags of grams: each notice whole, and with words dropped and ordinary words around it."""
    draw = np.random.default_rng(seed)
    spare = [w for s in UNRELATED for w in words_of(s)]
    out = []
    for text, k in texts:
        words = words_of(text)
        out.append((grams_of(words), k))
        for _ in range(copies):
            kept = [w for w in words if draw.random() > 0.12]
            head = list(draw.choice(spare, draw.integers(0, 8)))
            tail = list(draw.choice(spare, draw.integers(0, 8)))
            out.append((grams_of(head + kept + tail), k) if kept else (grams_of(words), k))
    for _ in range(20 * copies):
        out.append((grams_of(list(draw.choice(spare, draw.integers(2, 40)))), len(TEMPLATES)))
    return out


def labelled() -> list[tuple[str, int]]:
    return [(t, k) for k, ts in enumerate([*TEMPLATES.values(), UNRELATED]) for t in ts]


def matrix(rows: list[tuple[set[str], int]], vocabulary: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
    x = np.zeros((len(rows), len(vocabulary)), np.float32)
    for i, (grams, _) in enumerate(rows):
        x[i, [vocabulary[g] for g in sorted(grams) if g in vocabulary]] = 1
    return x, np.array([y for _, y in rows])


def soft(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def fit(rows: list[tuple[set[str], int]], rounds: int = 300, rate: float = 3.0, penalty: float = 5e-5) -> tuple[dict[str, int], np.ndarray, np.ndarray]:
    """Vocabulary, weights and biases, by proximal gradients: weights that do not pay for the penalty are zero. Grams of usual words only are no features."""
    usual = {w for s in PLAIN for w in words_of(s)}
    vocabulary = {g: i for i, g in enumerate(sorted({g for grams, _ in rows for g in grams if not usual.issuperset(g.split(" "))}))}
    x, y = matrix(rows, vocabulary)
    n = len(TEMPLATES) + 1
    aim = np.eye(n, dtype=np.float32)[y]
    share = 1 / np.maximum(1, aim.sum(0))[y] / n  # every family weighs the same
    w, b = np.zeros((len(vocabulary), n), np.float32), np.zeros(n, np.float32)
    for _ in range(rounds):
        err = (soft(x @ w + b) - aim) * share[:, None]
        w -= rate * (x.T @ err)
        w = np.sign(w) * np.maximum(np.abs(w) - rate * penalty, 0)
        b -= rate * err.sum(0)
    return vocabulary, w, b


@cache
def model(copies: int = 8, folds: int = 3, licence_share: float = 0.2) -> tuple[dict[str, list[float]], list[float], float]:
    """Weights by gram, biases, and the temperature. The training set is the templates', whatever the corpus."""
    texts, held = labelled(), []
    for f in range(folds):  # whole templates are left out, so the temperature knows nothing of the notices it is fitted to
        vocabulary, w, b = fit(examples([t for i, t in enumerate(texts) if i % folds != f], 3, f))
        x, y = matrix([(grams_of(words_of(t)), k) for i, (t, k) in enumerate(texts) if i % folds == f], vocabulary)
        held.append((x @ w + b, y))
    z, y = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
    loss = {t: -np.log(np.maximum(soft(z / t)[np.arange(len(y)), y], 1e-9)).mean() for t in np.geomspace(0.1, 4, 40)}
    vocabulary, w, b = fit(examples(texts, copies, 1))
    round6 = lambda a: [round(float(v), 6) for v in a]
    heat = round(float(min(loss, key=loss.get)), 6)
    # families were trained with equal shares; among paragraphs few are licences
    b[-1] += heat * np.log((1 - licence_share) / (licence_share / len(TEMPLATES)))
    return {g: round6(w[i]) for g, i in vocabulary.items() if np.abs(w[i]).max() > 1e-6}, round6(b), heat


def word_bounds(weights: dict[str, list[float]]) -> dict[str, float]:
    """What each word can add to a family's lead over the unknown class. A pair of words is answered for by the one of the two in fewer unrelated sentences, and by no usual one."""
    plain = {w for s in PLAIN for w in words_of(s)}
    usual = {w: (w in plain, sum(w in words_of(s) for s in UNRELATED)) for g in weights for w in g.split(" ")}
    out = dict.fromkeys(usual, 0.0)
    for gram, w in weights.items():
        lead = max(0.0, max(w[:-1]) - w[-1])
        out[min(gram.split(" "), key=lambda x: (usual[x], -len(x), x))] += lead
    return {w: b for w, b in out.items() if b > 0}


def _bound(text: Column, bounds: dict[str, float]) -> Column:
    """The sum of the bounds of a text's different words; those with a bound are found by hashing."""
    known = sorted(bounds)
    own = F.array_intersect(F.split(F.lower(text), WORDS), F.array(*map(F.lit, known)))
    table = F.array(*[F.lit(bounds[w]) for w in known])
    return F.aggregate(own, F.lit(0.0), lambda a, w: a + F.element_at(table, F.array_position(F.array(*map(F.lit, known)), w).cast("int")))


def _table(spark: SparkSession, rows: list[dict], kind: str) -> DataFrame:
    """A small table of fixed size as an expression of the plan."""
    return F.broadcast(spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{kind}>>"))))


def least_lead(bias: list[float], temperature: float, least_reported: float) -> float:
    """The sum of leads below which no family's probability can reach ``least_reported``: p / p_unknown is at least p / (1 - p)."""
    return float(temperature * np.log(least_reported / (1 - least_reported)) + bias[-1] - max(bias[:-1])) - 1e-6


def scan(docs: DataFrame, least_probability: float = 0.5, least_similarity: float = 0.6, least_reported: float = 0.3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``[doc_id, block, line, family, probability, template, similarity, confirmed, text]``, one row for each paragraph that may be a licence.

    ``block`` and ``line`` count from 0; ``line`` is null for a whole block, which is reported only if no line of it is of the same family.
    A paragraph has a row if a family's probability is ``least_reported`` or more;
    ``family`` is ``unknown`` where the unknown class wins or the calibrated probability is below ``least_probability``.
    ``similarity``: the share of a template's word pairs (of its words, if it is one word) in the paragraph, for the best template of the family that
    the classifier ranks first among licences. Null and empty texts have no paragraphs; repeated rows repeat their findings; an empty
    table gives no rows; other columns are not looked at.
    """
    spark = docs.sparkSession
    weights, bias, temperature = model()
    names = [*TEMPLATES, UNKNOWN]
    bounds, least = word_bounds(weights), least_lead(bias, temperature, least_reported)
    possible = lambda text: _bound(text, bounds) >= least
    text = F.col(text_col).cast("string")
    hit = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text")).where(possible(F.col("text")))
    blocks = hit.withColumn("row", F.monotonically_increasing_id()).select("row", "doc_id", F.posexplode(F.split("text", r"\n[ \t\r]*\n")).alias("block", "text"))
    lines = F.split("text", "\n")
    every = F.when(F.size(lines) > 1, F.concat(F.array(F.struct(F.lit(None).cast("int").alias("line"), F.col("text").alias("text"))), F.transform(lines, lambda x, i: F.struct(i.alias("line"), x.alias("text"))))).otherwise(F.array(F.struct(F.lit(0).alias("line"), F.col("text").alias("text"))))
    found = materialise(blocks.select("row", "doc_id", "block", F.inline(every)).where(possible(F.col("text"))), "licence-paragraphs")  # the texts are searched once
    # each distinct paragraph is scored once, however many documents carry it
    distinct = found.groupBy("text").agg(F.count("*").alias("_rows")).select("text", word_column(F.col("text")).alias("words"))
    table = _table(spark, [{"gram": g, "w": w} for g, w in weights.items()], "gram string, w array<double>")
    sums = [F.coalesce(F.sum(F.col("w")[k]), F.lit(0.0)) + b for k, b in enumerate(bias)]
    scored = distinct.select("text", F.explode_outer(gram_column(F.col("words"))).alias("gram")).join(table, "gram", "left").groupBy("text").agg(F.array(*sums).alias("z"))
    heat = F.transform("z", lambda z: F.exp((z - F.array_max("z")) / temperature))
    scored = scored.withColumn("e", heat).withColumn("p", F.transform("e", lambda e: e / F.aggregate("e", F.lit(0.0), lambda a, x: a + x)))
    licence = F.slice("p", 1, len(names) - 1)
    scored = scored.withColumn("best", F.array_position(licence, F.array_max(licence)).cast("int")).select("text", F.element_at(F.array(*map(F.lit, names)), F.col("best")).alias("likely"), F.array_max(licence).alias("probability"), F.element_at("p", -1).alias("p_unknown"))
    scored = scored.where(F.col("probability") >= least_reported)
    notices = [{"likely": n, "template": f"{n}/{k}", "grams": sorted(grams_of(w := words_of(t)) - (set(w) if len(w) > 1 else set()))} for n, ts in TEMPLATES.items() for k, t in enumerate(ts)]
    shared = F.size(F.array_intersect("own", "grams")) / F.size("grams")
    own = distinct.select("text", gram_column(F.col("words")).alias("own"))
    compared = scored.join(own, "text").join(_table(spark, notices, "likely string, template string, grams array<string>"), "likely")
    best = compared.groupBy("text", "likely", "probability", "p_unknown").agg(F.max(F.struct(F.round(shared, 6).alias("similarity"), F.col("template"))).alias("m"))
    sure = (F.col("probability") >= least_probability) & (F.col("probability") > F.col("p_unknown"))
    verdict = best.select("text", F.when(sure, F.col("likely")).otherwise(UNKNOWN).alias("family"), F.round("probability", 6).alias("probability"), "m.template", "m.similarity", (sure & (F.col("m.similarity") >= least_similarity)).alias("confirmed"))
    result = materialise(found.join(verdict, "text"), "licences")
    whole, single = result.where("line is null"), result.where("line is not null")
    alone = whole.join(single.select("row", "block", "family"), ["row", "block", "family"], "left_anti")
    return single.unionByName(alone.select(*single.columns)).select("doc_id", "block", "line", "family", "probability", "template", "similarity", "confirmed", "text")


def op1_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(read(spark, sf_dir, "documents"))
