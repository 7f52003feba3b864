r"""Licence scans by a trained paragraph classifier.

Paragraphs are the lines of a text. A paragraph with one of the `ANCHORS` is scored by a multinomial logistic regression
on its distinct word 1-, 2- and 3-grams (sparse: only grams of the training texts have weights). The classes are licence families and an unknown
class of ordinary sentences, legal and not; the temperature is calibrated on the training texts left out, fold by fold. A family is predicted
if its probability reaches `MIN_PROBABILITY`; otherwise the paragraph is unknown. A predicted family is confirmed by its
templates: of the words of one of them, `MIN_TEMPLATE` must stand in the paragraph, or all of the family's short name.

The model is fitted on the driver from the texts in this module (a few hundred grams); scoring is DataFrame operations
only: candidate paragraphs are exploded into grams, joined with the weights (a table of fixed size, broadcast) and summed up.

Cases: null and empty texts have no paragraphs; paragraphs without an anchor are no licence statements; a null doc_id keeps its rows; repeated
rows give rows each (their paragraphs are told apart by the row's number within equal texts); an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math
import random
import re
from collections import Counter
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

ANCHORS = "licen[cs]e|copyright|copyleft|public domain|spdx|warrant|redistribut|permission is hereby|hereby granted|permission to use|proprietary|attribution|unauthori[sz]ed copying|creative commons|all rights reserved|\\bgpl|\\blgpl|\\bagpl|\\bmit\\b|\\bbsd\\b|\\bapache\\b|\\bmozilla\\b|\\bmpl\\b|\\bcc[ -]by|\\bcc0\\b|\\bisc\\b|unlicense"
#: What every text with an anchor has in it; plain searches for these come before the expression.
ROOTS = ("licen", "copy", "public domain", "spdx", "warrant", "redistribut", "permission", "hereby granted", "proprietary", "attribution", "unauthori", "creative commons", "all rights reserved", "gpl", "mit", "bsd", "apache", "mozilla", "mpl", "cc by", "cc-by", "cc0", "isc")
MIN_PROBABILITY = 0.5
MIN_TEMPLATE = 0.6
UNKNOWN = "unknown"

#: Notices of each family (fixed values, as the licences' publishers word them), and its short names.
TEMPLATES = {
    "MIT": [
        "released under the mit license",
        "licensed under the mit license",
        "spdx license identifier mit",
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files",
        "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    ],
    "Apache-2.0": [
        "licensed under the apache license version 2 0",
        "spdx license identifier apache 2 0",
        "you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0",
        "distributed under the apache license 2 0",
    ],
    "GPL": [
        "this work is licensed under the gnu general public license version 3",
        "licensed under the gnu general public license version 2 or later",
        "spdx license identifier gpl 3 0 or later",
        "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation",
        "you should have received a copy of the gnu general public license along with this program",
    ],
    "LGPL": ["licensed under the gnu lesser general public license version 3", "spdx license identifier lgpl 2 1 or later", "under the terms of the gnu lesser general public license as published by the free software foundation"],
    "AGPL": ["licensed under the gnu affero general public license version 3", "spdx license identifier agpl 3 0 or later", "under the terms of the gnu affero general public license as published by the free software foundation"],
    "BSD": [
        "released under the bsd license",
        "licensed under the 3 clause bsd license",
        "spdx license identifier bsd 3 clause",
        "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    ],
    "MPL-2.0": ["licensed under the mozilla public license version 2 0", "spdx license identifier mpl 2 0", "this source code form is subject to the terms of the mozilla public license v 2 0"],
    "CC-BY-NC": ["licensed under cc by nc 4 0", "this work is licensed under a creative commons attribution noncommercial 4 0 international license", "spdx license identifier cc by nc 4 0", "licensed under cc by nc sa 4 0"],
    "CC-BY-SA": ["licensed under cc by sa 4 0", "this work is licensed under a creative commons attribution sharealike 4 0 international license", "text is available under the creative commons attribution sharealike license"],
    "CC-BY": ["licensed under cc by 4 0", "this work is licensed under a creative commons attribution 4 0 international license", "spdx license identifier cc by 4 0"],
    "Public-Domain": ["this work is released into the public domain", "cc0 1 0 universal public domain dedication", "spdx license identifier cc0 1 0", "this is free and unencumbered software released into the public domain"],
    "ISC": ["released under the isc license", "spdx license identifier isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"],
    "Proprietary": ["copyright all rights reserved", "all rights reserved no part of this work may be reproduced without written permission", "proprietary and confidential unauthorized copying is strictly prohibited"],
}
SHORT_NAMES = {
    "MIT": ["mit license"],
    "Apache-2.0": ["apache license"],
    "GPL": ["gnu general public license", "gpl"],
    "LGPL": ["lesser general public license", "lgpl"],
    "AGPL": ["affero general public license", "agpl"],
    "BSD": ["bsd license"],
    "MPL-2.0": ["mozilla public license"],
    "CC-BY-NC": ["cc by nc", "attribution noncommercial"],
    "CC-BY-SA": ["cc by sa", "attribution sharealike"],
    "CC-BY": ["cc by", "attribution 4 0 international"],
    "Public-Domain": ["public domain", "cc0"],
    "ISC": ["isc license"],
    "Proprietary": ["all rights reserved"],
}
ORDINARY = [
    "he has a driving license and a warrant was out for him",
    "the warranty on the machine ends next year",
    "the copyright debate went on in parliament",
    "you need a license to fish here",
    "the license fee was raised again this year",
    "her poetic license was noted by the critics",
    "the committee discussed the license of the pub",
    "a free copy of the paper is available on request",
    "public transport and the domain of the king",
    "the apache people lived in the south west",
    "researchers at mit released a study",
    "the terms of the agreement were read to us",
    "the software was released under pressure from users",
    "this work is important for the version of events",
    "the general public was not told about the free concert",
    "version 2 of the plan was published by the foundation",
    "redistribution of wealth is a political question",
    "the commons and the creative industries met",
    "he was licensed to practise medicine",
    "no permission was given to enter the building",
]

NAMES = [*TEMPLATES, UNKNOWN]


for _text in (x for own in (*TEMPLATES.values(), *SHORT_NAMES.values()) for x in own):
    if not (re.search(ANCHORS, _text) and any(r in _text for r in ROOTS)):
        raise ValueError(f"no anchor in {_text!r}")


def words(text: str) -> list[str]:
    return re.findall("[a-z0-9]+", text.lower())


def grams(tokens: list[str]) -> set[str]:
    return {" ".join(tokens[i : i + n]) for n in (1, 2, 3) for i in range(len(tokens) - n + 1)}


def training_texts(seed: int = 3) -> list[tuple[str, str]]:
    """Templates and ordinary sentences, each also with words of others around it and with words left out."""
    rng, out = random.Random(seed), []
    filler = [w for s in ORDINARY for w in words(s)]
    for family, texts in [*TEMPLATES.items(), (UNKNOWN, ORDINARY)]:
        for text in texts:
            for _ in range(6):
                tokens = [w for w in words(text) if rng.random() > 0.08]
                before, after = ([rng.choice(filler) for _ in range(rng.choice((0, 0, 3, 8)))] for _ in range(2))
                out.append((" ".join(before + tokens + after), family))
            out.append((text, family))
    for _ in range(120):
        out.append((" ".join(rng.choice(filler) for _ in range(rng.randrange(1, 15))), UNKNOWN))
    return out


class Model:
    """Weights of the grams for each class, and the classes' offsets."""

    def __init__(self, weights: dict[str, list[float]], offsets: list[float]):
        self.weights, self.offsets = weights, offsets

    def logits(self, text: str) -> list[float]:
        out = list(self.offsets)
        for g in grams(words(text)):
            for k, x in enumerate(self.weights.get(g, ())):
                out[k] += x
        return out

    def probabilities(self, text: str) -> list[float]:
        z = self.logits(text)
        e = [math.exp(x - max(z)) for x in z]
        return [x / sum(e) for x in e]


def fit(texts: list[tuple[str, str]], rounds: int = 12, rate: float = 0.3, ridge: float = 1e-3, seed: int = 5) -> Model:
    """Multinomial logistic regression by stochastic gradient descent; a text's grams count one over the root of their number."""
    rng = random.Random(seed)
    seen = Counter(g for t, _ in texts for g in grams(words(t)))
    rows = [(sorted(g for g in grams(words(t)) if seen[g] > 2), NAMES.index(y)) for t, y in texts]
    weights = {g: [0.0] * len(NAMES) for g, n in seen.items() if n > 2}
    offsets = [0.0] * len(NAMES)
    for turn in range(rounds):
        rng.shuffle(rows)
        step = rate / (1 + turn / 4)
        for own, y in rows:
            z = [sum(x) for x in zip(offsets, *(weights[g] for g in own), strict=True)]
            top = max(z)
            e = [math.exp(x - top) for x in z]
            total = sum(e)
            error = [x / total - (k == y) for k, x in enumerate(e)]
            scale = step / math.sqrt(len(own) + 1)
            for k, x in enumerate(error):
                if abs(x) > 1e-4:
                    offsets[k] -= scale * x
                    for g in own:
                        weights[g][k] -= scale * (x + ridge * weights[g][k])
    return Model(weights, offsets)


_MODEL: list[Model] = []


def model() -> Model:
    """The fitted and calibrated model: the temperature with the least loss on left-out folds divides all weights."""
    if not _MODEL:
        texts = training_texts()
        random.Random(9).shuffle(texts)
        held = [(fit([x for i, x in enumerate(texts) if i % 3 != k]), texts[k::3]) for k in range(3)]
        left_out = [(m.logits(t), NAMES.index(y)) for m, own in held for t, y in own]

        def loss(temperature: float) -> float:
            return sum(math.log(sum(math.exp((x - z[y]) / temperature) for x in z)) for z, y in left_out)

        best = min((0.5, 0.7, 0.85, 1.0, 1.2, 1.5, 2.0, 3.0), key=loss)
        full = fit(texts)
        _MODEL.append(Model({g: [round(x / best, 6) for x in w] for g, w in full.weights.items()}, [round(x / best, 6) for x in full.offsets]))
    return _MODEL[0]


def _anchored(name: str):
    lower = F.lower(name)
    return reduce(lambda a, b: a | b, [F.contains(lower, F.lit(r)) for r in ROOTS]) & lower.rlike(ANCHORS)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Paragraphs that a family is predicted for: doc_id, paragraph, family, probability, confirmed, statement."""
    spark, fitted = docs.sparkSession, model()
    weights = spark.createDataFrame([(g, *w) for g, w in sorted(fitted.weights.items())], ["gram", *(f"w{k}" for k in range(len(NAMES)))])
    known = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).where(_anchored("text"))
    # a line is judged once however often it stands in the corpus
    lines = known.select("doc_id", F.posexplode(F.split("text", "\n")).alias("paragraph", "statement")).where(_anchored("statement"))
    distinct = lines.select("statement").distinct().withColumn("tokens", F.regexp_extract_all(F.lower("statement"), F.lit("([a-z0-9]+)"), F.lit(1)))

    def of(n: int):
        size = F.size("tokens") - n
        return F.when(size >= 0, F.transform(F.sequence(F.lit(0), size), lambda i: F.array_join(F.slice("tokens", i + 1, n), " "))).otherwise(F.array().cast("array<string>"))

    summed = (
        distinct.select("statement", F.explode_outer(F.array_distinct(F.concat(of(1), of(2), of(3)))).alias("gram"))
        .join(F.broadcast(weights), "gram", "left")
        .groupBy("statement")
        .agg(*(F.coalesce(F.sum(f"w{k}"), F.lit(0.0)).alias(f"z{k}") for k in range(len(NAMES))))
    )
    z = [F.col(f"z{k}") + F.lit(fitted.offsets[k]) for k in range(len(NAMES))]
    top = F.greatest(*z)
    best = F.array_max(F.array(*(F.struct(F.round(x, 9).alias("z"), F.lit(-k).alias("turn"), F.lit(name).alias("family")) for k, (x, name) in enumerate(zip(z, NAMES, strict=True)))))
    judged = summed.select("statement", best["family"].alias("family"), F.round(1 / sum(F.exp(x - top) for x in z), 6).alias("probability")).where((F.col("family") != UNKNOWN) & (F.col("probability") >= MIN_PROBABILITY))
    tokens = F.regexp_extract_all(F.lower("statement"), F.lit("([a-z0-9]+)"), F.lit(1))
    joined = F.concat(F.lit(" "), F.array_join(tokens, " "), F.lit(" "))
    agrees = F.lit(False)
    for family in TEMPLATES:
        fits = F.lit(False)
        for text in TEMPLATES[family]:
            own = sorted(set(words(text)))
            fits = fits | (F.size(F.array_intersect(tokens, F.array(*map(F.lit, own)))) >= math.ceil(MIN_TEMPLATE * len(own)))
        named = F.lit(False)
        for name in SHORT_NAMES[family]:
            named = named | joined.contains(f" {name} ")
        agrees = agrees | ((F.col("family") == family) & (fits | named))
    judged = judged.withColumn("confirmed", agrees)
    return lines.join(judged, "statement").select("doc_id", "paragraph", "family", "probability", "confirmed", "statement")


def op5_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
