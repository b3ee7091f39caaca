"""Licence scan: paragraphs classified by word n-grams, compared with templates.

A sparse logistic regression on word n-grams of one to three words tells the
licence family of a paragraph or ``unknown``.  It is trained on the driver from
the names, frames and notices below, cut and damaged, against sentences that
use the same words otherwise or name licences that do not exist.  Its features
are the n-grams that hold a licence word; licence words are words of names that the
other sentences do not use, and those that a greedy cover of the remaining
training paragraphs needs, so they are learned as well, and a paragraph without
one has no feature and would come out as unknown.  That makes
the search for them an exact first filter.  Probabilities are calibrated by a
temperature fitted on held-out paragraphs; a family is accepted from ``ACCEPT``
on.  The template comparison then confirms it: the share of word pairs of the
family's most similar template that the paragraph holds, from ``CONFIRM`` on.

Texts are split at line breaks after comment marks are dropped; a break after a
line of ``WRAP`` or more characters that ends no sentence is a wrapped line and
is joined with the next.  Scanning uses DataFrame functions only; weights and
template pairs are small fixed tables, whose size ``_broadcast`` checks.  Equal
paragraphs are classified once.

Null and empty texts have no paragraph and the licence ``none``; a text with
licence words but no accepted paragraph has ``unknown``.  The family with the
most confirmed, then accepted paragraphs wins, ties go to the first name.  Rows
are kept as often as they occur; rows with the same id share their paragraphs.
Extra columns are ignored.
"""

from __future__ import annotations

import json
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.common import cut, table

# Names of public licences and wording of their notices, by family.
NAMES = {
    "agpl": ["gnu affero general public license", "agpl", "gnu agpl", "agpl-3.0", "agpl-3.0-only", "agplv3"],
    "apache-2.0": ["apache license", "apache license version 2.0", "apache 2.0 license", "apache-2.0", "apache software license", "apache license 2.0"],
    "bsd": ["bsd license", "bsd 3-clause license", "3-clause bsd license", "bsd 2-clause license", "bsd-3-clause", "bsd-2-clause", "modified bsd license"],
    "cc-by": ["cc by 4.0", "cc-by-4.0", "creative commons attribution 4.0 international license", "creative commons attribution license"],
    "cc-by-nc": ["cc by-nc 4.0", "cc-by-nc-4.0", "creative commons attribution-noncommercial 4.0 international license", "creative commons attribution noncommercial license"],
    "cc-by-sa": ["cc by-sa 4.0", "cc-by-sa-4.0", "creative commons attribution-sharealike 4.0 international license", "creative commons attribution sharealike license"],
    "cc0": ["cc0 1.0 public domain dedication", "cc0-1.0", "cc0 1.0 universal", "creative commons zero"],
    "gpl": ["gnu general public license", "gnu general public license version 3", "gnu gpl", "gpl", "gpl v3", "gplv2", "gplv3", "gpl-3.0-or-later", "gpl-2.0-only", "gnu gpl v3"],
    "lgpl": ["gnu lesser general public license", "lgpl", "gnu lgpl", "lgpl-2.1", "lgpl-3.0-or-later", "lgplv3"],
    "mit": ["mit license", "mit", "expat license", "mit licence"],
    "mpl": ["mozilla public license", "mpl-2.0", "mozilla public license version 2.0", "mpl 2.0"],
    "unlicense": ["unlicense", "the unlicense"],
}
FRAMES = [
    "licensed under the {}", "licensed under {}", "released under the {}", "released under {}", "this work is licensed under a {}", "this work is licensed under the {}", "this software is distributed under the terms of the {}",
    "license {}", "license the {}", "spdx-license-identifier {}", "the {}", "it is available under the {} see license for details", "this program is free software under the {}", "published under the {} or any later version",
    "see the {} for more details", "you should have received a copy of the {} along with this program", "{} copyright", "copyright by the authors {}", "dual licensed under {}", "terms of the {}",
]
NOTICES = {
    "apache-2.0": [
        "licensed under the apache license version 2.0 the license you may not use this file except in compliance with the license",
        "you may obtain a copy of the license at http www.apache.org licenses license-2.0",
        "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied",
    ],
    "bsd": [
        "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
        "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
        "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    ],
    "cc0": ["to the extent possible under law the author has waived all copyright and related or neighboring rights to this work"],
    "gpl": ["this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"],
    "lgpl": ["this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation"],
    "mit": [
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction",
        "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    ],
    "mpl": ["this source code form is subject to the terms of the mozilla public license v 2.0 if a copy of the mpl was not distributed with this file you can obtain one"],
    "unlicense": ["this is free and unencumbered software released into the public domain", "anyone is free to copy modify publish use compile sell or distribute this software"],
}
#: Sentences that use licence words otherwise; {} stands for invented words.
OTHERWISE = [
    "i renewed my driver's license", "the license plate of the car", "a licensed professional {}", "copyright dispute in court over {}", "permission denied", "the permission of the owner is required", "you need a fishing license to {}",
    "licensed under the {} license", "released under the {}", "this software is distributed under the terms of the {}", "license {}", "the {} license", "spdx-license-identifier {}", "all rights reserved copyright {}", "software for public use {}",
    "a copy of the letter was distributed", "the general public was not admitted", "free of charge for members", "terms of the contract {}", "a warranty of two years", "he studied at mit in {}", "apache helicopters over {}", "mozilla and its browser", "the creative commons movement {}", "public domain images of {}",
    "the conditions of the source were {}", "the attribution of the painting to {}", "license agreement with {}", "see the notes for more details", "version 2.0 of the {}", "das haus mit dem {}", "zusammen mit {}", "sie kam mit einem {}", "version 4.0 international {}",
]


# Common words of four languages.
_COMMON = (
    "the of and to in a is that for it was on are as with his they at be this have from or one had by word but not what all were we when your can said there "
    "use an each which she do how their if will up other about out many then them these so some her would make like him into time has look two more write go "
    "see number no way could people my than first water been call who its now find long down day did get come made may part over new sound take only little work "
    "know place year live me back give der die und den von zu das mit sich des auf für ist im dem nicht ein eine als auch es werden aus er hat dass sie nach "
    "wird bei le de un à être et en avoir que pour dans ce il qui ne sur se pas plus par je avec tout la los el y del las con una su para al lo como más o pero "
    "sus ya este "
)


def templates() -> dict[str, list[str]]:
    """Templates by family: names in the commonest frames, and notices."""
    out = {}
    for family, names in NAMES.items():
        framed = [f.format(n) for n in names for f in ("{}", "license {}", "spdx-license-identifier {}", "licensed under {}", "licensed under the {}", "released under the {}")]
        out[family] = sorted({t for t in framed if " " in t}) + NOTICES.get(family, [])
    return out


UNKNOWN, NONE = "unknown", "none"
ORDERS = (1, 2, 3)
CONFIRM, ACCEPT = 0.6, 0.5
#: A line of so many characters that ends no sentence goes on in the next one.
WRAP = 40
#: Rows that a table sent to all executors may have.
BROADCAST_ROWS = 50_000
SPLIT = "[^\\p{L}\\p{N}.+-]+"
_TRIM = "(^|\\s)[.+-]+|[.+-]+(?=\\s|$)"


def words(text: str) -> list[str]:
    """The word rule in Python, for training and tests; `_words` is the same rule as a column."""
    import regex

    squeezed = regex.sub(SPLIT, " ", text.lower())
    return regex.sub(_TRIM, lambda m: m.group(1) or "", squeezed).split()


def _words(column):
    squeezed = F.regexp_replace(F.regexp_replace(F.lower(column), SPLIT, " "), _TRIM, "$1")
    return F.filter(F.split(squeezed, "\\s+"), lambda w: w != "")


def word_pairs(tokens: list[str]) -> set[str]:
    return {" ".join(tokens[i : i + 2]) for i in range(len(tokens) - 1)}


def grams(tokens: list[str]) -> set[str]:
    return {" ".join(tokens[i : i + n]) for n in ORDERS for i in range(len(tokens) - n + 1)}


def examples(seed: int) -> list[tuple[list[str], str]]:
    """Training paragraphs: framed names and notices, cut, padded and damaged; and other uses of their words."""
    rng = np.random.default_rng(seed)
    foreign = ["".join(rng.choice(list("etaoinshrdlu"), rng.integers(2, 9))) for _ in range(400)]
    common = _COMMON.split()

    def pad(most: int = 12) -> list[str]:
        return list(rng.choice(foreign if rng.random() < 0.5 else common, rng.integers(0, most)))

    out = []
    for family, names in NAMES.items():
        for name in names:
            for frame in FRAMES:
                w = frame.format(name).split()
                out += [(w, family), (pad() + w + pad(), family)]
        for t in NOTICES.get(family, []):
            for _ in range(14):
                w = t.split()
                if len(w) > 12 and rng.random() < 0.5:
                    a = int(rng.integers(0, len(w) - 10))
                    w = w[a : a + int(rng.integers(10, len(w) - a + 1))]
                if rng.random() < 0.3:
                    w.pop(int(rng.integers(len(w))))
                out.append((pad() + w + pad(), family))
    vocabulary = sorted({w for w, _ in out for w in w} - set(foreign) - set(common))
    for _ in range(len(out)):
        r = rng.random()
        if r < 0.6:
            w = str(rng.choice(OTHERWISE)).format(" ".join(rng.choice(foreign, rng.integers(1, 4)))).split()
            out.append((pad() + w + pad(), UNKNOWN))
        else:
            out.append((list(rng.choice(vocabulary, rng.integers(1, 5))) + pad(20) if r < 0.75 else pad(30) + pad(30) + ["the"], UNKNOWN))
    return out


@lru_cache(1)
def licence_words(seed: int = 1) -> frozenset[str]:
    """Words of names that say nothing else, and those that a greedy cover of the other training paragraphs needs; common words aside."""
    rows = [(set(w), y) for w, y in examples(seed)]
    plain = set(_COMMON.split()) | {w for t in OTHERWISE for w in t.split() if len(w) < 4}
    said = " ".join([*(n for x in NAMES.values() for n in x), *FRAMES, *(n for x in NOTICES.values() for n in x)])
    own = set(said.split()) - plain
    have, of = {}, {}
    for w, y in rows:
        for x in w & own:
            have[x] = have.get(x, 0) + 1
            of[x] = of.get(x, 0) + (y != UNKNOWN)
    words = {x for x in have if have[x] >= 8 and of[x] >= 0.9 * have[x] and any(x in n.split() for names in NAMES.values() for n in names)}
    open_ = [w & own for w, y in rows if y != UNKNOWN and words.isdisjoint(w)]
    while open_:
        gain: dict[str, int] = {}
        for w in open_:
            for x in w:
                gain[x] = gain.get(x, 0) + 1
        if not gain:
            break
        # what covers most, and says most about licences
        best = max(sorted(gain), key=lambda x: gain[x] * (of[x] / have[x]) ** 4)
        words.add(best)
        open_ = [w for w in open_ if best not in w]
    return frozenset(words)


def features(tokens: list[str]) -> set[str]:
    """N-grams that hold a licence word."""
    some = licence_words()
    return {g for g in grams(tokens) if not some.isdisjoint(g.split(" "))}


@lru_cache(1)
def model(seed: int = 1) -> tuple[tuple[str, ...], dict[str, list[float]], list[float]]:
    """(classes, weights of each n-gram, intercepts); the temperature is already divided out."""
    classes = (*sorted(NAMES), UNKNOWN)
    rows = [(features(w), y) for w, y in examples(seed)]
    count: dict[str, int] = {}
    for f, _ in rows:
        for g in f:
            count[g] = count.get(g, 0) + 1
    index = {g: i for i, g in enumerate(sorted(g for g, n in count.items() if n > 1))}

    def matrix(rows):
        x = np.zeros((len(rows), len(index)), np.float32)
        for i, (f, _) in enumerate(rows):
            x[i, [index[g] for g in f if g in index]] = 1
        return x, np.array([classes.index(y) for _, y in rows])

    def probs(x, w, b, t=1.0):
        z = (x @ w + b) / t
        z = np.exp(z - z.max(1, keepdims=True))
        return z / z.sum(1, keepdims=True)

    x, y = matrix(rows)
    w, b = np.zeros((len(index), len(classes)), np.float32), np.zeros(len(classes), np.float32)
    target = np.eye(len(classes), dtype=np.float32)[y]
    seen = [np.full_like(v, 1e-12) for v in (w, b)]
    for _ in range(150):
        e = (probs(x, w, b) - target) / len(y)
        for v, g, total in ((w, x.T @ e + np.float32(1e-6) * w, seen[0]), (b, e.sum(0), seen[1])):
            total += g * g  # rare n-grams learn as fast as frequent ones
            v -= np.float32(0.4) * g / np.sqrt(total)
    # a paragraph without features must be unknown, which the first filter relies on
    b[-1] = max(b[-1], b[:-1].max() + 1)
    x, y = matrix([(features(w_), y_) for w_, y_ in examples(seed + 1)])
    losses = {t: -np.log(probs(x, w, b, t)[np.arange(len(y)), y] + 1e-9).mean() for t in np.linspace(0.3, 3.0, 28)}
    t = min(losses, key=losses.get)
    rounded = np.round(w / t, 4)
    return classes, {g: [float(v) for v in rounded[i]] for g, i in index.items() if np.abs(rounded[i]).max() >= 0.05}, [float(v) for v in np.round(b / t, 4)]


def _broadcast(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    if len(rows) > BROADCAST_ROWS:
        raise ValueError(f"a table of {len(rows)} rows is too large for all executors; join it by its key instead")
    names = [c.split()[0] for c in schema.split(", ")]
    packed = F.lit(json.dumps([dict(zip(names, r)) for r in rows]))
    fields = ", ".join(c.replace(" ", ": ", 1) for c in schema.split(", "))
    return F.broadcast(spark.range(1).select(F.inline(F.from_json(packed, f"array<struct<{fields}>>"))))


def classified_paragraphs(paragraphs: DataFrame) -> DataFrame:
    """``paragraphs`` has distinct texts in column par; adds family, probability and confirmed."""
    spark = paragraphs.sparkSession
    classes, weights, intercepts = model()
    table_ = _broadcast(spark, list(weights.items()), "gram string, w array<double>")
    pairs = [(g, family, f"{family}/{k}", len(own)) for family, ts in templates().items() for k, t in enumerate(ts) for own in [word_pairs(t.split())] for g in own]
    likenesses = _broadcast(spark, sorted(pairs), "gram string, t_family string, template string, n int")
    w = F.col("words")

    def run_of(n: int):
        return F.transform(F.sequence(F.lit(1), F.size(w) - n + 1), lambda i: F.array_join(F.slice(w, i, n), " "))

    gram = F.explode(F.array_distinct(F.concat(*[F.when(F.size(w) >= n, r).otherwise(F.array().cast("array<string>")) for n, r in zip(ORDERS, map(run_of, ORDERS))])))
    shingled = paragraphs.select("par", _words(F.col("par")).alias("words")).select("par", gram.alias("gram"))
    scores = shingled.join(table_, "gram").groupBy("par").agg(*[F.sum(F.col("w")[i]).alias(f"s{i}") for i in range(len(classes))])
    z = [F.coalesce(F.col(f"s{i}"), F.lit(0.0)) + b for i, b in enumerate(intercepts)]
    top = F.greatest(*z)
    total = sum((F.exp(x - top) for x in z[1:]), F.exp(z[0] - top))
    best = F.coalesce(*[F.when(x == top, F.lit(c)) for x, c in zip(z, classes)])
    predicted = paragraphs.select("par").join(scores, "par", "left").select("par", best.alias("best"), (F.lit(1.0) / total).alias("probability"))
    held = shingled.join(likenesses, "gram").groupBy("par", "template", "t_family").agg((F.count("*") / F.first("n")).alias("share"))
    alike = held.groupBy("par", "t_family").agg(F.max("share").alias("share"))
    joined = predicted.join(alike.withColumnRenamed("t_family", "best"), ["par", "best"], "left").withColumn("share", F.coalesce("share", F.lit(0.0)))
    accepted = (F.col("best") != UNKNOWN) & (F.col("probability") >= ACCEPT)
    family = F.when(accepted, F.col("best")).otherwise(F.lit(UNKNOWN))
    return joined.select("par", family.alias("family"), F.col("best").alias("predicted"), "probability", "share", (accepted & (F.col("share") >= CONFIRM)).alias("confirmed"))


def paragraphs(text):
    """Paragraphs of a text column: comment marks dropped, wrapped lines joined, split at the other line breaks."""
    lines = F.regexp_replace(F.regexp_replace(text, "\\r\\n?", "\n"), "(?m)^[ \\t]*(?://+|/\\*+|\\*+/?|#+|--+|;+|%+|<!--)[ \\t]?", "")
    joined = F.regexp_replace(lines, f"\\n(?<=[^\\n]{{{WRAP}}}\\n)(?<![.!?:;]\\n)(?=[ \\t]*\\S)", " ")
    return F.transform(F.split(joined, "\\n+"), F.trim)


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, license, n_candidates, n_accepted, n_confirmed, probability, similarity, families`` of every row."""
    anchor = "(?i)(?<![\\p{L}\\p{N}])(?:" + "|".join(w.replace(".", "\\.") for w in sorted(licence_words())) + ")(?![\\p{L}\\p{N}])"
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    found = cut(rows.where(F.col("text").rlike(anchor)).select("id", F.explode(F.filter(paragraphs(F.col("text")), lambda p: p.rlike(anchor))).alias("par")))
    classes = classified_paragraphs(found.select("par").distinct())
    per_family = found.join(classes, "par").groupBy("id", "family").agg(F.count("*").alias("n"), F.count_if("confirmed").alias("c"), F.max("probability").alias("p"), F.max("share").alias("s"))
    sure = F.col("family") != UNKNOWN
    per_doc = per_family.groupBy("id").agg(
        F.sum("n").alias("n_candidates"),
        F.sum(F.when(sure, F.col("n")).otherwise(0)).alias("n_accepted"),
        F.sum(F.when(sure, F.col("c")).otherwise(0)).alias("n_confirmed"),
        F.min(F.when(sure, F.struct((-F.col("c")).alias("c"), (-F.col("n")).alias("n"), "family", "p", "s"))).alias("best"),
        F.array_sort(F.collect_set(F.when(sure, F.col("family")))).alias("families"),
    )
    marked = rows.select("id").alias("d").join(per_doc.alias("f"), F.expr("d.id <=> f.id"), "left")
    license_ = F.when(F.col("f.n_candidates").isNull(), F.lit(NONE)).otherwise(F.coalesce(F.col("best.family"), F.lit(UNKNOWN)))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("long")
    return marked.select("d.id", license_.alias("license"), zero("n_candidates").alias("n_candidates"), zero("n_accepted").alias("n_accepted"), zero("n_confirmed").alias("n_confirmed"), F.round(F.col("best.p"), 6).alias("probability"), F.round(F.col("best.s"), 6).alias("similarity"), F.array_join(F.coalesce("families", F.array().cast("array<string>")), ",").alias("families"))


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")
