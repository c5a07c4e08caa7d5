"""Licence scan: a trained paragraph classifier, confirmed against templates.

DataFrame functions only on the way of the documents: paragraphs become word
n-grams, sparse logistic regression is a join with the few n-grams that have
weights and a sum, and the same join counts how much of each template a
paragraph holds. The classifier is fitted on the driver on the templates below,
thinned at random, against lines of a bounded sample of documents (FIT_DOCUMENTS);
its temperature is set on whole templates and lines held back from a first fit, so
that the share of the unknown class is a probability. A paragraph is licensed when its family's probability
reaches CONFIDENT and it holds CONFIRM of one of the family's templates. Every
line is taken as a paragraph, and so is every run of lines between blank ones, so
that wrapped notices are seen whole; a run counts, at its first line, where none
of its lines has its family, and a line that holds only a part of the run's
notice has no other family.

Defined results: null or empty text has no paragraphs; paragraphs without words
count but are unknown; ties go to the first family in name order; repeated rows
give one row each; an empty table gives no rows; a text of any length is read whole;
further columns, clashing names too, are ignored.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from latticegraph.llm.common import sample_by_hash
from latticegraph.llm.pii import _running

#: Notices by family.
TEMPLATES = {
    "Apache-2.0": ["licensed under the apache license version 2.0", "apache license version 2.0 january 2004", "you may not use this file except in compliance with the license you may obtain a copy of the license at", "spdx license identifier apache 2.0"],
    "MIT": ["released under the mit license", "this project is licensed under the terms of the mit license", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "spdx license identifier mit"],
    "GPL": ["this work is licensed under the gnu general public license version 3", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license", "released under the gnu general public license version 2", "spdx license identifier gpl"],
    "LGPL": ["licensed under the gnu lesser general public license", "you can redistribute it and or modify it under the terms of the gnu lesser general public license"],
    "AGPL": ["licensed under the gnu affero general public license", "under the terms of the gnu affero general public license version 3"],
    "BSD": ["redistribution and use in source and binary forms with or without modification are permitted", "released under the bsd 3 clause license", "licensed under the 2 clause bsd license"],
    "MPL": ["this source code form is subject to the terms of the mozilla public license v 2.0", "licensed under the mozilla public license version 2.0"],
    "CC-BY": ["licensed under cc by 4.0", "this work is licensed under a creative commons attribution 4.0 international license"],
    "CC-BY-SA": ["licensed under cc by sa 4.0", "this work is licensed under a creative commons attribution sharealike 4.0 international license"],
    "CC-BY-NC": ["licensed under cc by nc 4.0", "this work is licensed under a creative commons attribution noncommercial 4.0 international license"],
    "CC-BY-ND": ["licensed under cc by nd 4.0", "this work is licensed under a creative commons attribution noderivatives 4.0 international license"],
    "CC0": ["released under cc0 1.0 universal public domain dedication", "to the extent possible under law the author has waived all copyright and related rights"],
    "ISC": ["permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "released under the isc license"],
    "Unlicense": ["this is free and unencumbered software released into the public domain"],
    "Proprietary": ["copyright all rights reserved", "confidential and proprietary unauthorized copying is strictly prohibited"],
}
NEGATIVE = ["the driver license was renewed in version two of the form", "a public house is licensed to sell spirits under the law", "general terms of the public service", "permission was granted by the court", "he was released under the bridge", "free of charge for all visitors", "the source of the river and its forms", "released into the wild", "creative people and common ideas", "the work is under way"]
STOP = frozenset("a an and are as at by for from in is it its may not of on or that the this to was were with you".split())
UNKNOWN = "unknown"
FIT_DOCUMENTS = 200
CONFIDENT, CONFIRM = 0.3, 0.6
TOKENS = r"[a-z0-9]+(?:\.[0-9]+)*"


def ngrams_of(text: str) -> list[str]:
    words = re.findall(TOKENS, text.lower())
    found = [w for w in words if w not in STOP]
    found += [f"{a} {b}" for a, b in zip(words, words[1:], strict=False)]
    return found + [f"{a} {b} {c}" for a, b, c in zip(words, words[1:], words[2:], strict=False)]


def _fit(rows: dict[tuple[tuple[int, ...], int], float], n_grams: int, n_classes: int) -> tuple[np.ndarray, np.ndarray]:
    """Weights and bias by proximal gradient steps on (n-grams, class) rows with counts; every class weighs the same."""
    x, y, many = _matrix(rows, n_grams, n_classes)
    w, b = np.zeros((n_grams, n_classes)), np.zeros(n_classes)
    share = many * (y / np.maximum(many @ y, 1)).sum(1, keepdims=True).T[0] / n_classes
    rate, penalty = 4.0, 2e-4
    for _ in range(300):
        d = (_probabilities(x @ w + b) - y) * share[:, None]
        w -= rate * x.T @ d
        b -= rate * d.sum(0)
        w = np.sign(w) * np.maximum(np.abs(w) - rate * penalty, 0)
    return w, b


def _matrix(rows: dict, n_grams: int, n_classes: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    x = np.zeros((len(rows), n_grams))
    for n, (own, _) in enumerate(rows):
        x[n, list(own)] = 1
    return x, np.eye(n_classes)[[k for _, k in rows]], np.array(list(rows.values()), float)


def _probabilities(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def train(negative: list[str], seed: int = 3) -> dict:
    """Sparse multinomial logistic regression, and a temperature.

    The temperature is set on what a first fit has not seen: of every family with
    several templates one, whole and thinned, and a fifth of the distinct lines of
    the unknown class. The model itself is then fitted on all rows. Lines that hold
    the same n-grams are one row with a count, so any number of lines fits.
    """
    rng = np.random.default_rng(seed)
    classes = [*sorted(TEMPLATES), UNKNOWN]
    unknown = len(classes) - 1
    vocabulary = {g: n for n, g in enumerate(sorted({g for k in TEMPLATES.values() for t in k for g in ngrams_of(t)}))}
    known = lambda text: tuple(sorted({vocabulary[g] for g in ngrams_of(text) if g in vocabulary}))
    seen, unseen, every = ({} for _ in range(3))
    for k, family in enumerate(classes[:-1]):
        own = TEMPLATES[family]
        out = int(rng.integers(len(own))) if len(own) > 1 else -1
        for n, template in enumerate(own):
            words = template.split()
            for thin in range(12):
                row = (known(" ".join(w for w in words if thin == 0 or rng.random() > 0.12)), k)
                for of in (every, unseen if n == out else seen):
                    of[row] = of.get(row, 0) + 1
    for line in sorted({*NEGATIVE, *negative}):
        row = (known(line), unknown)
        for of in (every, unseen if rng.random() < 0.2 else seen):
            of[row] = of.get(row, 0) + (4 if line in NEGATIVE else 1)
    w, b = _fit(seen, len(vocabulary), len(classes))
    x, y, many = _matrix(unseen, len(vocabulary), len(classes))
    z, truth, weigh = x @ w + b, y.argmax(1), many * (y / np.maximum(many @ y, 1)).sum(1)
    loss = {t: -(weigh * np.log(_probabilities(z / t)[np.arange(len(z)), truth] + 1e-12)).sum() for t in np.geomspace(0.2, 5, 33)}
    t = min(loss, key=loss.get)
    w, b = _fit(every, len(vocabulary), len(classes))
    return {"classes": classes, "weights": {g: (w[n] / t).tolist() for g, n in vocabulary.items()}, "bias": (b / t).tolist(), "temperature": float(t)}


def paragraph_grams(text: Column) -> Column:
    words = F.regexp_extract_all(F.lower(text), F.lit(TOKENS), F.lit(0))
    stop = F.array(*[F.lit(w) for w in sorted(STOP)])
    pairs = lambda w: F.transform(w, lambda x, i: F.concat_ws(" ", x, F.get(w, i + 1)))
    threes = lambda w: F.transform(w, lambda x, i: F.concat_ws(" ", x, F.get(w, i + 1), F.get(w, i + 2)))
    every = lambda w: F.array_distinct(F.concat(F.array_except(w, stop), F.slice(pairs(w), 1, F.greatest(F.size(w) - 1, F.lit(0))), F.slice(threes(w), 1, F.greatest(F.size(w) - 2, F.lit(0)))))
    return F.get(F.transform(F.array(words), every), F.lit(0))


def needed_words() -> list[str]:
    """Words without all of which no paragraph can hold CONFIRM of any template: for each template,
    the n-grams free of them are a smaller share. Texts without any need no closer look."""
    templates = [ngrams_of(t) for own in TEMPLATES.values() for t in own]
    spread = {}
    for grams in templates:
        for w in {w for g in grams for w in g.split()} - STOP:
            spread[w] = spread.get(w, 0) + 1
    needed: set[str] = set()
    for grams in map(set, templates):
        while sum(not needed & set(g.split()) for g in grams) >= CONFIRM * len(grams):
            needed.add(min({w for g in grams for w in g.split()} - STOP - needed, key=lambda w: (len(w) < 4, -spread[w], w)))
    return sorted(needed)


def _worth(text: Column) -> Column:
    lowered, worth = F.lower(text), F.lit(False)
    for w in needed_words():
        worth = worth | F.contains(lowered, F.lit(w))
    return worth


def _runs(text: Column) -> Column:
    """array<struct<start, text>>: runs of lines between blank ones, with the number of the first line."""
    parts = F.split(F.regexp_replace(text, r"(?md)^[^\S\n]++$", ""), "\n\n", -1)
    lines = _running(F.transform(parts, lambda x: F.size(F.split(x, "\n", -1)) + 1))
    # one struct, bound once by a one-element transform
    both = F.array(F.struct(parts.alias("parts"), lines.alias("lines")))
    numbered = F.transform(both, lambda s: F.transform(s["parts"], lambda x, i: F.struct(F.when(i > 0, F.get(s["lines"], i - 1)).otherwise(0).alias("start"), x.alias("text"))))
    return F.get(numbered, F.lit(0))


def _units(run: Column) -> Column:
    """array<struct<at, whole, text>>: the lines of a run, and the run as a whole where it has several."""
    of = lambda at, whole, text: F.struct(at.cast("int").alias("at"), F.lit(whole).alias("whole"), text.alias("text"))
    lines = F.transform(F.split(run, "\n", -1), lambda x, i: of(i, False, x))
    first = F.when(F.startswith(run, F.lit("\n")), 1).otherwise(0)
    return F.when(F.size(lines) > first + 1, F.concat(F.array(of(first, True, run)), lines)).otherwise(lines)


def learn(docs: DataFrame) -> dict:
    """A model of the templates against the lines of a bounded sample of ``docs``."""
    sample = sample_by_hash(docs.where(F.octet_length("text") <= 1 << 16).select("doc_id", "text"), "doc_id", FIT_DOCUMENTS).orderBy("doc_id", "text").limit(2 * FIT_DOCUMENTS).collect()
    mark = re.compile(r"licen[sc]e|copyright|spdx|gnu|creative commons|public domain", re.I)
    return train([line for r in sample for line in r.text.split("\n") if line.strip() and not mark.search(line)])


def licensed_paragraphs(docs: DataFrame, model: dict | None = None) -> DataFrame:
    """__key, paragraph (the number from 0 of its first line), family, probability, confirmed; only paragraphs that are licensed."""
    spark = docs.sparkSession
    model = model or learn(docs)
    families = model["classes"]
    templates = [(family, {*ngrams_of(t)}) for family, own in sorted(TEMPLATES.items()) for t in own]
    weights, held = [f"w{n}" for n in range(len(families))], [f"t{n}" for n in range(len(templates))]
    rows = [(gram, *map(float, w), *(int(gram in own) for _, own in templates)) for gram, w in model["weights"].items()]
    table = F.broadcast(spark.createDataFrame(rows, ", ".join(["gram string", *[f"{c} double" for c in weights], *[f"{c} int" for c in held]])))
    text = F.coalesce("text", F.lit(""))
    worth = docs.where(_worth(text)).select(_key(text).alias("__key"), text.alias("__text")).dropDuplicates(["__key"])
    units = worth.select("__key", F.explode(_runs(F.col("__text"))).alias("r")).select("__key", F.col("r.start").alias("run"), F.explode(_units(F.col("r.text"))).alias("u"))
    units = units.where(_worth(F.col("u.text"))).select("__key", "run", (F.col("run") + F.col("u.at")).alias("paragraph"), F.col("u.whole").alias("whole"), F.col("u.text").alias("line"))
    unit = ["__key", "run", "paragraph", "whole"]
    grams = units.select(*unit, F.explode(paragraph_grams(F.col("line"))).alias("gram"))
    per = grams.join(table, "gram").groupBy(*unit).agg(F.collect_set("gram").alias("grams"), *[F.sum(c).alias(c) for c in (*weights, *held)])
    z = F.array(*[F.col(c) + F.lit(b) for c, b in zip(weights, model["bias"], strict=True)])
    scored = per.select(*unit, "grams", *held, z.alias("z")).withColumn("top", F.array_max("z"))
    total = F.aggregate("z", F.lit(0.0), lambda a, v: a + F.exp(v - F.col("top")))
    name = F.element_at(F.array(*[F.lit(f) for f in families]), F.array_position("z", F.col("top")).cast("int"))
    named = scored.select(*unit, "grams", *held, name.alias("family"), (1 / total).alias("probability"))
    known = named.where((F.col("family") != UNKNOWN) & (F.col("probability") >= CONFIDENT))
    shares = [F.when(F.col("family") == family, F.col(c) / float(len(own))).otherwise(0.0) for c, (family, own) in zip(held, templates, strict=True)]
    sure = known.select(*unit, "grams", "family", "probability", F.greatest(*shares).alias("confirmed")).where(F.col("confirmed") >= CONFIRM)
    # a run adds the families that none of its lines has; a line that holds nothing but a part of its run's notice has no other family
    own = F.create_map(*[x for f in sorted(TEMPLATES) for x in (F.lit(f), F.array(*[F.lit(g) for g in sorted({g for t in TEMPLATES[f] for g in ngrams_of(t)})]))])
    sure = sure.withColumn("alone", F.max(~F.col("whole")).over(Window.partitionBy("__key", "run", "family")))
    sure = sure.withColumn("notice", F.max(F.when(F.col("whole"), F.col("family"))).over(Window.partitionBy("__key", "run")))
    beside = F.array_except(F.array_intersect("grams", F.element_at(own, F.col("family"))), F.element_at(own, F.col("notice")))
    stands = F.col("notice").isNull() | (F.col("notice") == F.col("family")) | (F.size(beside) > 0)
    return sure.where(F.when(F.col("whole"), ~F.col("alone")).otherwise(stands)).select("__key", "paragraph", "family", "probability", "confirmed")


def _key(text: Column) -> Column:
    """One per distinct pair of id and text."""
    return F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), F.xxhash64(text).cast("string"), F.length(text).cast("string"))


def scan(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_paragraphs, n_licensed, families (sorted, comma-joined), best_probability, licensed_paragraphs."""
    text = F.coalesce("text", F.lit(""))
    every = docs.select("doc_id", _key(text).alias("__key"), F.size(F.filter(F.split(text, "\n", -1), lambda x: F.length(x) > 0)).cast("long").alias("n_paragraphs"))
    found = licensed_paragraphs(docs).groupBy("__key").agg(F.count_distinct("paragraph").alias("n_licensed"), F.array_join(F.array_sort(F.collect_set("family")), ",").alias("families"), F.round(F.max("probability"), 6).alias("best_probability"), F.array_join(F.transform(F.array_sort(F.collect_set("paragraph")), lambda x: x.cast("string")), ",").alias("licensed_paragraphs"))
    joined = every.join(found, "__key", "left")
    return joined.select("doc_id", "n_paragraphs", F.coalesce("n_licensed", F.lit(0).cast("long")).alias("n_licensed"), F.coalesce("families", F.lit("")).alias("families"), F.coalesce("best_probability", F.lit(0.0)).alias("best_probability"), F.coalesce("licensed_paragraphs", F.lit("")).alias("licensed_paragraphs"))
