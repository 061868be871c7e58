"""Licence passages found by a trained classifier, in DataFrame and SQL functions only.

Texts are cut into passages at line and sentence ends. Each distinct passage becomes sparse word 1- to 3-grams, and a
multinomial logistic regression over licence families and an unknown class scores by a join with its weights every
passage that holds at least one gram which speaks more for some family than for unknown; without such a gram a passage
is unknown. The unknown class is calibrated on held-out passages: a
temperature that minimises their log loss, and the least probability a family needs so that at most a small share of
held-out unknown passages gets one. A family counts as confirmed when the passage also shares enough word pairs with a
template of that family.

The classifier is fitted on a bounded set: the templates below with words left out, and as unknown ones passages out of
the DRAWN passages of the corpus of least hash: NEGATIVES that share a word with a template and few word pairs, and the
HARD ones that a first fit without them takes for notices most firmly, though they too share few word pairs.

Defined cases: null and empty texts have no passages (no family, probability 0); passages repeat freely, in a text and
between texts; repeated rows are judged alike, each in a row of its own; an empty table gives no rows; other columns
are ignored.
"""

from __future__ import annotations

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import CountVectorizer
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklens.llm.common import staged, text_digest

UNKNOWN = "unknown"
NEGATIVES, HARD = 400, 400
#: Passages of least hash among which the unknown ones are looked for.
DRAWN = 20_000
SHARED_PAIRS = 0.5
#: Distinct passages with a verdict up to this many are broadcast back to the texts; beyond it the join shuffles.
BROADCAST_PASSAGES = 200_000

#: Notices of each family (public, widely used wording, abridged).
TEMPLATES: dict[str, list[str]] = {
    "apache": [
        "Licensed under the Apache License, Version 2.0",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License",
        "Apache License Version 2.0, January 2004",
        "SPDX-License-Identifier: Apache-2.0",
        "Distributed under the Apache Software License 2.0",
    ],
    "mit": [
        "Released under the MIT License",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
        "This project is licensed under the terms of the MIT license",
        "SPDX-License-Identifier: MIT",
        "Distributed under the MIT License",
    ],
    "gpl": [
        "This work is licensed under the GNU General Public License, version 3",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License",
        "GNU General Public License version 2 or later",
        "SPDX-License-Identifier: GPL-3.0-or-later",
        "You should have received a copy of the GNU General Public License along with this program",
        "Released under GPLv3",
        "Distributed under the GNU GPL v2 or later",
        "Licensed under the GPLv2",
    ],
    "lgpl": [
        "Licensed under the GNU Lesser General Public License, version 2.1",
        "This library is free software; you can redistribute it under the terms of the GNU Lesser General Public License",
        "SPDX-License-Identifier: LGPL-2.1-only",
    ],
    "bsd": [
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Licensed under the BSD 3-Clause License",
        "Released under the BSD 2-Clause license",
        "SPDX-License-Identifier: BSD-3-Clause",
    ],
    "mpl": [
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0",
        "Licensed under the Mozilla Public License 2.0",
        "SPDX-License-Identifier: MPL-2.0",
    ],
    "cc-by": [
        "Licensed under CC BY 4.0",
        "This work is licensed under a Creative Commons Attribution 4.0 International License",
        "Creative Commons Attribution license CC BY 3.0",
    ],
    "cc-by-sa": [
        "Licensed under CC BY-SA 4.0",
        "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License",
        "Text is available under the Creative Commons Attribution-ShareAlike License",
    ],
    "cc-by-nc": [
        "Licensed under CC BY-NC 4.0",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License",
        "Licensed under CC BY-NC-SA 4.0",
    ],
    "public-domain": [
        "This work has been dedicated to the public domain under CC0 1.0",
        "CC0 1.0 Universal Public Domain Dedication",
        "This is free and unencumbered software released into the public domain",
    ],
    "proprietary": [
        "Copyright. All rights reserved",
        "All rights reserved. No part of this publication may be reproduced without permission of the publisher",
        "Unauthorized copying of this file, via any medium, is strictly prohibited; proprietary and confidential; all rights reserved",
    ],
}
#: Passages that hold words of notices and name no licence.
DECOYS = [
    "a driving license is needed to rent a car", "the licensed electrician came in the morning", "the bar lost its license last year", "copyright law is taught in the second term",
    "the warranty of the machine ends in two years", "an arrest warrant was issued", "permission is needed to enter the hall", "the park is in the public domain of the city and open to all",
    "the fishing licence costs ten pounds", "the redistribution of wealth was debated", "her license plate was stolen", "the copyright office moved to a new building",
    "the film was released under a new title", "the album was released under their own label", "leaflets were distributed under the doors",
]


def normal(text: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}]+", " "))


def passages(text: Column) -> Column:
    """Pieces of a text at line ends and after sentence ends, trimmed."""
    return F.split(text, r"\n+|(?<=[.!?;])[ \t\r]+(?=\p{Lu})")


def grams(words: Column, n: int) -> Column:
    """The word n-grams of an array of words, joined by a space. No lambda holds the array itself: the optimizer may put
    its whole expression in its place, in filters that it infers below joins and explodes, and would have it worked out
    again for each gram."""
    whole = words
    for k in range(1, n):
        places = F.size(words) - k
        whole = F.zip_with(F.slice(whole, 1, places), F.slice(words, k + 1, places), lambda a, b: F.concat(a, F.lit(" "), b))
    return F.when(F.size(words) >= n, whole).otherwise(F.array().cast("array<string>"))


def words_of(passage: Column) -> Column:
    return F.filter(F.split(normal(passage), " "), lambda w: w != "")


def features(df: DataFrame, passage: str = "passage") -> DataFrame:
    words = df.withColumn("_words", words_of(F.col(passage)))
    pairs = words.withColumn("pairs", F.array_distinct(grams(F.col("_words"), 2)))
    return pairs.withColumn("grams", F.array_distinct(F.concat("_words", "pairs", grams(F.col("_words"), 3)))).drop("_words")


def template_pairs(spark: SparkSession) -> DataFrame:
    """family, templates: the word pairs of each template."""
    pairs = features(spark.createDataFrame([(f, t) for f, texts in TEMPLATES.items() for t in texts], "family string, passage string"))
    return pairs.groupBy("family").agg(F.collect_list("pairs").alias("templates"))


def shared_pairs() -> Column:
    """Largest share of word pairs that `pairs` has in common with one of `templates`."""
    return F.array_max(F.transform("templates", lambda t: F.size(F.array_intersect("pairs", t)) / F.greatest(F.least(F.size(t), F.size("pairs")), F.lit(1))))


def training_rows(spark: SparkSession, docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """family, passage, part (0 fits, 1 calibrates); and the passages drawn from the corpus (_h, passage)."""
    rows = [(family, text) for family, texts in TEMPLATES.items() for text in texts] + [(UNKNOWN, d) for d in DECOYS]
    known = spark.createDataFrame(rows, "family string, text string").withColumn("words", F.split("text", " "))
    # Each variant leaves out words that a hash picks; the first keeps all.
    varied = known.select("family", "words", F.explode(F.sequence(F.lit(0), F.lit(11))).alias("k"))
    left = F.filter("words", lambda w, i: (F.col("k") == 0) | (F.pmod(F.xxhash64(w, i, "k"), F.lit(8)) != 0))
    varied = varied.select("family", F.array_join(left, " ").alias("passage"), F.when(F.col("k") % 3 == 2, 1).otherwise(0).alias("part"))
    drawn = docs.select(F.explode(passages(F.coalesce(F.col("text"), F.lit("")))).alias("passage")).where(F.length("passage").between(20, 400))
    drawn = drawn.select(F.xxhash64("passage").alias("_h"), "passage").orderBy("_h", "passage").limit(DRAWN).dropDuplicates(["passage"])
    held = spark.createDataFrame([(t,) for texts in TEMPLATES.values() for t in texts], "passage string").union(spark.createDataFrame([(d,) for d in DECOYS], "passage string"))
    words = features(held).select(F.explode_outer("grams").alias("g")).agg(F.collect_set("g").alias("known"))
    drawn = staged(drawn, "drawn")
    near = staged(features(drawn), "drawn_features").crossJoin(F.broadcast(words)).crossJoin(F.broadcast(template_pairs(spark).agg(F.flatten(F.collect_list("templates")).alias("templates"))))
    others = near.where(F.arrays_overlap("grams", "known") & (shared_pairs() < SHARED_PAIRS / 2)).orderBy("_h", "passage").limit(NEGATIVES)
    plain = others.select(F.lit(UNKNOWN).alias("family"), "passage", (F.pmod(F.xxhash64("passage"), F.lit(3)) == 0).cast("int").alias("part"))
    return varied.union(plain).coalesce(1), drawn


def hard_rows(spark: SparkSession, drawn: DataFrame, weights: DataFrame, intercepts: list[tuple[str, float]]) -> DataFrame:
    """As training rows: the drawn passages that the first model takes for a notice most firmly, though they share few word
    pairs with any template (such as prose in which a notice's word is an everyday one)."""
    made = features(drawn).withColumn("pid", F.col("_h"))
    scored = gram_sums(made, "pid", weights).where("speaks").select("pid", best_family(intercepts, 1.0)["p"].alias("p"))
    pairs = template_pairs(spark).agg(F.flatten(F.collect_list("templates")).alias("templates"))
    taken = scored.join(made, "pid").crossJoin(F.broadcast(pairs)).where(shared_pairs() < SHARED_PAIRS / 2).orderBy(F.desc("p"), "pid").limit(HARD)
    return taken.select(F.lit(UNKNOWN).alias("family"), "passage", (F.pmod(F.xxhash64("passage"), F.lit(3)) == 0).cast("int").alias("part"))


def fit(spark: SparkSession, docs: DataFrame) -> tuple[DataFrame, list[tuple[str, float]], DataFrame]:
    """weights(gram, z_i of each class, speaks), the classes' intercepts and the training rows: fitted once, and again with the
    passages added that the first model is wrong about."""
    plain, drawn = training_rows(spark, docs)
    plain = staged(plain, "plain")
    weights, intercepts, _ = _fit(spark, plain)
    every = plain.unionByName(staged(hard_rows(spark, drawn, weights, intercepts), "hard")).coalesce(1)
    return _fit(spark, every)


def _fit(spark: SparkSession, rows: DataFrame) -> tuple[DataFrame, list[tuple[str, float]], DataFrame]:
    rows = features(rows).cache()
    families = sorted([*TEMPLATES, UNKNOWN])
    number = F.element_at(F.create_map(*[x for i, f in enumerate(families) for x in (F.lit(f), F.lit(float(i)))]), F.col("family"))
    counter = CountVectorizer(inputCol="grams", outputCol="features", binary=True, minDF=2, vocabSize=20_000).fit(rows)
    fitted = LogisticRegression(family="multinomial", regParam=1e-3, maxIter=60).fit(counter.transform(rows.where("part = 0")).withColumn("label", number))
    matrix = fitted.coefficientMatrix.toArray()
    none = families.index(UNKNOWN)
    kept = [(g, w) for g, w in zip(counter.vocabulary, matrix.T.tolist(), strict=True) if max(map(abs, w)) > 1e-6]
    weights = [(g, *w, max(w[:none] + w[none + 1 :]) > w[none]) for g, w in kept]
    intercepts = list(zip(families, map(float, fitted.interceptVector), strict=True))
    classes = ", ".join(f"z_{i} double" for i in range(len(families)))
    table = staged(spark.createDataFrame(weights, f"gram string, {classes}, speaks boolean").coalesce(1), "weights")
    return table, intercepts, rows


def gram_sums(df: DataFrame, key: str, weights: DataFrame) -> DataFrame:
    """key, z_i of each class, speaks (a gram weighs more for some family than for unknown) for rows with any gram of the model."""
    classes = [c for c in weights.columns if c.startswith("z_")]
    # An inner explode would have the optimizer filter by the size of the grams first, and work them out again for it.
    hit = df.select(key, F.explode_outer("grams").alias("gram")).join(F.broadcast(weights), "gram")
    return hit.groupBy(key).agg(*[F.sum(z).alias(z) for z in classes], F.max("speaks").alias("speaks"))


def speaks(passage: Column, weights: DataFrame) -> Column:
    """Whether the passage holds a gram that speaks for a family: a condition on the row alone, so that no other passage is
    shuffled. Its list is part of the model, of at most 20,000 grams. The words are bound by a transform over one element,
    which works them out once."""
    listed = [r.gram for r in weights.where("speaks").select("gram").collect()]
    by_size = [[g for g in listed if g.count(" ") == n - 1] for n in (1, 2, 3)]
    if not listed:
        return F.lit(False)

    def any_of(have: Column, n: int) -> Column:
        return F.exists(have, lambda g: g.isin(by_size[n - 1])) if by_size[n - 1] else F.lit(False)

    def longer(words: Column, pairs: Column) -> Column:
        threes = F.zip_with(F.slice(pairs, 1, F.size(words) - 2), F.slice(words, 3, F.size(words) - 2), lambda a, b: F.concat(a, F.lit(" "), b))
        return any_of(pairs, 2) | (F.when(F.size(words) >= 3, any_of(threes, 3)).otherwise(False) if by_size[2] else F.lit(False))

    def bound(value: Column, use) -> Column:
        return F.transform(F.array(value), use)[0]

    return F.coalesce(bound(words_of(passage), lambda w: any_of(w, 1) | bound(grams(w, 2), lambda p: longer(w, p))), F.lit(False))


def logits(intercepts: list[tuple[str, float]]) -> list[Column]:
    return [F.coalesce(F.col(f"z_{i}"), F.lit(0.0)) + F.lit(b) for i, (_, b) in enumerate(intercepts)]


def share(z: Column, intercepts: list[tuple[str, float]], temperature: float | Column) -> Column:
    """Probability of the class with logit z. Plain columns, as a lambda over classes would work the others out for each."""
    t = temperature if isinstance(temperature, Column) else F.lit(temperature)
    every = logits(intercepts)
    top = F.greatest(*every)
    return F.exp((z - top) / t) / sum((F.exp((x - top) / t) for x in every), F.lit(0.0))


def best_family(intercepts: list[tuple[str, float]], temperature: float) -> Column:
    """struct(p, family) of the likeliest class beside unknown."""
    named = [F.struct(z.alias("z"), F.lit(f).alias("family")) for z, (f, _) in zip(logits(intercepts), intercepts, strict=True) if f != UNKNOWN]
    best = F.greatest(*named)
    return F.struct(share(best["z"], intercepts, temperature).alias("p"), best["family"].alias("family"))


def calibrate(rows: DataFrame, weights: DataFrame, intercepts: list[tuple[str, float]], false_share: float = 0.005) -> tuple[float, float]:
    """Temperature and least family probability, from the held-out rows."""
    held = rows.where("part = 1").withColumn("id", F.monotonically_increasing_id()).cache()
    z = held.select("id", "family").join(gram_sums(held, "id", weights), "id", "left").cache()
    own = F.coalesce(*[F.when(F.col("family") == f, x) for x, (f, _) in zip(logits(intercepts), intercepts, strict=True)])
    temps = [0.5, 0.7, 1.0, 1.5, 2.0, 3.0, 5.0]
    tried = z.crossJoin(F.broadcast(held.sparkSession.createDataFrame([(t,) for t in temps], "t double")))
    loss = F.avg(-F.log(F.greatest(share(own, intercepts, F.col("t")), F.lit(1e-12))))
    temperature = tried.groupBy("t").agg(loss.alias("loss")).orderBy("loss", "t").first()[0]
    top = best_family(intercepts, temperature)["p"]
    least = z.where(F.col("family") == UNKNOWN).agg(F.percentile(top, F.lit(1 - false_share))).first()[0]
    z.unpersist()
    held.unpersist()
    return float(temperature), max(0.5, float(least or 0.5))


def scan(docs: DataFrame) -> DataFrame:
    """documents(doc_id, text) -> doc_id, n_candidates, family, probability, confirmed, families (of confirmed passages)."""
    spark = docs.sparkSession
    weights, intercepts, rows = fit(spark, docs)
    temperature, least = calibrate(rows, weights, intercepts)
    rows.unpersist()
    # The digest comes before the explode, which would else work it out for each passage.
    texts = docs.select(F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("key", text_digest())
    texts = texts.select("key", F.explode_outer(passages(F.col("text"))).alias("passage")).where(speaks(F.col("passage"), weights))
    texts = staged(texts, "passages").withColumn("pid", F.unhex(F.md5("passage")))
    distinct = texts.select("pid", "passage").dropDuplicates(["pid"])
    sums = gram_sums(features(distinct), "pid", weights)
    likely = staged(sums.select("pid", best_family(intercepts, temperature).alias("best")).where(F.col("best.p") >= least).select("pid", "best.p", "best.family"), "likely")
    marked = F.broadcast(likely) if likely.count() <= BROADCAST_PASSAGES else likely
    named = features(texts.select("pid", "passage").join(marked, "pid").dropDuplicates(["pid"])).join(F.broadcast(template_pairs(spark)), "family")
    common = shared_pairs()
    judged = staged(named.select("pid", "family", "p", (common >= SHARED_PAIRS).alias("confirmed")), "judged")
    if judged.count() <= BROADCAST_PASSAGES:
        judged = F.broadcast(judged)
    # Texts that are copies of each other have equal passages, so verdicts go by text. Repeats of a passage in a text count.
    keys = docs.select(F.col("doc_id").cast("long"), text_digest().alias("key"))
    copies = keys.groupBy("key").agg(F.count("*").alias("copies"))
    of_text = texts.select("key", "pid").join(judged, "pid", "left").groupBy("key").agg(
        F.count("*").alias("n_candidates"),
        F.max_by(F.struct("family", F.col("p").alias("probability"), "confirmed"), F.when(F.col("p").isNotNull(), F.struct("confirmed", "p", "family"))).alias("top"),
        F.array_join(F.sort_array(F.collect_set(F.when(F.col("confirmed"), F.col("family")))), ",").alias("families"),
    )
    of_text = of_text.join(copies, "key").withColumn("n_candidates", F.expr("n_candidates div copies"))
    out = keys.join(of_text, "key", "left").withColumn("n_candidates", F.coalesce("n_candidates", F.lit(0).cast("long")))
    return out.select("doc_id", "n_candidates", F.col("top.family").alias("family"), F.round(F.coalesce("top.probability", F.lit(0.0)), 6).alias("probability"), F.coalesce("top.confirmed", F.lit(False)).alias("confirmed"), F.coalesce("families", F.lit("")).alias("families"))
