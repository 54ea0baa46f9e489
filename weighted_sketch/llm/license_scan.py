"""License scans with DataFrame functions only: diagonal voting on word k-grams.

All rolling k-grams of a document's words are hashed and joined with the positions of the same k-grams in license
templates. A hit at document word i and template word j votes for the diagonal i - j. Diagonals a few words apart
are merged, since inserted or lost words shift the rest of a passage. Hits are held against the words themselves, so hashes
that agree by chance never count. A merged group is a span of the document, accepted if its hits cover enough of the
template's distinct places and the span is not much longer than the template. A bitmap of the templates' hashes keeps almost all other
k-grams out of the join.

The templates are a fixed, small table, which is broadcast after a check of its size; more templates than that are joined
by a shuffle on the hash. Votes are counted on distinct template positions, so repeated passages and repeated rows
add nothing, and what is grouped for one document is bounded by the templates, not by the document.

Edge cases: null, empty and wordless texts have zero words, null places, empty labels and a score of 0; rows
that repeat id and text get the same result each; documents shorter than k words can only have base phrases.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

K = 3
NEAR = 2
#: Share of a template's words that an accepted passage covers: of long ones, and of those below SHORT words.
COVERAGE = 0.6
SHORT, SHORT_COVERAGE = 12, 0.9
#: Words of a span for each word of its template, at most.
STRETCH = 1.5
#: Templates of at most this many k-grams in all are broadcast.
BROADCAST_GRAMS = 100_000
BITS = 1 << 16
#: Separators of words in lower-cased text.
SEPARATOR = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"

#: Fixed base phrases and their labels.
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

#: Fixed wordings of common license notices.
TEMPLATES = {
    "mit": [
        "Released under the MIT License.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so",
    ],
    "apache": [
        "Licensed under the Apache License, Version 2.0.",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    ],
    "gpl": [
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or at your option any later version.",
    ],
    "cc-by-nc": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "cc-by": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "bsd": ["Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"],
    "isc": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."],
    "mpl": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."],
}


def words(text: Column) -> Column:
    """Lower-cased words; the Kelvin sign, the one letter whose lower case is ASCII, is kept apart."""
    low = F.lower(F.replace(F.coalesce(text, F.lit("")), F.lit("K"), F.lit("�")))
    return F.array_remove(F.split(low, SEPARATOR, -1), "")


def template_grams(spark: SparkSession, templates: dict[str, list[str]] = TEMPLATES, k: int = K) -> DataFrame:
    """(gram, known, label, template, size, tpos) one row for each k-gram of each template; known: its words."""
    rows = [(label, i, text) for label, texts in sorted(templates.items()) for i, text in enumerate(texts)]
    table = spark.createDataFrame(rows, "label string, part int, text string").select("label", "part", words(F.col("text")).alias("w"))
    grams = F.transform(F.sequence(F.lit(1), F.size("w") - (k - 1)), lambda i: F.struct((i - 1).alias("tpos"), F.slice("w", i, F.lit(k)).alias("known")))
    rows = table.where(F.size("w") >= k).select("label", "part", F.size("w").alias("size"), F.explode(grams).alias("g"))
    return rows.select(F.concat_ws("/", "label", "part").alias("template"), "label", "size", "g.tpos", "g.known", F.xxhash64(*[F.col("g.known")[j] for j in range(k)]).alias("gram"))


def _maybe(templates: DataFrame) -> Callable[[Column], Column] | None:
    """Whether a hash may be a template's, from a bitmap of BITS bits; None for templates that are too many to read on the driver."""
    if templates.count() > BROADCAST_GRAMS:
        return None
    words_ = [0] * (BITS // 64)
    for row in templates.select(F.pmod("gram", F.lit(BITS)).alias("bit")).distinct().collect():  # at most BITS rows
        words_[row["bit"] // 64] |= 1 << row["bit"] % 64
    table = F.array(*[F.lit(x - (1 << 64) if x >> 63 else x).cast("long") for x in words_])
    return lambda h: F.getbit(F.get(table, F.floor(F.pmod(h, F.lit(BITS)) / 64).cast("int")), F.pmod(h, F.lit(64)).cast("int")) == 1


def hits(docs: DataFrame, templates: DataFrame, k: int = K) -> DataFrame:
    """(doc_id, print, template, label, size, diagonal, tpos) of all k-grams that a template has, word by word."""
    w = F.col("w")
    # a hash of null words would shift places, so the last k-1 words start no gram
    grams = F.slice(F.transform(w, lambda x, i: F.struct(i.alias("pos"), F.xxhash64(x, *[F.get(w, i + j) for j in range(1, k)]).alias("gram"))), F.lit(1), F.size("w") - (k - 1))
    maybe = _maybe(templates)
    if maybe:
        grams = F.filter(grams, lambda g: maybe(g["gram"]))
    src = docs.select("doc_id", F.xxhash64("text").alias("print"), words(F.col("text")).alias("w")).where(F.size("w") >= k)
    own = F.transform(grams, lambda g: F.struct(g["pos"].alias("pos"), g["gram"].alias("gram"), F.slice(w, g["pos"] + 1, F.lit(k)).alias("own")))
    every = src.select("doc_id", "print", F.explode(own).alias("g")).select("doc_id", "print", "g.*")
    known = (F.broadcast(templates) if maybe else templates).withColumnRenamed("gram", "known_gram")
    same = (F.col("gram") == F.col("known_gram")) & (F.col("own") == F.col("known"))
    return every.join(known, same).select("doc_id", "print", "template", "label", "size", (F.col("pos") - F.col("tpos")).alias("diagonal"), "tpos")


def votes(found: DataFrame, k: int = K, near: int = NEAR) -> DataFrame:
    """(doc_id, print, template, label, size, coverage, first, last) of groups of neighbouring diagonals; they hold the words [first, last)."""
    keys = ["doc_id", "print", "template", "label", "size"]
    lines = found.groupBy(*keys, "diagonal").agg(F.collect_set("tpos").alias("at"))
    order = Window.partitionBy(*keys).orderBy("diagonal")
    lines = lines.withColumn("new", (F.col("diagonal") - F.lag("diagonal").over(order) > near).cast("int"))
    lines = lines.withColumn("group", F.coalesce(F.sum("new").over(order), F.lit(0)))
    first, last = F.min(F.col("diagonal") + F.array_min("at")), F.max(F.col("diagonal") + F.array_max("at")) + k
    groups = lines.groupBy(*keys, "group").agg(F.array_distinct(F.flatten(F.collect_set("at"))).alias("at"), first.alias("first"), last.alias("last"))
    covered = F.size(F.array_distinct(F.flatten(F.transform("at", lambda j: F.sequence(j, j + (k - 1))))))
    return groups.select(*keys, (covered / F.col("size")).alias("coverage"), "first", "last")


def license_labels(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", templates: dict[str, list[str]] = TEMPLATES, k: int = K, near: int = NEAR, coverage: float = COVERAGE) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score and spans of every row of docs.

    score is the best coverage of an accepted template, 1 where a base phrase stands, 0 without any label. spans lists the accepted
    templates' label:first:last, words from 0 and last exclusive, in the order of places.
    """
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    known = template_grams(docs.sparkSession, templates, k)
    found = votes(hits(src, known, k), k, near)
    enough = F.col("coverage") >= F.when(F.col("size") < SHORT, max(coverage, SHORT_COVERAGE)).otherwise(coverage)
    found = found.where(enough & (F.col("last") - F.col("first") <= STRETCH * F.col("size") + near))
    found = found.groupBy("doc_id", "print").agg(F.collect_set("label").alias("more"), F.max("coverage").alias("best"), F.array_sort(F.collect_set(F.struct("first", "last", "label"))).alias("places"))

    w = F.col("w")
    at = lambda i: F.get(w, i)
    # a place of the word `license` ends every base phrase
    ends = F.filter(F.transform(w, lambda x, i: F.when(x == "license", i)), lambda i: i.isNotNull())
    none = F.array().cast("array<struct<start:int,label:string>>")

    def place(i: Column) -> Column:
        two = F.when(at(i - 1) == "mit", F.struct((i - 1).alias("start"), F.lit("mit").alias("label"))).when(at(i - 1) == "apache", F.struct((i - 1).alias("start"), F.lit("apache").alias("label")))
        return two.when((at(i - 1) == "public") & (at(i - 2) == "general"), F.struct((i - 2).alias("start"), F.lit("gpl").alias("label")))

    base = F.when(F.array_contains(w, "license"), F.filter(F.transform(ends, place), lambda s: s.isNotNull())).otherwise(none)
    rows = src.select("doc_id", F.xxhash64("text").alias("print"), words(F.col("text")).alias("w"))
    rows = rows.select("doc_id", "print", F.size("w").cast("long").alias("n_words"), base.alias("base"))
    out = rows.join(found.select(F.col("doc_id").alias("_id"), F.col("print").alias("_print"), "more", "best", "places"), F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("print") == F.col("_print")), "left")
    starts = F.transform("base", lambda s: s["start"])
    base_labels = F.array_sort(F.array_distinct(F.transform("base", lambda s: s["label"])))
    labels = F.array_sort(F.array_distinct(F.concat(base_labels, F.coalesce("more", F.array().cast("array<string>")))))
    return out.select(
        "doc_id", "n_words", F.size("base").cast("long").alias("n_base"), F.array_min(starts).cast("long").alias("first_word"), F.array_max(starts).cast("long").alias("last_word"),
        F.array_join(base_labels, ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"), F.when(F.size("base") > 0, 1.0).otherwise(F.coalesce("best", F.lit(0.0))).alias("score"),
        F.coalesce(F.array_join(F.transform("places", lambda p: F.concat_ws(":", p["label"], p["first"], p["last"])), ","), F.lit("")).alias("spans"),
    )
