"""License scan: an exact set-similarity join of text blocks with license templates.

Blocks are lines, and windows of consecutive words that go on over line ends. A
template matches a block that holds at least ``threshold`` of the template's
distinct words, among them those that name the license (see ``names``).

On lines, words are put in one global order, rarest
first over all blocks; then a match needs a shared word among the first
m - ceil(t*m) + 1 words of the template and the first n - ceil(t*m) + 1 of the
block, each template by its own size (prefix and length filter),
and the words after the shared one must suffice (positional filter). What is
left is verified on the whole sets.

Windows are as long as the template's text and a quarter more, for words that
begin wrapped lines of comments. They stand only where the prefix filter lets
them: around each place of one of the template's rarest words, and there one
begins at every known word, so a notice that is wrapped anywhere lies in one.

Besides, a few fixed phrases are found as consecutive words.

Only DataFrame functions are used.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import NOT_ALNUM, alnum_words, text_of, written

#: Phrases found as consecutive words, and their labels.
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
#: Well-known license notices.
TEMPLATES = [
    ("mit", "Released under the MIT License"),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("apache", "Licensed under the Apache License, Version 2.0"),
    ("gpl", "This work is licensed under the GNU General Public License, version 3"),
    ("gpl", "you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0"),
    ("cc-by-sa", "Licensed under CC BY-SA 4.0"),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla Public License"),
    ("public-domain", "This is free and unencumbered software released into the public domain"),
    ("reserved", "All rights reserved"),
]

#: Words that tell a label's notices from those of others, where the label's own words don't.
NAMES = {"gpl": "gnu general", "mpl": "mozilla"}


def _words(text: str) -> list[str]:
    return [w for w in re.split(NOT_ALNUM, text.lower()) if w]


def word_set(text: str) -> list[str]:
    """The distinct words of a template."""
    return sorted(set(_words(text)))


def names(label: str, text: str) -> list[str]:
    """Words of the template that a block can't miss: the label's own, and those of ``NAMES``.

    Notices of one form differ in these only, so a share of all words can't tell them apart.
    """
    return sorted(set(_words(f"{label} {NAMES.get(label, '')}")) & set(_words(text)))


def _strings(values: list[str]) -> Column:
    return F.array(*map(F.lit, values)) if values else F.array().cast("array<string>")


def _named(words: Column | str) -> Column:
    """Whether the words hold all of column ``names``."""
    return F.size(F.array_intersect("names", words)) == F.size("names")


def phrase_places(words: Column, phrase: str) -> Column:
    """Start of each place, from 0, where the phrase's words stand consecutively."""
    parts = phrase.split(" ")

    def here(i: Column) -> Column:
        test = F.element_at(words, i + 1) == parts[0]
        for k, part in enumerate(parts[1:], 1):
            test = test & (F.element_at(words, i + 1 + k) == part)
        return test

    starts = F.filter(F.sequence(F.lit(0), F.size(words) - len(parts)), here)
    found = (F.size(words) >= len(parts)) & F.array_contains(words, parts[-1])
    return F.when(found, starts).otherwise(F.array().cast("array<int>"))


def matched_blocks(blocks: DataFrame, templates: list[tuple[str, str]], threshold: float) -> DataFrame:
    """doc_id, label, score of each block and template that match; blocks: doc_id, block, words (distinct)."""
    spark = blocks.sparkSession
    rows = [(k, label, word_set(text)) for k, (label, text) in enumerate(templates)]
    known = sorted({w for _, _, words in rows for w in words})
    # the order holds words of the templates only, so its size is theirs
    seen = dict(blocks.select(F.explode("words").alias("w")).groupBy("w").count().collect())
    order = sorted(known, key=lambda w: (seen.get(w, 0), w))
    rank = {w: k for k, w in enumerate(order)}
    index, sizes = [], []
    for k, label, words in rows:
        words = sorted(words, key=rank.__getitem__)
        m, need = len(words), math.ceil(threshold * len(words) - 1e-9)
        sizes.append((k, label, words, m, need, names(*templates[k])))
        index += [(w, k, i) for i, w in enumerate(words[: m - need + 1])]
    least = min((need for *_, need, _ in sizes), default=1)
    index_df = spark.createDataFrame(index, "w string, template int, i int")
    sizes_df = spark.createDataFrame(sizes, "template int, label string, want array<string>, m int, need int, names array<string>")
    # array_intersect keeps the order of its first argument: the block in global order
    ordered = blocks.select("doc_id", "block", F.array_intersect(_strings(order), "words").alias("have"))
    ordered = ordered.where(F.size("have") >= least)
    prefix = F.slice("have", 1, F.size("have") - least + 1)
    probes = ordered.select("doc_id", "block", "have", F.posexplode(prefix).alias("j", "w"))
    hits = probes.join(F.broadcast(index_df), "w").join(F.broadcast(sizes_df), "template")
    n, m = F.size("have"), F.col("m")
    hits = hits.where(F.col("j") <= n - F.col("need"))  # the template's own prefix of the block; the block is long enough
    hits = hits.where(F.least(m - F.col("i"), n - F.col("j")) + F.least("i", "j") >= F.col("need"))
    shared = F.size(F.array_intersect("want", "have"))
    hits = hits.where(_named("have"))
    hits = hits.where(shared >= F.col("need")).select("doc_id", "label", (shared / m).alias("score"))
    return hits


def matched_windows(docs: DataFrame, templates: list[tuple[str, str]], threshold: float) -> DataFrame:
    """doc_id, label, score of templates that match a window of words; docs: doc_id, marks (at, w: known words and their places, ascending)."""
    spark = docs.sparkSession
    seen = dict(docs.select(F.explode("marks.w").alias("w")).groupBy("w").count().collect())
    index, sizes = [], []
    for k, (label, text) in enumerate(templates):
        words = sorted(word_set(text), key=lambda w: (seen.get(w, 0), w))
        m, need, length = len(words), math.ceil(threshold * len(words) - 1e-9), len(_words(text))
        sizes.append((k, label, words, m, need, names(label, text), length + length // 4))
        index += [(w, k) for w in words[: m - need + 1]]
    index_df = spark.createDataFrame(index, "w string, template int")
    sizes_df = spark.createDataFrame(sizes, "template int, label string, want array<string>, m int, need int, names array<string>, reach int")
    rare, most = sorted({w for w, _ in index}), max((r for *_, r in sizes), default=0)

    def around(a: Column) -> Column:
        part = F.slice("marks", F.greatest(a["i"] + 1 - most, F.lit(1)), F.lit(2 * most + 1))
        return F.struct(a["w"].alias("w"), a["at"].alias("here"), F.filter(part, lambda x: F.abs(x["at"] - a["at"]) < most).alias("near"))

    numbered = F.transform("marks", lambda x, i: F.when(x["w"].isin(rare), F.struct(x["at"].alias("at"), x["w"].alias("w"), i.alias("i"))))
    places = docs.select("doc_id", F.explode(F.transform(F.array_compact(numbered), around)).alias("place")).select("doc_id", "place.*")
    hits = places.join(F.broadcast(index_df), "w").join(F.broadcast(sizes_df), "template")
    hits = hits.withColumn("near", F.filter("near", lambda x: F.abs(x["at"] - F.col("here")) < F.col("reach")))
    hits = hits.where(F.size(F.array_intersect("want", "near.w")) >= F.col("need")).where(_named("near.w"))

    def shared(first: Column) -> Column:
        inside = F.filter("near", lambda x: (x["at"] >= first["at"]) & (x["at"] < first["at"] + F.col("reach")))
        words = F.transform(inside, lambda x: x["w"])
        return F.when(_named(words), F.size(F.array_intersect("want", words))).otherwise(0)

    hits = hits.withColumn("shared", F.array_max(F.transform("near", shared)))
    return hits.where(F.col("shared") >= F.col("need")).select("doc_id", "label", (F.col("shared") / F.col("m")).alias("score"))


def scan_licenses(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    templates: list[tuple[str, str]] | None = None,
    threshold: float = 0.8,
) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score for each row of docs.

    ``score`` is the largest containment that reached the threshold, 1 where a
    phrase stands, else 0. A null text is an empty one: no words, no labels (an
    empty string), score 0. Rows that share a doc_id share the templates' labels
    and score; rows without doc_id have the phrases' only.
    """
    templates = TEMPLATES if templates is None else templates
    docs = text_of(docs, id_col, text_col)
    known = sorted({w for _, text in templates for w in _words(text)})
    least = min((math.ceil(threshold * len(set(_words(t))) - 1e-9) for _, t in templates), default=1)
    lines = F.transform(F.split(F.coalesce("text", F.lit("")), "\n", -1), alnum_words)
    split = docs.select("doc_id", lines.alias("lines"))
    split = split.select("doc_id", F.flatten("lines").alias("words"), F.transform("lines", lambda w: F.array_intersect(w, _strings(known))).alias("blocks"))
    marks = F.array_compact(F.transform("words", lambda w, i: F.when(w.isin(known), F.struct(i.alias("at"), w.alias("w")))))
    slim = split.select(
        "doc_id",
        F.size("words").cast("long").alias("n_words"),
        F.array(*[phrase_places(F.col("words"), p) for p in PHRASES]).alias("places"),
        F.filter("blocks", lambda b: F.size(b) >= least).alias("blocks"),
        marks.alias("marks"),
    )
    slim = written(slim, "licenses")
    blocks = slim.where(F.col("doc_id").isNotNull()).select("doc_id", F.posexplode("blocks").alias("block", "words"))
    windows = slim.where(F.col("doc_id").isNotNull() & (F.size("marks") >= least)).select("doc_id", "marks")
    found = matched_blocks(blocks, templates, threshold).unionByName(matched_windows(windows, templates, threshold))
    found = found.groupBy("doc_id").agg(F.collect_set("label").alias("more"), F.max("score").alias("best"))
    every = F.flatten("places")
    base = F.array_compact(
        F.array(*[F.when(F.size(F.element_at("places", k + 1)) > 0, F.lit(label)) for k, label in enumerate(PHRASES.values())])
    )
    none = F.array().cast("array<string>")
    return (
        slim.drop("blocks", "marks")
        .join(found, "doc_id", "left")
        .withColumn("base", base)
        .select(
            "doc_id",
            "n_words",
            F.size(every).cast("long").alias("n_base"),
            F.array_min(every).cast("long").alias("first_word"),
            F.array_max(every).cast("long").alias("last_word"),
            F.array_join(F.array_sort(F.array_distinct("base")), ",").alias("base_labels"),
            F.array_join(F.array_sort(F.array_union("base", F.coalesce("more", none))), ",").alias("labels"),
            F.when(F.size("base") > 0, F.lit(1.0)).otherwise(F.coalesce("best", F.lit(0.0))).alias("score"),
        )
    )
