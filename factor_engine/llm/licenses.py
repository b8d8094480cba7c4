"""License scan: exact set-similarity join of text blocks with license templates.

A block is a run of BLOCK_LINES lines in a row (all of a shorter text), as notices are wrapped over lines; both sides are
sets of words. A block meets a template T when it holds at least ceil(threshold x |T|) of T's words (containment). Words
are ordered by their frequency over all documents, rarest first. The first |T| - need + 1 words of each template are its
postings: a block without one of them can't meet it (prefix). Words of lines are joined with the postings; of the
candidates those go on whose lines hold `need` template words at all (length) and enough words at or after the first one
that matches (position); they are then counted.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import row_mark, same_row, whole_text

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
ANY_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"  # the same before lower-casing
ANY_GAP = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
BLOCK_LINES = 4
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

# Base phrases and their labels.
BASE_PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}

# The opening sentences of widely used licenses, and the labels of the blocks that contain them.
TEMPLATES = {
    "apache": "Licensed under the Apache License, Version 2.0",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "gpl-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License",
    "cc-notice": "This work is licensed under a Creative Commons Attribution International License",
    "mpl": "This Source Code Form is subject to the terms of the Mozilla Public License",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
    "copyright": "Copyright (c) All rights reserved",
}


def template_words(text: str) -> list[str]:
    out, word = [], ""
    for ch in text.translate(str.maketrans(UPPER, LOWER)) + " ":
        if ch in "0123456789" or ch in LOWER or ord(ch) >= 128:
            word += ch
        elif word:
            out.append(word)
            word = ""
    return list(dict.fromkeys(out))


def lowered(name: str = "text") -> Column:
    return F.translate(whole_text(name), UPPER, LOWER)


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, GAP, -1), lambda w: w != "")


def word_frequencies(docs: DataFrame, vocabulary: list[str]) -> dict[str, int]:
    """In how many documents each word of the vocabulary stands; as many rows as the vocabulary has words."""
    known = F.array(*[F.lit(w) for w in vocabulary])
    hits = docs.select(F.explode(F.array_intersect(F.split(lowered(), GAP, -1), known)).alias("word"))
    return {r["word"]: r["count"] for r in hits.groupBy("word").count().collect()}


def phrase_starts(words: Column, parts: list[str]) -> Column:
    """Positions in words, from 0, at which all parts follow one another."""

    def start(word: Column, i: Column) -> Column:
        hit = word == parts[0]
        for k in range(1, len(parts)):
            hit = hit & (F.get(words, i + k) == parts[k])
        return F.when(hit, i)

    return F.array_compact(F.transform(words, start))


def template_matches(docs: DataFrame, templates: dict[str, str], threshold: float, block_lines: int) -> DataFrame:
    """The join: doc_id, mark, label, containment (best block) of all documents with a block that meets a template.

    The templates are an argument held on the driver; their words are the one side that is broadcast."""
    split = {label: words for label, text in templates.items() if (words := template_words(text))}
    vocabulary = sorted({w for ws in split.values() for w in ws})
    seen = word_frequencies(docs, vocabulary)
    ranked = {label: sorted(ws, key=lambda w: (seen.get(w, 0), w)) for label, ws in split.items()}
    rows = []
    for label, ws in ranked.items():
        need = max(1, math.ceil(threshold * len(ws) - 1e-9))
        rows += [(word, label, ws, need) for word in ws[: len(ws) - need + 1]]
    postings = docs.sparkSession.createDataFrame(rows, "word string, label string, template array<string>, need int")
    heads = sorted({r[0] for r in rows})
    known = F.array(*[F.lit(w) for w in vocabulary]).cast("array<string>")
    first = F.array(*[F.lit(w) for w in heads]).cast("array<string>")
    # Whole texts first: one that hasn't `need` words of any template has no block that has.
    needs = F.array(*[F.struct(F.array(*[F.lit(w) for w in ws]).alias("words"), F.lit(need).alias("need")) for ws, need in {label: (ws, need) for _, label, ws, need in rows}.values()])
    # The text's words are bound by a lambda: as a column they would be cut anew for each template.
    low = docs.select("doc_id", row_mark().alias("mark"), lowered().alias("low"))
    held = F.array(F.array_intersect(F.split("low", GAP, -1), known))
    low = low.where(F.exists(held, lambda h: F.exists(needs, lambda t: F.size(F.array_intersect(t["words"], h)) >= t["need"]))) if rows else low.limit(0)
    lines = low.select("doc_id", "mark", F.transform(F.split("low", "\n", -1), lambda line: F.array_intersect(F.split(line, GAP, -1), known)).alias("lines"))
    # Each line with a word of some posting, and the lines that can share a block with it.
    at = lines.select("doc_id", "mark", "lines", F.posexplode("lines").alias("at", "line")).where(F.arrays_overlap("line", first))
    back = F.least(F.col("at"), F.lit(block_lines - 1))
    at = at.select("doc_id", "mark", back.alias("back"), F.slice("lines", F.col("at") - back + 1, back + block_lines).alias("near"), F.explode(F.array_intersect("line", first)).alias("word"))
    pairs = at.join(F.broadcast(postings), "word")
    block = lambda s: F.flatten(F.slice("near", s + 1, F.lit(block_lines)))
    common = F.array_intersect("template", F.flatten("near"))
    place = F.array_position("template", F.get(common, F.lit(0)))
    pairs = pairs.where((F.size(common) >= F.col("need")) & (F.size("template") - place + 1 >= F.col("need")))
    held = F.array_max(F.transform(F.sequence(F.lit(0), F.col("back")), lambda s: F.size(F.array_intersect("template", block(s)))))
    met = pairs.withColumn("held", held).where("held >= need").withColumn("containment", F.col("held") / F.size("template").cast("double"))
    return met.groupBy("doc_id", "mark", "label").agg(F.max("containment").alias("containment"))


def scan_licenses(docs: DataFrame, threshold: float = 0.8, templates: dict[str, str] | None = None, block_lines: int = BLOCK_LINES) -> DataFrame:
    """One row per document: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, best.

    Words are runs of 0-9, a-z and characters from U+0080 on after lower-casing A-Z. n_base counts all places of base
    phrases; first_word and last_word are their smallest and largest start (else null). labels adds those of templates
    that some block contains to `threshold` or more; best maps them to their best containment. score is 1 with a base
    phrase, else the best containment that meets the threshold, else 0. Null or empty text: no words, no labels, score 0.
    Repeated rows each give a row; other columns are left out; an empty table gives no rows."""
    out = docs.select("doc_id", row_mark().alias("mark"), whole_text().alias("text"))
    # Base phrases. Only texts in which the words follow one another, with any gap, are lower-cased and cut into words.
    loose = "(?i)" + "|".join(ANY_GAP.join(p.split()) for p in BASE_PHRASES)
    words = F.col("words")
    out = out.withColumn("n_words", F.regexp_count("text", F.lit(ANY_WORD)).cast("long"))
    out = out.withColumn("words", F.when(F.rlike("text", F.lit(loose)), words_of(lowered()))).drop("text")
    for k, phrase in enumerate(BASE_PHRASES):
        out = out.withColumn(f"at{k}", F.coalesce(phrase_starts(words, phrase.split()), F.array().cast("array<int>")))
    starts = [F.col(f"at{k}") for k in range(len(BASE_PHRASES))]
    base_names = F.array_compact(F.array(*[F.when(F.size(s) > 0, F.lit(label)) for s, label in zip(starts, BASE_PHRASES.values(), strict=True)]))
    every = F.concat(*starts)
    out = out.select(
        "doc_id", "mark", "n_words", F.size(every).cast("long").alias("n_base"), F.array_min(every).cast("long").alias("first_word"), F.array_max(every).cast("long").alias("last_word"), F.array_sort(F.array_distinct(base_names)).alias("base")
    )
    found = template_matches(docs, TEMPLATES if templates is None else templates, threshold, block_lines)
    found = found.groupBy("doc_id", "mark").agg(F.map_from_entries(F.collect_list(F.struct("label", "containment"))).alias("best"))
    joined = out.join(found, same_row(out, found, "doc_id", "mark"), "left").select(*[out[c] for c in out.columns if c != "mark"], F.coalesce(found["best"], F.create_map().cast("map<string,double>")).alias("best"))
    return joined.select(
        "doc_id",
        "n_words",
        "n_base",
        "first_word",
        "last_word",
        F.array_join("base", ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_distinct(F.concat("base", F.map_keys("best")))), ",").alias("labels"),
        F.when(F.col("n_base") > 0, F.lit(1.0)).otherwise(F.coalesce(F.array_max(F.map_values("best")), F.lit(0.0))).alias("score"),
        "best",
    )
