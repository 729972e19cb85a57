"""License scans by an exact set-similarity join of text blocks with templates.

Tokens of the templates are put in one global order, rarest in the corpus first.
A block can reach the containment threshold of a template only if it holds a
token of the template's prefix in that order, has enough template tokens at all,
and has enough left from the first shared token on; blocks that pass are checked
by their true overlap. The templates are a fixed, small side, so they travel as
literals and the join needs no shuffle.

Two kinds of template: phrases are sets that a whole document must contain in
full, after which their consecutive places are looked up; notices are sets that
a block of words must contain to ``threshold``. Blocks are windows of
``2 * stride`` words, one every ``stride`` words, so each notice of up to
``stride`` words lies whole in one of them.

Nulls: a null text is empty and has no words. Repeated rows are scanned each.
Empty tables give empty results. Other columns are not read.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, let, text_of, words_of

#: Everything but the ASCII characters that are neither digits nor lower-case letters; as a union of ranges it matches ten times as fast as negated.
LICENSE_WORD = r"[a-z0-9\x{80}-\x{10FFFF}]+"

# Phrases whose words must stand side by side, and their labels.
PHRASES = {
    "under the mit license": "mit",
    "apache license version 2": "apache-2",
    "cc by nc": "cc-by-nc",
}

# Opening sentences of public license notices, and their labels.
NOTICES = [
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction"),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("apache-2", "you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("mpl-2", "This Source Code Form is subject to the terms of the Mozilla Public License"),
    ("creative-commons", "licensed under a Creative Commons License"),
    ("cc-by-nc", "Creative Commons Attribution NonCommercial"),
    ("cc-by-sa", "Creative Commons Attribution ShareAlike"),
    ("public-domain", "This is free and unencumbered software released into the public domain"),
    ("all-rights-reserved", "Copyright all rights reserved"),
]
THRESHOLD = 0.8
STRIDE = 64


def _tokens(text: str) -> list[str]:
    return re.findall(r"[a-z0-9]+", text.lower())


def notice_sets() -> list[tuple[str, list[str]]]:
    return [(label, sorted(set(_tokens(text)))) for label, text in NOTICES]


def vocabulary() -> list[str]:
    return sorted({t for _, s in notice_sets() for t in s} | {t for p in PHRASES for t in _tokens(p)})


def _strings(values: list[str]) -> Column:
    return F.array(*[F.lit(v) for v in values])


def token_order(docs: DataFrame, text: str = "text") -> list[str]:
    """Template tokens, rarest in the corpus first; as many rows as templates have tokens, however large the corpus."""
    vocab = vocabulary()
    found = docs.select(F.explode(F.array_intersect(_strings(vocab), words_of(ascii_lower(text_of(text)), LICENSE_WORD))).alias("token"))
    counts = {r[0]: r[1] for r in found.groupBy("token").count().collect()}
    return sorted(vocab, key=lambda t: (counts.get(t, 0), t))


def _reaches(template: list[str], least: int, block: Column) -> Column:
    """Prefix, length and positional filter of one template (tokens in global order) against one block's tokens (same order)."""
    whole = _strings(template)
    prefix = _strings(template[: len(template) - least + 1])
    shared = F.get(F.array_intersect(prefix, block), F.lit(0))
    left = let(shared, lambda x: F.least(
        F.lit(len(template)) - F.array_position(whole, x), F.size(block) - F.array_position(block, x)) + 1)
    return F.arrays_overlap(prefix, block) & (F.size(block) >= least) & (F.coalesce(left, F.lit(0)) >= least)


def find_licenses(docs: DataFrame, text: str = "text", threshold: float = THRESHOLD, stride: int = STRIDE) -> DataFrame:
    """doc_id, n_words, places (label, start) of phrases, blocks (label, start, end, share) of notices.

    Starts and ends count words from 0; a block ends before ``end``; share is the part of the notice's
    words that the block holds.
    """
    order = token_order(docs, text)
    rank = {t: i for i, t in enumerate(order)}
    ordered = _strings(order)
    notices = [(label, sorted(s, key=rank.get)) for label, s in notice_sets()]
    least = [math.ceil(threshold * len(s) - 1e-9) for _, s in notices]
    prefixes = sorted({t for (_, s), a in zip(notices, least) for t in s[: len(s) - a + 1]})
    w, held = F.col("_words"), F.col("_held")

    def places(phrase: str, label: str) -> Column:
        """Starts of the phrase, for documents whose word set contains all of it."""
        tokens = _tokens(phrase)
        in_order = sorted(set(tokens), key=rank.get)
        whole = _reaches(in_order, len(in_order), held) & (F.size(F.array_intersect(held, _strings(in_order))) == len(in_order)) & (F.size(w) >= len(tokens))
        at = F.filter(F.sequence(F.lit(0), F.size(w) - len(tokens)), lambda i: _all(F.get(w, i + k) == t for k, t in enumerate(tokens)))
        return F.when(whole, F.transform(at, lambda i: F.struct(F.lit(label).alias("label"), i.cast("long").alias("start")))).otherwise(_none("label:string,start:bigint"))

    def best(block: Column, start: Column) -> Column:
        """A hit for each notice that the block contains to the threshold."""
        def one(label: str, s: list[str], a: int) -> Column:
            overlap = F.size(F.array_intersect(_strings(s), block))
            return F.when(_reaches(s, a, block) & (overlap >= a), F.struct(
                F.lit(label).alias("label"), start.cast("long").alias("start"), F.least(start + 2 * stride, F.size(w)).cast("long").alias("end"), (overlap / F.lit(float(len(s)))).alias("share")))

        return F.array_compact(F.array(*[one(label, s, a) for (label, s), a in zip(notices, least)]))

    starts = F.sequence(F.lit(0), F.greatest(F.size(w) - 1, F.lit(0)), F.lit(stride))
    blocks = F.flatten(F.transform(starts, lambda i: let(F.array_intersect(ordered, F.slice(w, i + 1, 2 * stride)), lambda b: best(b, i))))
    out = docs.select("doc_id", words_of(ascii_lower(text_of(text)), LICENSE_WORD).alias("_words"))
    return out.withColumn("_held", F.array_intersect(ordered, w)).select(
        "doc_id", F.size(w).cast("long").alias("n_words"), F.flatten(F.array(*[places(p, label) for p, label in PHRASES.items()])).alias("places"),
        F.when(F.arrays_overlap(held, _strings(prefixes)), blocks).otherwise(_none("label:string,start:bigint,end:bigint,share:double")).alias("blocks"))


def _none(fields: str) -> Column:
    return F.array().cast(f"array<struct<{fields}>>")


def scan_licenses(docs: DataFrame, text: str = "text", threshold: float = THRESHOLD, stride: int = STRIDE) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score: a digest of what is found."""
    labels = lambda *hits: F.array_sort(F.array_distinct(F.concat(*[F.transform(h, lambda x: x["label"]) for h in hits])))
    starts = F.transform("places", lambda x: x["start"])
    score = F.greatest(F.when(F.size("places") > 0, F.lit(1.0)).otherwise(F.lit(0.0)), F.coalesce(F.array_max(F.transform("blocks", lambda x: x["share"])), F.lit(0.0)))
    return find_licenses(docs, text, threshold, stride).select(
        "doc_id", "n_words", F.size("places").cast("long").alias("n_base"), F.array_min(starts).alias("first_word"), F.array_max(starts).alias("last_word"),
        F.array_join(labels(F.col("places")), ",").alias("base_labels"), F.array_join(labels(F.col("places"), F.col("blocks")), ",").alias("labels"), score.alias("score"))


def _all(conditions) -> Column:
    out = None
    for c in conditions:
        out = c if out is None else out & c
    return out
