"""License scans with DataFrame functions only: exact phrases, and a set-similarity join with templates.

Texts become words. Phrases are found by their place. The join holds blocks of consecutive words, one
starting at each step, against license templates: a template is reported when a block contains at least
a given share of its distinct words. Words are ordered by how many templates hold them, rarest first; a
template's prefix then meets every block that can reach the share (prefix filter), blocks with too few
distinct template words are left out (length filter), and the words that stand after the first match must
suffice (positional filter). Surviving blocks are counted exactly.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: What separates words, after lower-casing; base phrases and their labels.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
PHRASES = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))
#: Opening passages and notices of public licenses, with our labels.
TEMPLATES = {
    "mit-text": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software",
    "apache-2-notice": "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at",
    "apache-2-short": "licensed under the apache license version 2 0",
    "bsd-text": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "gpl-notice": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation",
    "lgpl-notice": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation",
    "mpl-2-notice": "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at",
    "isc-text": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "cc-by-notice": "this work is licensed under a creative commons attribution 4 0 international license",
    "cc-by-nc-notice": "this work is licensed under a creative commons attribution noncommercial 4 0 international license",
    "cc-by-sa-notice": "this work is licensed under a creative commons attribution sharealike 4 0 international license",
    "unlicense-text": "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software",
    "all-rights-reserved": "copyright all rights reserved no part of this publication may be reproduced distributed or transmitted in any form or by any means",
}
THRESHOLD = 0.8


def words(text: Column) -> Column:
    """The words of a whole text; null has none."""
    gaps = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    cut = F.split(F.regexp_replace(common.lower_column(F.coalesce(text, F.lit(""))), rf"^{gaps}|{gaps}\z", ""), gaps)
    return F.when(F.size(cut) == 1, F.filter(cut, lambda w: w != "")).otherwise(cut)


def phrase_places(words_col: str, phrase: str) -> Column:
    """Starts (from 0) of a phrase's words standing consecutively."""
    parts = phrase.split(" ")
    at = lambda k: F.get(words_col, k)
    firsts = F.filter(F.sequence(F.lit(0), F.size(words_col) - 1), lambda i: _all(at(i + k) == p for k, p in enumerate(parts)))
    return F.when(F.size(words_col) >= len(parts), firsts).otherwise(F.array().cast("array<int>"))


def _all(conditions) -> Column:  # noqa: ANN001
    out = None
    for c in conditions:
        out = c if out is None else out & c
    return F.coalesce(out, F.lit(False))


def template_order(templates: dict[str, str]) -> dict[str, list[str]]:
    """Each template's distinct words, rarest among the templates first, ties by the word."""
    held = {k: sorted(set(t.split())) for k, t in templates.items()}
    counts: dict[str, int] = {}
    for ws in held.values():
        for w in ws:
            counts[w] = counts.get(w, 0) + 1
    return {k: sorted(ws, key=lambda w: (counts[w], w)) for k, ws in held.items()}


def containment(words_col: str, ordered: list[str], length: int, threshold: float) -> Column:
    """The largest share of a template's distinct words in any block of consecutive words; null below threshold.

    Blocks are as long as the template's text and a quarter more, and start at every word of its prefix
    that the text holds, one quarter of a block ahead of it at most: any block that reaches the share
    holds a prefix word, so some such block covers it.
    """
    need = math.ceil(threshold * len(ordered) - 1e-9)
    prefix = ordered[: len(ordered) - need + 1]
    block = length + length // 4
    step = max(1, length // 8)
    in_text = F.array_intersect(F.col(words_col), F.array(*[F.lit(w) for w in ordered]))
    anchors = F.filter(F.sequence(F.lit(0), F.size(words_col) - 1), lambda i: F.array_contains(F.array(*[F.lit(w) for w in prefix]), F.get(words_col, i)))
    # a block of the wanted length that covers a given word starts at one of these steps before it
    starts = F.array_distinct(F.flatten(F.transform(anchors, lambda a: F.transform(F.sequence(F.lit(0), F.lit(block - 1), F.lit(step)), lambda back: F.greatest(F.lit(0), F.floor((a - back) / step) * step).cast("int")))))
    rank = F.map_from_arrays(F.array(*[F.lit(w) for w in ordered]), F.array(*[F.lit(k) for k in range(len(ordered))]))

    def share(start: Column) -> Column:
        inside = F.array_intersect(F.slice(F.col(words_col), start + 1, F.lit(block)), F.array(*[F.lit(w) for w in ordered]))
        first = F.array_min(F.transform(inside, lambda w: F.element_at(rank, w)))
        # positional filter: the rarest shared word leaves len - first words at most
        return F.when(len(ordered) - first >= need, F.size(inside) / F.lit(float(len(ordered))))

    best = F.array_max(F.transform(starts, share))
    return F.when((F.size(words_col) > 0) & (F.size(in_text) >= need), F.when(best >= threshold, best))


def scan(docs: DataFrame, templates: dict[str, str] | None = None, phrases: tuple[tuple[str, str], ...] = PHRASES, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, and found: label to share.

    score is the largest share of a template found, 1 where a phrase stands, else 0. Null and empty texts
    have no words and no labels; repeated rows give repeated rows; other columns are ignored.
    """
    templates = TEMPLATES if templates is None else templates
    ordered = template_order(templates)
    lengths = {k: len(t.split()) for k, t in templates.items()}
    worded = docs.select(F.col("doc_id").cast("long").alias("doc_id"), words(F.col("text")).alias("words"))
    # texts without a single phrase's or prefix's first requirement skip the costly part
    rare = sorted({w for k, ws in ordered.items() for w in ws[: len(ws) - math.ceil(threshold * len(ws) - 1e-9) + 1]} | {p.split(" ")[0] for p, _ in phrases})
    worth = F.arrays_overlap("words", F.array(*[F.lit(w) for w in rare]))
    none = F.array().cast("array<int>")
    marked = worded.withColumn("worth", worth)
    for k, (phrase, _) in enumerate(phrases):
        marked = marked.withColumn(f"p{k}", F.when(F.col("worth"), phrase_places("words", phrase)).otherwise(none))
    names = list(templates)
    for k, name in enumerate(names):
        marked = marked.withColumn(f"t{k}", F.when(F.col("worth"), containment("words", ordered[name], lengths[name], threshold)))
    places = F.concat(*[F.col(f"p{k}") for k in range(len(phrases))])
    base = [F.when(F.size(f"p{k}") > 0, F.lit(label)) for k, (_, label) in enumerate(phrases)]
    own = [F.when(F.col(f"t{k}").isNotNull(), F.lit(name)) for k, name in enumerate(names)]
    told = lambda cols: F.array_join(F.array_sort(F.array_distinct(F.array_compact(F.array(*cols)))), ",")
    return marked.withColumn("places", places).select(
        "doc_id", F.size("words").cast("long").alias("n_words"), F.size("places").cast("long").alias("n_base"),
        F.array_min("places").cast("long").alias("first_word"), F.array_max("places").cast("long").alias("last_word"),
        told(base).alias("base_labels"), told([*base, *own]).alias("labels"),
        F.greatest(F.when(F.size("places") > 0, 1.0).otherwise(0.0), *[F.coalesce(F.col(f"t{k}"), F.lit(0.0)) for k in range(len(names))]).alias("score"),
        F.map_filter(F.map_from_arrays(F.array(*[F.lit(n) for n in names]), F.array(*[F.col(f"t{k}") for k in range(len(names))])), lambda _, v: v.isNotNull()).alias("found"),
    )


def op8_license_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text of documents, phrases and templates."""
    return scan(common.table(spark, sf_dir, "documents")).drop("found")
