"""License scans by diagonal voting, with DataFrame functions only.

All rolling word pairs of a text are hashed and joined to the places of equal pairs in
the templates. A hit of word i with template place p votes for the diagonal i - p; a
diagonal that holds all pairs of a template is an exact occurrence. Neighbouring
diagonals (words put in or left out) are merged, and a merged span is a candidate where its
diagonals together hold enough different places of the template. Candidate spans are
verified: in one stretch of the text that is not much longer than the template, enough of
its pairs must follow each other in the template's order. Hits themselves are compared word by word at
the join, so votes never rest on a hash alone.

Defined results: null text has no words; each row has its own result, also when ids
repeat; columns besides id and text are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

# The base phrases and their labels.
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
#: Further templates: label and wording, in lower case, as words.
TEMPLATES = [
    ("mit", "released under the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("apache", "licensed under the apache license version 2 0"),
    ("apache", "you may not use this file except in compliance with the license you may obtain a copy of the license at"),
    ("gpl", "licensed under the gnu general public license"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("lgpl", "gnu lesser general public license"),
    ("agpl", "gnu affero general public license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("mpl", "this source code form is subject to the terms of the mozilla public license"),
    ("cc-by", "this work is licensed under a creative commons attribution"),
    ("cc-by-nc", "licensed under cc by nc"),
    ("cc-by-sa", "licensed under cc by sa"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
]
#: Share of a template's pairs that a span must hold; diagonals at most this far apart merge; words that a
#: verified span may have beyond those of its template.
COVER, GAP, SLACK = 0.8, 3, 8
_BREAK = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def template_pairs(base: dict[str, str] = BASE, templates=None) -> list[tuple]:
    """Rows ``(template, label, is_base, pairs, place, pair)``; their number is that of the templates' words."""
    entries = [(label, text, True) for text, label in base.items()]
    entries += [(label, text, False) for label, text in (TEMPLATES if templates is None else templates)]
    out = []
    for t, (label, text, is_base) in enumerate(entries):
        words = [w for w in re.split(r"[^0-9a-z]+", text) if w]
        if not 2 <= len(words) <= 63:  # places are bits of a long
            raise ValueError(f"a template needs 2 to 63 words: {text!r}")
        out += [(t, label, is_base, len(words) - 1, p, f"{a} {b}") for p, (a, b) in enumerate(zip(words, words[1:]))]
    return out


#: The longest chain of pairs that follow each other in the template within a stretch of ``pairs + slack`` words:
#: ``best[p]`` has the longest that ends at place p, and where it began; of equal ones the latest.
_CHAIN = """
aggregate(
  array_sort(hits),
  struct(transform(sequence(1, pairs), p -> struct(0 as n, cast(0 as bigint) as s)) as best, 0 as top),
  (state, h) -> transform(array(array_max(concat(
      array(struct(0 as n, h.at as s)),
      filter(slice(state.best, 1, h.place), b -> b.n > 0 and h.at - b.s < pairs + {slack})))),
    c -> struct(
      transform(state.best, (b, i) -> if(i = h.place and (c.n + 1 >= b.n or h.at - b.s >= pairs + {slack}), struct(c.n + 1 as n, c.s as s), b)) as best,
      greatest(state.top, c.n + 1) as top))[0],
  state -> state.top)"""


def scan(docs: DataFrame, base: dict[str, str] = BASE, templates=None, cover: float = COVER, gap: int = GAP, slack: int = SLACK) -> DataFrame:
    """``(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score)`` of every row."""
    spark = docs.sparkSession
    pairs = F.broadcast(spark.createDataFrame(  # as many rows as the templates have words
        template_pairs(base, templates), "t int, label string, is_base boolean, pairs int, place int, wanted string")
        .withColumn("wanted_hash", F.xxhash64("wanted")))
    texts = docs.select(
        F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("doc_id"),
        F.filter(F.split(F.translate(F.coalesce("text", F.lit("")), _UPPER, _LOWER), _BREAK), lambda w: w != "").alias("words"))
    rolled = texts.select("row", "doc_id", F.size("words").cast("long").alias("n_words"), F.posexplode_outer(
        F.expr("zip_with(words, slice(words, 2, size(words)), (a, b) -> concat(a, ' ', b))")).alias("at", "pair"))
    hits = rolled.withColumn("hash", F.xxhash64("pair")).join(
        pairs, (F.col("hash") == F.col("wanted_hash")) & (F.col("pair") == F.col("wanted")), "left").where(
        F.col("t").isNotNull() | (F.coalesce("at", F.lit(0)) == 0))
    # a pair that a template has twice may be hit on both diagonals; each place of a diagonal votes once
    votes = hits.groupBy("row", "doc_id", "n_words", "t", "label", "is_base", "pairs", (F.col("at") - F.col("place")).alias("diagonal")).agg(
        F.count("*").alias("votes"), F.bit_or(F.expr("shiftleft(1L, place)")).alias("places"),
        F.collect_list(F.when(~F.col("is_base"), F.struct(F.col("at").cast("long").alias("at"), "place"))).alias("hits"))
    along = Window.partitionBy("row", "t").orderBy("diagonal")
    merged = votes.withColumn("fresh", F.coalesce((F.col("diagonal") - F.lag("diagonal").over(along) > gap).cast("int"), F.lit(1))).withColumn(
        "span", F.sum("fresh").over(along)).groupBy("row", "doc_id", "n_words", "t", "label", "is_base", "pairs", "span").agg(
        F.bit_or("places").alias("places"), F.flatten(F.collect_list("hits")).alias("hits"),
        F.count_if(F.col("votes") == F.col("pairs")).alias("exact"),
        F.min(F.when(F.col("votes") == F.col("pairs"), F.col("diagonal"))).alias("first"),
        F.max(F.when(F.col("votes") == F.col("pairs"), F.col("diagonal"))).alias("last"))
    voted = F.coalesce(F.bit_count("places") / F.col("pairs"), F.lit(0.0))
    verified = F.expr(_CHAIN.format(slack=int(slack))) / F.col("pairs")
    own = merged.withColumn("share", F.when(F.col("is_base") | F.col("t").isNull() | (voted < cover), voted).otherwise(
        F.least(voted, verified))).withColumn("accepted", F.when(F.col("is_base"), F.col("exact") > 0).otherwise(F.col("share") >= cover))
    text_of = lambda flag: F.array_join(F.sort_array(F.collect_set(F.when(flag, F.col("label")))), ",")
    base_hit = F.col("is_base") & (F.col("exact") > 0)
    return own.groupBy("row", "doc_id", "n_words").agg(
        F.coalesce(F.sum(F.when(base_hit, F.col("exact"))), F.lit(0)).cast("long").alias("n_base"),
        F.min(F.when(base_hit, F.col("first"))).cast("long").alias("first_word"),
        F.max(F.when(base_hit, F.col("last"))).cast("long").alias("last_word"),
        text_of(base_hit).alias("base_labels"), text_of(F.col("accepted")).alias("labels"),
        F.round(F.coalesce(F.max("share"), F.lit(0.0)), 6).alias("score")).drop("row")
