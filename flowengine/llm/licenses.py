"""License scans by diagonal voting, in DataFrame operators only.

All rolling pairs of words of a text are joined, by their XXH64 hash and then by their letters, to the positions
of the same pairs in license templates (a table of fixed size, broadcast). A hit votes for the diagonal
(place in the text minus place in the template) of its template. Votes are added up for each diagonal, diagonals
that lie close together (words put in or left out) are merged, and a merged span is verified by the share of
the template's pairs that it has in place. Base phrases are templates that count only when whole and on one diagonal.

Texts pass once; only hits and one marker row for each text are shuffled.

Defined results: a null or empty text has no words, no labels and score 0; equal rows give equal rows; an empty table
gives an empty result; columns other than doc_id and text are ignored; very long texts are exploded row by row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowengine.llm.common import only

# Base phrases and their labels.
BASE = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}
# Well-known sentences of public licenses, as words, and the labels they add.
TEMPLATES = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction": "mit",
    "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license": "apache",
    "you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation": "gpl",
    "you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation": "lgpl",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted": "isc",
    "this source code form is subject to the terms of the mozilla public license v 2 0": "mpl",
    "this work is licensed under a creative commons attribution 4 0 international license": "cc-by",
    "this is free and unencumbered software released into the public domain": "unlicense",
}
#: Share of a template's pairs that a verified span has in place.
VERIFIED = 0.6
#: Diagonals at most so far apart belong to one span.
NEIGHBOUR = 3
#: Pairs that a span needs before it scores at all.
LEAST_PAIRS = 3

_NOT_WORD = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _values(rows: list[str], names: str) -> str:
    return f"SELECT * FROM VALUES {', '.join(rows)} AS t({names})"


def license_spans(docs: DataFrame, base: dict[str, str] | None = None, templates: dict[str, str] | None = None) -> DataFrame:
    """One row for each text and diagonal with votes: row, doc_id, n_words, label, is_base, pairs (of the template), d, seen (bits), start, stop.

    A marker row with label null stands for the text itself."""
    spark = docs.sparkSession
    known = [(p, label, True) for p, label in (BASE if base is None else base).items()]
    known += [(p, label, False) for p, label in (TEMPLATES if templates is None else templates).items()]
    positions, kinds = ["(-1, 0, '')"], []
    for t, (phrase, label, is_base) in enumerate(known):
        words = phrase.split()
        if not 2 <= len(words) <= 64:
            raise ValueError("a template has 2 to 64 words")
        positions += [f"({t}, {i}, '{a} {b}')" for i, (a, b) in enumerate(zip(words, words[1:], strict=False))]
        kinds.append(f"({t}, '{label}', {str(is_base).lower()}, {len(words) - 1})")
    grams = spark.sql(_values(positions, "t, at, pair")).select("t", "at", "pair", F.xxhash64("pair").alias("h"))
    words = only(docs, "doc_id", "text").select(
        F.monotonically_increasing_id().alias("row"), "doc_id", F.array_remove(F.split(F.coalesce("text", F.lit("")), _NOT_WORD), "").alias("words")
    )
    pairs = F.zip_with("words", F.expr("slice(words, 2, size(words))"), lambda a, b: F.concat(a, F.lit(" "), b))
    every = words.select("row", "doc_id", F.size("words").cast("long").alias("n_words"), F.concat(F.array(F.lit("")), pairs).alias("pairs"))
    every = every.select("row", "doc_id", "n_words", F.posexplode_outer("pairs").alias("i", "found"))  # never empty; the outer form adds no filter that makes the pairs twice
    every = every.withColumn("h", F.xxhash64(F.lower("found")))
    # Letters are compared for equal hashes only: inside coalesce the equalities do not become join keys.
    equal = (F.translate("found", _UPPER, _LOWER) == F.col("pair")) & ((F.col("t") < 0) == (F.col("i") == 0))
    hits = every.join(F.broadcast(grams), "h").where(F.coalesce(equal, F.lit(False)))
    hits = hits.withColumn("d", F.when(F.col("t") >= 0, F.col("i") - 1 - F.col("at")).otherwise(0))
    votes = hits.groupBy("row", "doc_id", "n_words", "t", "d").agg(
        F.bit_or(F.expr("shiftleft(1L, at)")).alias("seen"), F.min(F.col("i") - 1).alias("start"), F.max(F.col("i")).alias("stop")
    )
    kinds = spark.sql(_values(kinds, "t, label, is_base, pairs"))
    return votes.join(F.broadcast(kinds), "t", "left")


def scan_licenses(docs: DataFrame, base: dict[str, str] | None = None, templates: dict[str, str] | None = None) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score of every row."""
    spans = license_spans(docs, base, templates)
    place = F.col("is_base") & (F.bit_count("seen") == F.col("pairs"))
    within = Window.partitionBy("row", "t").orderBy("d")
    begins = F.coalesce((F.col("d") - F.lag("d").over(within) > NEIGHBOUR).cast("int"), F.lit(0))
    spans = spans.withColumn("begins", begins).withColumn("span", F.sum("begins").over(within))
    spans = spans.groupBy("row", "doc_id", "n_words", "t", "span", "label", "is_base", "pairs").agg(
        F.count_if(place).alias("places"),
        F.min(F.when(place, F.col("d"))).alias("first"),
        F.max(F.when(place, F.col("d"))).alias("last"),
        F.bit_or("seen").alias("seen"),
        (F.max("stop") - F.min("start") + 1).alias("length"),
    )
    share = F.bit_count("seen") / F.col("pairs")
    whole = ~F.col("is_base") & (F.bit_count("seen") >= F.least(F.lit(LEAST_PAIRS), F.col("pairs")))
    method = whole & (share >= VERIFIED) & (F.col("length") <= 2 * (F.col("pairs") + 1))
    found = spans.groupBy("row", "doc_id", "n_words").agg(
        F.coalesce(F.sum("places"), F.lit(0)).cast("long").alias("n_base"),
        F.min("first").cast("long").alias("first_word"),
        F.max("last").cast("long").alias("last_word"),
        F.array_sort(F.collect_set(F.when(F.col("is_base") & (F.col("places") > 0), F.col("label")))).alias("b"),
        F.array_sort(F.collect_set(F.when(method | (F.col("is_base") & (F.col("places") > 0)), F.col("label")))).alias("l"),
        F.coalesce(F.max(F.when(whole, share)), F.lit(0.0)).alias("share"),
    )
    return found.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", F.concat_ws(",", "b").alias("base_labels"), F.concat_ws(",", "l").alias("labels"),
        F.when(F.col("n_base") > 0, 1.0).otherwise(F.round("share", 6)).alias("score"),
    )
