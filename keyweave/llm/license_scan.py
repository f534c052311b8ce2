"""License scan by diagonal voting, in DataFrame expressions only.

All rolling word bigrams of all texts are hashed and joined to the template positions (a
table of fixed size). A hit votes for the diagonal text position minus template position;
neighbouring diagonals of one template are merged, and a merged span is verified: a phrase
needs its whole run on one diagonal, a notice needs a share of its positions within a span
of about its own length. Words themselves are compared wherever hashes meet, so what is counted
are equal word pairs, not equal hashes.

Defined results: null or empty text has no word, no label and score 0; places may overlap;
every repeated row gets the same result; null ids are kept; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from keyweave.llm._shared import text_of

#: Words: ASCII letters and digits and everything beyond ASCII, after lower-casing A-Z.
NON_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Base phrases and their labels.
PHRASES = [("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit")]
#: Opening passages of public licence notices, for the labels the voting adds.
NOTICES = [
    ("mit-notice", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction"),
    ("bsd-notice", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("apache-notice", "you may not use this file except in compliance with the license you may obtain a copy of the license at"),
    ("apache-2.0", "licensed under the apache license version 2 0"),
    ("gpl-3.0", "licensed under the gnu general public license version 3"),
    ("gpl-notice", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("cc-by-nc-4.0", "licensed under cc by nc 4 0"),
    ("mit-release", "released under the mit license"),
]
#: Share of a notice's bigrams that a span must cover, and how far merged diagonals may lie apart.
MIN_SHARE, MAX_GAP = 0.7, 3


def words_of_license(text: Column) -> Column:
    lowered = F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.array_remove(F.split(lowered, NON_WORD), "")


#: Template positions that may be broadcast; a larger table of a caller's is joined as any other.
BROADCAST_POSITIONS = 100_000


def _placed(words: Column) -> Column:
    """The bigrams with the words they are made of."""
    return F.transform(F.slice(words, 1, F.greatest(F.size(words) - 1, F.lit(0))), lambda w, i: F.struct(F.xxhash64(w, F.get(words, i + 1)).alias("gram"), w.alias("one"), F.get(words, i + 1).alias("two")))


def template_positions(spark: SparkSession, phrases=PHRASES, notices=NOTICES) -> DataFrame:
    """(tid, label, phrase, n_grams, tpos, gram, one, two); its size is that of the parameters."""
    rows = [(i, label, True, text) for i, (text, label) in enumerate(phrases)] + [(len(phrases) + i, label, False, text) for i, (label, text) in enumerate(notices)]
    t = spark.createDataFrame(rows, "tid int, label string, phrase boolean, body string").withColumn("w", words_of_license(F.col("body")))
    return t.select("tid", "label", "phrase", (F.size("w") - 1).alias("n_grams"), F.posexplode(_placed(F.col("w"))).alias("tpos", "g")).select("tid", "label", "phrase", "n_grams", "tpos", "g.*")


def find_licenses(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", templates: DataFrame | None = None) -> DataFrame:
    """Verified spans: one row per distinct text row, template and span (doc id, text hash, label, first and last word, share)."""
    templates = template_positions(docs.sparkSession) if templates is None else templates
    keyed = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(text_of(text)).alias("_text"), words_of_license(text_of(text)).alias("_w"))
    grams = keyed.select("doc_id", "_text", F.posexplode(_placed(F.col("_w"))).alias("pos", "g")).select("doc_id", "_text", "pos", "g.*")
    few = templates.limit(BROADCAST_POSITIONS + 1).count() <= BROADCAST_POSITIONS
    hits = grams.join(F.broadcast(templates) if few else templates, ["gram", "one", "two"]).drop("one", "two")
    votes = (
        hits.groupBy("doc_id", "_text", "tid", "label", "phrase", "n_grams", (F.col("pos") - F.col("tpos")).alias("diagonal"))
        .agg(F.collect_set("tpos").alias("tposs"))
        .where(~F.col("phrase") | (F.size("tposs") == F.col("n_grams")))
    )
    line = W.partitionBy("doc_id", "_text", "tid").orderBy("diagonal")
    fresh = F.col("phrase") | F.lag("diagonal").over(line).isNull() | (F.col("diagonal") - F.lag("diagonal").over(line) > MAX_GAP)
    merged = (
        votes.withColumn("span", F.sum(fresh.cast("long")).over(line))
        .groupBy("doc_id", "_text", "tid", "label", "phrase", "n_grams", "span")
        .agg(
            F.size(F.array_distinct(F.flatten(F.collect_list("tposs")))).alias("covered"),
            F.min(F.col("diagonal") + F.array_min("tposs")).alias("first_word"),
            F.max(F.col("diagonal") + F.array_max("tposs") + 1).alias("last_word"),
        )
        .withColumn("share", F.col("covered") / F.col("n_grams"))
    )
    fits = F.col("last_word") - F.col("first_word") + 1 <= 1.5 * (F.col("n_grams") + 1) + MAX_GAP
    return merged.where(F.col("phrase") | ((F.col("share") >= MIN_SHARE) & fits))


def scan(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of ``docs``: word count, base places and labels, all labels and a score."""
    spans = find_licenses(docs, doc_id, text)
    base = F.col("phrase")
    per_doc = spans.groupBy("doc_id", "_text").agg(
        F.count(F.when(base, 1)).alias("n_base"),
        F.min(F.when(base, F.col("first_word"))).cast("long").alias("first_word"),
        F.max(F.when(base, F.col("first_word"))).cast("long").alias("last_word"),
        F.array_join(F.array_sort(F.collect_set(F.when(base, F.col("label")))), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.collect_set("label")), ",").alias("labels"),
        F.max("share").alias("score"),
    )
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(text_of(text)).alias("_text"), F.size(words_of_license(text_of(text))).cast("long").alias("n_words"))
    d = per_doc.withColumnsRenamed({"doc_id": "_id", "_text": "_text2"})
    joined = rows.join(d, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_text") == F.col("_text2")), "left")
    return joined.select(
        "doc_id", "n_words", F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"), "first_word", "last_word",
        F.coalesce("base_labels", F.lit("")).alias("base_labels"), F.coalesce("labels", F.lit("")).alias("labels"), F.coalesce("score", F.lit(0.0)).alias("score"),
    )
