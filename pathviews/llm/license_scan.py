"""Operator 2: licence phrases and notices by diagonal voting.

All rolling word pairs of every text are hashed and joined to the places of
the same pairs in the templates; hits vote for the diagonal "place in the text
minus place in the template".  A full vote is the whole template at that place.
For long templates neighbouring diagonals merge (words put in or left out), and
a merged span is verified: the words of the template met in it, each once, over
those of the template and of the span together.  Pairs are matched by their hash and then by their words.  Templates may be given as a table.  Null and empty texts have no words and no spans; repeated rows are
counted once each and get equal results; ties of score keep the highest.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import ascii_lower, documents, settle, text_or_empty, words_of

BREAKS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"

# The base phrases and their labels.
BASE = (("mit", "mit license"), ("apache", "apache license"), ("gpl", "general public license"))

#: Further phrases and notices of public licences, with the labels they give.
NOTICES = (
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction"),
    ("apache", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", "bsd license"),
    ("cc", "licensed under cc by"),
    ("cc", "creative commons attribution"),
    ("mpl", "mozilla public license"),
)
EXACT_WORDS = 6  # templates up to this length must be met whole
COVER = 0.6
GAP = 3


def license_words(text: Column) -> Column:
    return words_of(ascii_lower(F.coalesce(text, F.lit(""))), BREAKS)


def template_rows() -> list[tuple]:
    """(template, label, base, size, at, a, b): one row per word pair of each template of the lists above."""
    rows = []
    for i, (label, phrase, base) in enumerate([(a, b, True) for a, b in BASE] + [(a, b, False) for a, b in NOTICES]):
        w = phrase.split()
        rows += [(i, label, base, len(w), p, w[p], w[p + 1]) for p in range(len(w) - 1)]
    return rows


def templates(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(template_rows(), "template int, label string, base boolean, size int, at int, a string, b string")


def license_spans(docs: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """(doc_id, digest, label, base, start, stop, similarity) of each place found; stop is exclusive, words count from 0.

    known: word pairs of templates as templates() gives them; by default those of the lists above. It is broadcast.
    """
    known = templates(docs.sparkSession) if known is None else known
    rows = docs.select("doc_id", F.xxhash64(text_or_empty()).alias("digest"), license_words(F.col("text")).alias("words"))
    pair = F.transform(F.sequence(F.lit(0), F.size("words") - 2), lambda i: F.struct(F.xxhash64(F.get("words", i), F.get("words", i + 1)).alias("gram"), F.get("words", i).alias("x"), F.get("words", i + 1).alias("y")))
    grams = rows.where(F.size("words") >= 2).select("doc_id", "digest", F.posexplode(pair).alias("place", "pair"))
    grams = grams.select("doc_id", "digest", "place", "pair.gram", "pair.x", "pair.y")
    hits = grams.join(F.broadcast(known.withColumn("gram", F.xxhash64("a", "b"))), "gram").where("a = x AND b = y")
    hits = hits.withColumn("diagonal", F.col("place") - F.col("at"))
    keys = ["doc_id", "digest", "template", "label", "base", "size"]
    votes = hits.groupBy(*keys, "diagonal").agg(F.count_distinct("place").alias("votes"), F.min("place").alias("lo"), F.max("place").alias("hi"), F.collect_set("at").alias("ats"))
    votes = settle(votes, "votes")  # both kinds of spans read it, and texts are scanned once
    whole = votes.where("votes = size - 1").select("doc_id", "digest", "label", "base", F.col("diagonal").alias("start"), (F.col("diagonal") + F.col("size")).alias("stop"), F.lit(1.0).alias("similarity"))
    order = Window.partitionBy("doc_id", "digest", "template").orderBy("lo", "diagonal")
    loose = votes.where(f"size > {EXACT_WORDS}").withColumn("near", F.coalesce((F.abs(F.col("diagonal") - F.lag("diagonal").over(order)) <= GAP) & (F.col("lo") - F.lag("hi").over(order) <= F.col("size")), F.lit(False)))
    loose = loose.withColumn("run", F.sum(F.when(F.col("near"), 0).otherwise(1)).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    loose = loose.groupBy(*keys, "run").agg(F.flatten(F.collect_list("ats")).alias("ats"), F.min("lo").alias("start"), (F.max("hi") + 2).alias("stop"), F.max("votes").alias("votes"))
    met = F.size(F.array_distinct(F.concat("ats", F.transform("ats", lambda p: p + 1))))
    similarity = met / (F.col("size") + F.col("stop") - F.col("start") - met)
    loose = loose.where("votes < size - 1").select("doc_id", "digest", "label", "base", "start", "stop", similarity.alias("similarity"))
    return whole.unionByName(loose.where(F.col("similarity") >= COVER))


def license_labels(docs: DataFrame) -> DataFrame:
    """One row per row of docs (doc_id, text): words, base places and all labels."""
    spans = license_spans(docs)
    named = lambda c: F.array_join(F.sort_array(F.collect_set(c)), ",")
    found = spans.groupBy("doc_id", "digest").agg(
        F.count_if("base").alias("n_base"),
        F.min(F.when(F.col("base"), F.col("start"))).cast("long").alias("first_word"),
        F.max(F.when(F.col("base"), F.col("start"))).cast("long").alias("last_word"),
        named(F.when(F.col("base"), F.col("label"))).alias("base_labels"),
        named("label").alias("labels"),
        F.max("similarity").alias("score"),
    )
    found = settle(found, "licences").select(F.col("doc_id").alias("id"), F.col("digest").alias("hash"), "n_base", "first_word", "last_word", "base_labels", "labels", "score")
    rows = docs.select("doc_id", F.xxhash64(text_or_empty()).alias("digest"), F.size(license_words(F.col("text"))).cast("long").alias("n_words"))
    out = rows.join(found, rows["doc_id"].eqNullSafe(found["id"]) & (rows["digest"] == found["hash"]), "left")
    return out.select("doc_id", "n_words", F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"), "first_word", "last_word", F.coalesce("base_labels", F.lit("")).alias("base_labels"), F.coalesce("labels", F.lit("")).alias("labels"), F.coalesce("score", F.lit(0.0)).alias("score"))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_labels(documents(spark, sf_dir))
