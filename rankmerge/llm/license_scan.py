"""License scans by diagonal voting, in DataFrame functions alone.

Every word pair of every text is joined, by hash, with the word pairs of a small table of templates. A hit votes for the
diagonal (place in the text minus place in the template) on which the template would lie. Votes are summed by diagonal;
neighbouring diagonals of one template merge, so that an inserted or missing word does not split a match; a merged span is
verified by the share of the template's pairs that voted, and by its length. A phrase is found where all its pairs vote on
one diagonal.

Cases: null and empty texts have no words and no labels; a null id is kept; rows with equal ids stay separate rows;
repeated rows give repeated results; other columns are not read. The template table is a constant, so its broadcast is
bounded; what is shuffled are hits and one row a document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions

#: Phrases of the base rule, and their labels.
PHRASES = (
    ("gnu general public license", "gpl"),
    ("apache license", "apache"),
    ("cc by", "cc-by"),
    ("mit license", "mit"),
)
#: Opening words of public license notices, and their labels.
NOTICES = (
    ("this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", "gpl"),
    ("this work is licensed under the gnu general public license version 3", "gpl-3"),
    ("licensed under the gnu general public license version 2", "gpl-2"),
    ("gnu lesser general public license as published by the free software foundation", "lgpl"),
    ("gnu affero general public license as published by the free software foundation", "agpl"),
    ("licensed under the apache license version 2 0", "apache-2.0"),
    ("you may not use this file except in compliance with the license you may obtain a copy of the license at", "apache-2.0"),
    ("released under the mit license", "mit"),
    ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction", "mit"),
    ("redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "bsd"),
    ("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "isc"),
    ("this source code form is subject to the terms of the mozilla public license v 2 0", "mpl-2.0"),
    ("licensed under cc by nc 4 0", "cc-by-nc"),
    ("licensed under cc by sa 4 0", "cc-by-sa"),
    ("licensed under a creative commons attribution 4 0 international license", "cc-by"),
    ("this is free and unencumbered software released into the public domain", "unlicense"),
)
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
COVER, REACH, STRETCH = 0.7, 2, 1.5


def words_of(text: Column) -> Column:
    low = F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)
    return F.filter(F.split(low, r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"), lambda w: w != "")


def template_pairs(spark, phrases=PHRASES, notices=NOTICES) -> DataFrame:
    """template, label, base (whether a phrase), pairs (its length less one), place, gram."""
    if any(len(t.split()) < 2 or len(t.split()) > 64 for t, _ in (*phrases, *notices)):
        raise ValueError("templates have 2 to 64 words")
    rows = [(k, label, k < len(phrases), text.split()) for k, (text, label) in enumerate((*phrases, *notices))]
    whole = spark.createDataFrame(rows, "template int, label string, base boolean, words array<string>")
    each = whole.select("template", "label", "base", (F.size("words") - 1).alias("pairs"), F.posexplode(grams(F.col("words"))).alias("place", "gram"))
    return each


def grams(words: Column) -> Column:
    """Hashes of neighbouring words, by place."""
    pair = F.zip_with(words, F.slice(words, 2, 1 << 30), lambda a, b: F.when(b.isNotNull(), F.xxhash64(a, b)))
    return F.when(F.size(words) > 1, pair)


def license_scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", phrases=PHRASES, notices=NOTICES, cover: float = COVER, reach: int = REACH) -> DataFrame:
    """id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans (template, first and last word, coverage)."""
    spark = docs.sparkSession
    table = F.broadcast(template_pairs(spark, phrases, notices))
    rows = docs.select(F.monotonically_increasing_id().alias("uid"), F.col(id_col).alias("id"), words_of(F.col(text_col)).alias("words"))
    rows = rows.select("uid", "id", F.size("words").alias("n_words"), F.posexplode_outer(grams(F.col("words"))).alias("at", "gram"))
    hits = rows.join(table, "gram", "left").where("template is not null or coalesce(at, 0) = 0")
    hits = hits.select("uid", "id", "n_words", "template", "label", "base", "pairs", "place", "at").repartition(partitions(spark), "uid")
    # votes by diagonal: a bit a place of the template
    votes = hits.groupBy("uid", "id", "n_words", "template", "label", "base", "pairs", (F.col("at") - F.col("place")).alias("diagonal")).agg(
        F.bit_or(F.expr("shiftleft(1L, place)")).alias("mask"), F.min("at").alias("low"), F.max("at").alias("high"))
    order = Window.partitionBy("uid", "template").orderBy("diagonal")
    apart = (F.col("diagonal") - F.lag("diagonal").over(order) > reach) | F.lag("diagonal").over(order).isNull()
    run = votes.withColumn("apart", apart.cast("int")).withColumn("island", F.sum("apart").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    own = F.bit_count("mask") / F.col("pairs")
    islands = run.groupBy("uid", "id", "n_words", "template", "label", "base", "pairs", "island").agg(
        F.bit_or("mask").alias("all"), F.max(own).alias("best"), F.min("low").alias("low"), F.max("high").alias("high"),
        F.count_if(F.col("base") & (F.bit_count("mask") == F.col("pairs"))).alias("places"),
        F.min(F.when(F.bit_count("mask") == F.col("pairs"), F.col("diagonal"))).alias("first"),
        F.max(F.when(F.bit_count("mask") == F.col("pairs"), F.col("diagonal"))).alias("last"))
    short = F.col("high") - F.col("low") + 2 <= STRETCH * (F.col("pairs") + 1)
    share = F.greatest("best", F.when(short, F.bit_count("all") / F.col("pairs")).otherwise(0.0))
    scored = islands.withColumn("share", F.when(F.col("base"), F.when(F.col("places") > 0, 1.0).otherwise(0.0)).otherwise(share))
    good = (F.col("template").isNotNull()) & F.when(F.col("base"), F.col("places") > 0).otherwise((F.col("share") >= cover) & (F.bit_count("all") >= 3))
    base = good & F.col("base")
    joined = lambda c: F.concat_ws(",", F.array_sort(F.collect_set(c)))
    return scored.groupBy("uid", "id", "n_words").agg(
        F.coalesce(F.sum(F.when(base, F.col("places"))), F.lit(0)).cast("long").alias("n_base"),
        F.min(F.when(base, F.col("first"))).cast("long").alias("first_word"),
        F.max(F.when(base, F.col("last"))).cast("long").alias("last_word"),
        joined(F.when(base, F.col("label"))).alias("base_labels"),
        joined(F.when(good, F.col("label"))).alias("labels"),
        F.coalesce(F.max("share"), F.lit(0.0)).alias("score"),
        F.array_sort(F.collect_list(F.when(good, F.struct(F.col("low").alias("first"), (F.col("high") + 1).alias("last"), "template", "share")))).alias("spans"),
    ).select(F.col("id").alias(id_col), F.col("n_words").cast("long").alias("n_words"), "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans")
