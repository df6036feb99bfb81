"""Licence scans by diagonal voting.

All rolling 3-word grams of a text meet the grams of licence templates in one join on their hash and
words. A hit at text position p and template position q votes for diagonal p - q. Votes are counted
by diagonal. Each voted diagonal is merged with the neighbours up to BAND above it (insertions and
deletions), as far as they vote within little more than the template's length from its first vote; the
span is accepted if that covers enough of the template. So each place is judged by itself, whatever
repeats beside it. A phrase stands word for word where one diagonal holds all its grams. DataFrame functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairforge.llm.textio import ASCII_LOWER, ASCII_UPPER, ascii_lower, documents

K = 3
BAND = 12  # neighbouring diagonals
COVER = 0.7  # of a notice of at least SHORT words; shorter ones differ in a word or two and must be whole
SHORT = 12
STRETCH = 1.5
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"

# Phrases that count wherever their words stand consecutively, and their labels.
PHRASES = [
    ("mit", "under the mit license"),
    ("apache-2", "apache license version 2"),
    ("cc-by-nc", "cc by nc"),
]

# Wording of widely used public licence notices, matched approximately.
NOTICES = [
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("apache-2", "you may not use this file except in compliance with the license you may obtain a copy of the license at"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("gpl-3", "licensed under the gnu general public license version 3"),
    ("gpl-2", "licensed under the gnu general public license version 2"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"),
    ("lgpl", "under the terms of the gnu lesser general public license as published by the free software foundation"),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-sa", "this work is licensed under a creative commons attribution sharealike 4 0 international license"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("apache-2", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind"),
    ("bsd-3", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission"),
    ("agpl", "under the terms of the gnu affero general public license as published by the free software foundation"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software"),
    ("boost", "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("cc0", "to the extent possible under law the person who associated cc0 with this work has waived all copyright and related or neighboring rights to this work"),
    ("epl-2", "this program and the accompanying materials are made available under the terms of the eclipse public license 2 0"),
    ("ofl", "this font software is licensed under the sil open font license version 1 1"),
    ("wtfpl", "everyone is permitted to copy and distribute verbatim or modified copies of this license document and changing it is allowed as long as the name is changed"),
]


def template_rows() -> list[tuple[int, str, bool, int, int, str, str, str]]:
    """(template, label, exact, grams, position, word, word, word) for every gram of every template."""
    rows = []
    for t, (label, text, exact) in enumerate([(a, b, True) for a, b in PHRASES] + [(a, b, False) for a, b in NOTICES]):
        w = text.split()
        rows += [(t, label, exact, len(w) - K + 1, i, *w[i : i + K]) for i in range(len(w) - K + 1)]
    return rows


def _words(text: Column) -> Column:
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), SEPARATORS), "")


def license_hits(docs: DataFrame) -> DataFrame:
    """doc_id, k, tmpl, label, exact, grams, tpos, pos: one row per shared gram (rows equal in id and text count once)."""
    spark = docs.sparkSession
    grams = spark.createDataFrame(template_rows(), "tmpl int, label string, exact boolean, grams int, tpos int, t0 string, t1 string, t2 string")
    grams = grams.withColumn("h", F.xxhash64("t0", "t1", "t2"))
    w = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("k"), _words(F.col("text")).alias("w"))
    n = F.greatest(F.size("w") - (K - 1), F.lit(0))
    zipped = F.arrays_zip(*[F.slice("w", F.lit(i + 1), n).alias(f"w{i}") for i in range(K)])
    rolled = w.select("doc_id", "k", F.posexplode(zipped).alias("pos", "g")).select("doc_id", "k", "pos", "g.w0", "g.w1", "g.w2")
    met = rolled.join(F.broadcast(grams), (F.xxhash64("w0", "w1", "w2") == F.col("h")) & (F.col("w0") == F.col("t0")) & (F.col("w1") == F.col("t1")) & (F.col("w2") == F.col("t2")))
    return met.select("doc_id", "k", "tmpl", "label", "exact", "grams", "tpos", "pos").distinct()


def license_spans(docs: DataFrame) -> DataFrame:
    """doc_id, k, label, exact, start, cover: accepted places. An exact phrase's start is its first word."""
    hits = license_hits(docs).withColumn("diag", F.col("pos") - F.col("tpos"))
    voted = hits.groupBy("doc_id", "k", "tmpl", "label", "exact", "grams", "diag").agg(
        F.collect_set("tpos").alias("at"), F.min("pos").alias("lo"), F.max("pos").alias("hi")
    )
    exact = voted.where("exact and size(at) = grams").select("doc_id", "k", "label", "exact", F.col("diag").alias("start"), F.lit(1.0).alias("cover"))
    row = ["doc_id", "k", "tmpl", "label", "exact", "grams"]
    by = Window.partitionBy("doc_id", "k", "tmpl").orderBy("diag")
    words = F.col("grams") + (K - 1)
    near = voted.where("not exact").withColumn("band", F.collect_list(F.struct("diag", "at")).over(by.rangeBetween(0, BAND)))
    last = F.col("lo") + F.floor(STRETCH * words).cast("int") - K  # the last gram may begin there
    near = near.withColumn("held", F.array_distinct(F.flatten(F.transform("band", lambda d: F.filter(d["at"], lambda t: d["diag"] + t <= last)))))
    near = near.withColumn("cover", F.size("held") / F.col("grams")).where(F.col("cover") >= F.when(words < SHORT, 1.0).otherwise(COVER))
    apart = F.when(F.col("diag") - F.lag("diag").over(by) <= BAND, 0).otherwise(1)  # accepted spans of one place are one
    places = near.select(*row, "diag", "lo", "cover", apart.alias("apart")).withColumn("place", F.sum("apart").over(by))
    merged = places.groupBy(*row, "place").agg(F.min("lo").alias("start"), F.max("cover").alias("cover"))
    return exact.unionByName(merged.select("doc_id", "k", "label", "exact", "start", "cover"))


def scan_licenses(docs: DataFrame) -> DataFrame:
    """One row per input row: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    n_base counts the places of the exact phrases, first_word and last_word are their least and greatest
    start (null without any). score is the greatest template coverage accepted, 0 without any. Null and
    empty texts have no words. Other columns are ignored; an empty table gives an empty result.
    """
    spans = license_spans(docs)
    by_row = spans.groupBy("doc_id", "k").agg(
        F.count_if("exact").alias("n_base"),
        F.min(F.when(F.col("exact"), F.col("start"))).alias("first_word"),
        F.max(F.when(F.col("exact"), F.col("start"))).alias("last_word"),
        F.array_join(F.array_sort(F.collect_set(F.when(F.col("exact"), F.col("label")))), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.collect_set("label")), ",").alias("labels"),
        F.max("cover").alias("score"),
    ).withColumnsRenamed({"doc_id": "_d", "k": "_k"})
    rows = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("k"), F.size(_words(F.col("text"))).cast("long").alias("n_words"))
    out = rows.join(by_row.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("k") == F.col("_k")), "left")
    return out.select(
        "doc_id", "n_words", F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"), F.col("first_word").cast("long").alias("first_word"), F.col("last_word").cast("long").alias("last_word"),
        F.coalesce("base_labels", F.lit("")).alias("base_labels"), F.coalesce("labels", F.lit("")).alias("labels"), F.coalesce("score", F.lit(0.0)).alias("score"),
    )


def op5_diagonal_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(documents(spark, sf_dir))


def _values() -> str:
    return ",\n    ".join(f"({t}, '{a}', {str(e).lower()}, {n}, {i}, '{x} {y} {z}')" for t, a, e, n, i, x, y, z in template_rows())


OP5_SQL = f"""
WITH tmpl(tmpl, label, exact, grams, tpos, gram) AS (VALUES
    {_values()}
), wordy AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), '{ASCII_UPPER}', '{ASCII_LOWER}'), '{SEPARATORS}'), lambda x: x <> '') AS w FROM documents
), gram AS (
  SELECT doc_id, unnest(list_transform(range(greatest(len(w) - 2, 0)), lambda i: w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3])) AS gram,
         unnest(range(greatest(len(w) - 2, 0))) AS pos
  FROM wordy
), voted AS (
  SELECT doc_id, tmpl, label, exact, grams, pos - tpos AS diag, list(DISTINCT tpos) AS at_pos, min(pos) AS lo, max(pos) AS hi
  FROM gram JOIN tmpl USING (gram) GROUP BY ALL
), banded AS (
  SELECT *, list({{'diag': diag, 'at_pos': at_pos}}) OVER (PARTITION BY doc_id, tmpl ORDER BY diag RANGE BETWEEN CURRENT ROW AND {BAND} FOLLOWING) AS band,
         lo + floor({STRETCH} * (grams + {K - 1}))::BIGINT - {K} AS last_pos FROM voted WHERE NOT exact
), covered AS (
  SELECT doc_id, label, exact, lo AS start, grams + {K - 1} AS words,
         len(list_distinct(flatten(list_transform(band, lambda d: list_filter(d.at_pos, lambda t: d.diag + t <= last_pos))))) / grams::DOUBLE AS cover
  FROM banded
), span AS (
  SELECT doc_id, label, exact, diag AS start, 1.0::DOUBLE AS cover FROM voted WHERE exact AND len(at_pos) = grams
  UNION ALL SELECT doc_id, label, exact, start, cover FROM covered WHERE cover >= CASE WHEN words < {SHORT} THEN 1.0 ELSE {COVER} END
), by_doc AS (
  SELECT doc_id, count(*) FILTER (WHERE exact) AS n_base, min(start) FILTER (WHERE exact) AS first_word, max(start) FILTER (WHERE exact) AS last_word,
         coalesce(string_agg(DISTINCT label, ',' ORDER BY label) FILTER (WHERE exact), '') AS base_labels, string_agg(DISTINCT label, ',' ORDER BY label) AS labels, max(cover) AS score
  FROM span GROUP BY doc_id
)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word,
       coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0.0)::DOUBLE AS score
FROM wordy LEFT JOIN by_doc USING (doc_id)
"""
