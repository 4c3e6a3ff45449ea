"""License scans by diagonal voting, in DataFrame functions only.

Every rolling two-word gram of every text is hash-joined to the places where templates hold the same gram.  A hit at
text place p and template place q votes for the diagonal p - q.  Votes of one template on neighbouring diagonals are
merged (a word inserted or lost moves the rest of a notice by one), and a merged span is verified by the share of the
template's grams that it holds and by its length.  The join compares the grams themselves beside their hashes, so a
span that holds all grams of a template holds its words.

The templates are a fixed list in this file, so the broadcast side has a fixed size.  Texts never leave their scan:
only hits and one marker row per document are shuffled, by document.

Edge cases: a null or empty text has no words and no labels, score 0; repeated rows each get their result; null ids
are kept; other columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import A_TO_Z, ascii_lower, let

WORD_GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"

# Phrases of the base scan, and notices of common licenses (lower case, words only).
BASE = (("mit", "mit license"), ("apache", "apache license"), ("gpl", "general public license"))
NOTICES = (
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("apache", "licensed under the apache license version 2 0 you may not use this file except in compliance with the license"),
    ("apache", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("gpl", "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"),
    ("bsd", "bsd license"),
    ("cc", "licensed under a creative commons attribution"),
    ("cc", "licensed under cc by"),
    ("lgpl", "gnu lesser general public license"),
    ("agpl", "gnu affero general public license"),
    ("mpl", "subject to the terms of the mozilla public license"),
    ("mpl", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("boost", "boost software license"),
    ("epl", "eclipse public license"),
    ("ofl", "sil open font license"),
    ("rights-reserved", "all rights reserved"),
)
#: Words by which the diagonals of one occurrence of a notice may drift, and the share of its grams that proves it.
SLACK, COVERAGE = 4, 0.6


def template_rows() -> list[tuple[int, str, bool, int, int, str, int, int]]:
    """(template, label, is base, slack, places, gram, place of the gram, words)."""
    rows = []
    for t, (label, text) in enumerate(BASE + NOTICES):
        w = text.split()
        exact = t < len(BASE) or len(w) < 6
        grams = [(q, f"{w[q]} {w[q + 1]}") for q in range(len(w) - 1)]
        rows += [(t, label, t < len(BASE), 0 if exact else SLACK, len(grams), g, q, len(w)) for q, g in grams]
    return rows


def values_sql() -> str:
    return ", ".join(f"({t}, '{label}', {str(base).lower()}, {slack}, {places}, '{gram}', {q}, {n})" for t, label, base, slack, places, gram, q, n in template_rows())


NAMES = "tid, label, base, slack, places, gram, q, length"


def templates(spark: SparkSession) -> DataFrame:
    return spark.sql(f"SELECT {NAMES}, xxhash64(gram) AS h FROM VALUES {values_sql()} AS t({NAMES})")


def spans(docs: DataFrame, text: str = "text") -> DataFrame:
    """Verified spans: doc_id, digest, n_words, copies (repeated rows), and for each span tid, label, base, start,
    stop and score; documents without a span have one row whose tid is null."""
    grams = let(
        F.array_remove(F.split(ascii_lower(F.coalesce(F.col(text), F.lit(""))), WORD_GAP), ""),
        lambda w: F.struct(
            F.size(w).cast("long").alias("n"),
            F.concat(F.array(F.lit(None).cast("string")), F.when(F.size(w) > 1, F.transform(F.sequence(F.lit(0), F.size(w) - 2), lambda i: F.concat(F.get(w, i), F.lit(" "), F.get(w, i + 1)))).otherwise(F.array().cast("array<string>"))).alias("g"),
        ),
    )
    rows = docs.select("doc_id", F.xxhash64(text).alias("digest"), grams.alias("x")).select("doc_id", "digest", F.col("x.n").alias("n_words"), F.posexplode("x.g").alias("p", "found"))
    t = F.broadcast(templates(docs.sparkSession))
    hits = rows.join(t, (F.xxhash64("found") == t["h"]) & (F.col("found") == t["gram"]), "left").where("p = 0 OR tid IS NOT NULL")
    hits = hits.select("doc_id", "digest", "n_words", *NAMES.split(", ")[:5], "length", "q", (F.col("p") - 1 - F.col("q")).alias("diagonal"))
    doc = ["doc_id", "digest", "n_words"]
    template = ["tid", "label", "base", "slack", "places", "length"]
    votes = hits.repartition("doc_id", "digest").groupBy(*doc, *template, "diagonal", "q").agg(F.count("*").alias("copies"))
    along = W.partitionBy(*doc, *template).orderBy("diagonal", "q")
    votes = votes.withColumn("gap", F.coalesce(F.col("diagonal") - F.lag("diagonal").over(along), F.lit(0)) > F.col("slack"))
    votes = votes.withColumn("span", F.sum(F.col("gap").cast("int")).over(along.rowsBetween(W.unboundedPreceding, 0)))
    merged = votes.groupBy(*doc, *template, "span").agg(
        F.count_distinct("q").alias("n"), F.max("copies").alias("copies"), F.min(F.col("diagonal") + F.col("q")).cast("long").alias("start"), (F.max(F.col("diagonal") + F.col("q")) + 2).cast("long").alias("stop")
    )
    merged = merged.withColumn("score", F.col("n") / F.col("places"))
    sure = F.when(F.col("slack") == 0, F.col("n") == F.col("places")).otherwise((F.col("score") >= COVERAGE) & (F.col("stop") - F.col("start") <= 2 * F.col("length")))
    return merged.where(F.col("tid").isNull() | sure)


def op1_license_scan(docs: DataFrame) -> DataFrame:
    found = spans(docs)
    base = F.when(F.col("base"), F.col("start"))
    joined = lambda what: F.array_join(F.array_sort(F.collect_set(what)), ",")
    by_doc = found.groupBy("doc_id", "digest", "n_words").agg(
        F.max(F.when(F.col("tid").isNull(), F.col("copies"))).alias("copies"), F.count(base).alias("n_base"), F.min(base).alias("first_word"), F.max(base).alias("last_word"),
        joined(F.when(F.col("base"), F.col("label"))).alias("base_labels"), joined(F.col("label")).alias("labels"), F.coalesce(F.max(F.when(F.col("tid").isNotNull(), F.col("score"))), F.lit(0.0)).alias("score"),
    )
    each = by_doc.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))))
    return each.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")


OP1_SQL = rf"""
WITH t({NAMES}) AS (VALUES {values_sql()}),
d AS (SELECT row_number() OVER () AS k, doc_id, regexp_extract_all(translate(coalesce(text, ''), '{A_TO_Z}', '{A_TO_Z.lower()}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
p AS (SELECT k, unnest(range(1, len(w))) AS p, w FROM d),
h AS (SELECT DISTINCT k, t.*, p - 1 - q AS diagonal FROM p JOIN t ON gram = w[p] || ' ' || w[p + 1]),
g AS (SELECT *, coalesce(diagonal - lag(diagonal) OVER (PARTITION BY k, tid ORDER BY diagonal, q), 0) > slack AS gap FROM h),
s AS (SELECT *, sum(gap::INT) OVER (PARTITION BY k, tid ORDER BY diagonal, q) AS span FROM g),
m AS (SELECT k, tid, label, base, slack, places, length, span, count(DISTINCT q) AS n, min(diagonal + q) AS start, max(diagonal + q) + 2 AS stop FROM s GROUP BY ALL),
v AS (SELECT *, n / places AS score FROM m WHERE CASE WHEN slack = 0 THEN n = places ELSE n / places >= {COVERAGE} AND stop - start <= 2 * length END)
SELECT doc_id, len(w)::BIGINT AS n_words, count(v.k) FILTER (base)::BIGINT AS n_base, min(start) FILTER (base)::BIGINT AS first_word, max(start) FILTER (base)::BIGINT AS last_word,
  coalesce(string_agg(DISTINCT label, ',' ORDER BY label) FILTER (base), '') AS base_labels, coalesce(string_agg(DISTINCT label, ',' ORDER BY label), '') AS labels,
  coalesce(max(score), 0)::DOUBLE AS score
FROM d LEFT JOIN v USING (k) GROUP BY k, doc_id, w
"""
