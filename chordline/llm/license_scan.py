"""License scan by diagonal voting, in DataFrame functions only.

Every rolling word pair of every text is hashed and joined to the (broadcast,
fixed) table of template positions. Hits of one template vote for the diagonal
text position - template position; neighbouring diagonals, which an inserted
or dropped word splits, merge into one span; a span counts when it covers
enough distinct template positions closely enough. A template has at most 63 word
pairs, so the positions hit fit in one bitmap. Base phrases are templates
whose diagonal must carry every one of their word pairs.

One scan, one shuffle of hits (summed before it) and of one row per document.

Defined results: null and empty texts have 0 words and no labels; repeated rows
give one result row each; null doc_id is kept. Other input columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

# Base phrases and the labels they give.
BASE_PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

# Well-known public notices, matched word by word; the label of each.
NOTICES = {
    "apache-notice": "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0",
    "apache-line": "licensed under the apache license version 2 0",
    "bsd-text": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "gpl-line": "this work is licensed under the gnu general public license version 3",
    "gpl-notice": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "mit-line": "released under the mit license",
    "mit-text": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software",
    "mpl-notice": "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at",
}

SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Diagonals at most this far apart are neighbours.
DRIFT = 3
#: Share of a notice's word pairs that a span must cover, and of its own length.
COVERAGE, DENSITY = 0.6, 0.5


def template_rows() -> list[tuple[str, str, int, int, str, str]]:
    """(label, kind, number of pairs, position, word, next word) of every word pair of every template."""
    out = []
    for kind, texts in (("base", {v: k for k, v in BASE_PHRASES.items()}), ("notice", NOTICES)):
        for label, text in texts.items():
            words = text.split()
            out += [(label, kind, len(words) - 1, i, a, b) for i, (a, b) in enumerate(zip(words, words[1:], strict=False))]
    return out


def _templates(spark: SparkSession) -> DataFrame:
    rows = spark.createDataFrame(template_rows(), "template string, kind string, pairs int, at int, word string, after string")
    bit = F.expr("shiftleft(1L, at)")
    return F.broadcast(rows.select("template", "kind", "pairs", "at", bit.alias("bit"), F.xxhash64("word", "after").alias("pair")))


def scan_licenses(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text) -> doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    labels holds the base labels and those of the notices found; score is 1
    with a base phrase, else the best coverage of a notice, else 0.
    """
    text = F.translate(F.coalesce("text", F.lit("")), UPPER, LOWER)
    words = F.filter(F.split(text, SEPARATORS), lambda w: w != "")
    rows = docs.select(F.col("doc_id").alias("doc"), F.xxhash64("text").alias("body"), words.alias("words"))
    pairs = F.transform("words", lambda w, i: F.xxhash64(w, F.get("words", i + 1)))
    # the null in front joins nothing and stands for the row itself
    marked = F.concat(F.array(F.lit(None).cast("long")), pairs)
    grams = rows.select("doc", "body", F.size("words").alias("n_words"), F.posexplode(marked).alias("place", "pair"))
    key = ["doc", "body", "n_words"]
    votes = (
        grams.join(_templates(docs.sparkSession), "pair", "left")
        .select(*key, "template", "kind", "pairs", "bit", (F.col("place") - 1).alias("place"), (F.col("place") - 1 - F.col("at")).alias("diagonal"))
        .groupBy(*key, "template", "kind", "pairs", "diagonal")
        .agg(F.sum(F.when(F.col("place") < 0, 1).otherwise(0)).alias("copies"), F.min("place").alias("lo"), F.max("place").alias("hi"), F.expr("bit_or(bit)").alias("bits"))
    )
    along = W.partitionBy(*key, "template").orderBy("diagonal")
    past = along.rowsBetween(W.unboundedPreceding, -1)
    # a gap between diagonals, or a long one in the text, starts a new span
    apart = (F.col("diagonal") - F.lag("diagonal").over(along) > DRIFT) | (F.col("lo") - F.max("hi").over(past) > F.col("pairs"))
    placed = (F.col("kind") == "base") & (F.bit_count("bits") == F.col("pairs"))
    spans = (
        votes.withColumn("new", F.when(apart, 1).otherwise(0))
        .withColumn("span", F.sum("new").over(along.rowsBetween(W.unboundedPreceding, 0)))
        .groupBy(*key, "template", "kind", "pairs", "span")
        .agg(
            F.sum("copies").alias("copies"),
            F.count(F.when(placed, 1)).alias("n_base"),
            F.min(F.when(placed, F.col("diagonal"))).alias("first_word"),
            F.max(F.when(placed, F.col("diagonal"))).alias("last_word"),
            F.bit_count(F.expr("bit_or(bits)")).alias("covered"),
            (F.max("hi") - F.min("lo") + 1).alias("length"),
        )
    )
    kept = (F.col("kind") == "notice") & (F.col("covered") >= COVERAGE * F.col("pairs")) & (F.col("covered") >= DENSITY * F.col("length"))
    found = spans.groupBy(*key).agg(
        F.sum("copies").alias("copies"),
        F.sum("n_base").alias("n_base"),
        F.min("first_word").cast("long").alias("first_word"),
        F.max("last_word").cast("long").alias("last_word"),
        F.array_sort(F.collect_set(F.when(F.col("n_base") > 0, F.col("template")))).alias("base"),
        F.array_sort(F.collect_set(F.when((F.col("n_base") > 0) | kept, F.col("template")))).alias("all"),
        F.max(F.when(kept, F.col("covered") / F.col("pairs"))).alias("best"),
    )
    return found.select(
        F.col("doc").alias("doc_id"),
        F.col("n_words").cast("long").alias("n_words"),
        "n_base", "first_word", "last_word",
        F.array_join("base", ",").alias("base_labels"),
        F.array_join("all", ",").alias("labels"),
        F.when(F.col("n_base") > 0, F.lit(1.0)).otherwise(F.coalesce("best", F.lit(0.0))).alias("score"),
        F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("copy"),
    ).drop("copy")


def oracle(table: str = "documents") -> str:
    """The same rows in DuckDB SQL."""
    values = ", ".join(f"('{t}', '{k}', {p}, {at}, '{a}', '{b}')" for t, k, p, at, a, b in template_rows())
    return f"""
WITH tmpl(template, kind, pairs, pos, word, after) AS (VALUES {values}),
docs AS (SELECT row_number() OVER () AS rid, doc_id,
  list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda w: w <> '') AS words FROM {table}),
grams AS (SELECT rid, i - 1 AS place, words[i] AS word, words[i + 1] AS after FROM (SELECT rid, words, unnest(range(1, len(words))) AS i FROM docs)),
votes AS (SELECT rid, template, kind, pairs, place - pos AS diagonal, min(place) AS lo, max(place) AS hi, list(DISTINCT pos) AS ats
  FROM grams JOIN tmpl USING (word, after) GROUP BY ALL),
edges AS (SELECT *, CASE WHEN diagonal - lag(diagonal) OVER w > {DRIFT} OR lo - max(hi) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) > pairs THEN 1 ELSE 0 END AS new
  FROM votes WINDOW w AS (PARTITION BY rid, template ORDER BY diagonal)),
numbered AS (SELECT *, sum(new) OVER (PARTITION BY rid, template ORDER BY diagonal ROWS UNBOUNDED PRECEDING) AS span FROM edges),
spans AS (SELECT rid, template, kind, pairs, span,
  count(*) FILTER (kind = 'base' AND len(ats) = pairs) AS n_base,
  min(diagonal) FILTER (kind = 'base' AND len(ats) = pairs) AS first_word,
  max(diagonal) FILTER (kind = 'base' AND len(ats) = pairs) AS last_word,
  len(list_distinct(flatten(list(ats)))) AS covered, max(hi) - min(lo) + 1 AS length FROM numbered GROUP BY ALL),
marked AS (SELECT *, kind = 'notice' AND covered >= {COVERAGE} * pairs AND covered >= {DENSITY} * length AS kept FROM spans),
found AS (SELECT rid, sum(n_base) AS n_base, min(first_word) AS first_word, max(last_word) AS last_word,
  string_agg(DISTINCT template, ',' ORDER BY template) FILTER (n_base > 0) AS base_labels,
  string_agg(DISTINCT template, ',' ORDER BY template) FILTER (n_base > 0 OR kept) AS labels,
  max(covered::DOUBLE / pairs) FILTER (kept) AS best FROM marked GROUP BY rid)
SELECT doc_id, len(words)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word,
  coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels,
  CASE WHEN n_base > 0 THEN 1.0::DOUBLE ELSE coalesce(best, 0.0)::DOUBLE END AS score
FROM docs LEFT JOIN found USING (rid)"""
