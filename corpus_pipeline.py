"""Corpus pipeline over documents: language ID, quality, near-duplicates, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows that the stage
before it kept; every stage's rows are written as Parquet and read again. All
stages but the last return the columns of documents.

Defined results: documents whose text is null, empty or without a letter go in
the first stage; repeated rows pass or go alike in the first two and are one
document in the third; null ids, languages and sources pass as they are; other
columns of the input are ignored; empty tables give empty results; with nothing
to learn from, all texts with a letter pass the first stage and all the second.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chordline.llm import best_fit_packing, language_id, ngram_join, quality_mil
from chordline.llm._common import bounded_batches, remainder, staged, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: A document is rejected when no language reaches this mean probability, or when its text has no letter.
LEAST_LANGUAGE = 0.3


def keep_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents without a recognised language."""
    bounded_batches(spark)
    net = language_id.learn(docs.where(remainder(F.col("doc_id"), 5) != 0).select("doc_id", "text", "lang"))
    if net is None:
        return docs.select(*COLUMNS).where(F.col("text").rlike(r"\p{L}"))
    named = language_id.identify(docs.select(*COLUMNS), net, *COLUMNS[1:])
    return named.where((F.col("lang_pred") != language_id.UNKNOWN) & (F.col("score") >= LEAST_LANGUAGE)).select(*COLUMNS)


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that the quality classifier scores below its threshold."""
    bounded_batches(spark)
    labels = table(spark, sf_dir, "labels", "doc_id", "quality")
    net = quality_mil.learn(docs.where(remainder(F.col("doc_id"), 5) != 0).select("doc_id", "text"), labels)
    scored = quality_mil.score(docs.select(*COLUMNS), net, *COLUMNS[1:])
    return scored.where(F.col("score") >= quality_mil.KEEP_AT).select(*COLUMNS)


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one row of every near-duplicate group: that of the smallest doc_id, nulls last.

    The decision is by row, not by doc_id: rows of one doc_id with other texts
    are other documents, rows alike in all columns are copies of one. Rows
    without words are in no group and all stay.
    """
    bounded_batches(spark)
    docs = docs.select(*COLUMNS).withColumn("_key", F.xxhash64("doc_id", "text")).withColumn("_tie", F.xxhash64("lang", "source", "n_chars"))
    groups = ngram_join.jaccard_components(docs.select(F.col("_key").alias("doc_id"), "text"))
    member = groups.where("n_shingles > 0").select(F.col("doc_id").alias("_key"), F.col("component_id").alias("_group")).distinct()
    rows = docs.groupBy("doc_id", "_key", "_tie").agg(F.count("*").alias("_n")).join(member, "_key", "left")
    least = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "_key", "_tie", "_n")).alias("r")
    first = rows.where("_group is not null").groupBy("_group").agg(least).select("r._key", "r._tie", (F.col("r._n") > 1).alias("_many"))
    stay = staged(first.union(rows.where("_group is null").select("_key", "_tie", F.lit(False))), "stay")
    once = docs.join(stay.where("not _many"), ["_key", "_tie"]).select(*COLUMNS)
    # only rows alike in all columns are dealt here
    return once.union(docs.join(stay.where("_many"), ["_key", "_tie"]).select(*COLUMNS).distinct())


def pack_bins(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Place every kept token in a bin."""
    bounded_batches(spark)
    return best_fit_packing.pack(docs.select("doc_id", "text", "source"))


STAGES = [
    ("language_id", keep_languages),
    ("quality_classifier", keep_quality),
    ("ngram_jaccard_join", keep_one_of_each_group),
    ("best_fit_packing", pack_bins),
]

#: Trained stages have no SQL form; tests compare the run with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", *COLUMNS)
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
