"""Accuracy and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..params import IndexParams


def error_ratio(approx: DataFrame, exact: DataFrame) -> DataFrame:
    """query_id, error_ratio, returned, undefined_ranks: mean over ranks of approximate / exact distance."""
    e = exact.select("query_id", "rank", F.col("dist").alias("d0"))
    a = approx.select("query_id", "rank", F.col("dist").alias("d1"))
    both = e.join(a, ["query_id", "rank"], "left")
    ratio = F.when((F.col("d0") == 0) & (F.col("d1") == 0), 1.0).when(F.col("d0") > 0, F.col("d1") / F.col("d0"))
    return both.groupBy("query_id").agg(
        F.round(F.avg(ratio), 6).alias("error_ratio"),
        F.count("d1").alias("returned"),
        F.count(F.when((F.col("d0") == 0) & (F.col("d1") > 0), 1)).alias("undefined_ranks"),
    )


def recall(approx: DataFrame, exact: DataFrame, ties: bool = False) -> DataFrame:
    """query_id, recall: share of the exact answers found; with ties any answer within the k-th exact distance counts."""
    key = ["query_id", "series_id", "start"]
    size = exact.groupBy("query_id").agg(F.count("*").alias("size"), F.max("dist").alias("last"))
    if ties:
        hit = approx.join(size, "query_id").where("dist <= last").groupBy("query_id").agg(F.count("*").alias("hit"))
    else:
        hit = exact.join(approx.select(*key), key, "left_semi").groupBy("query_id").agg(F.count("*").alias("hit"))
    return size.join(hit, "query_id", "left").select("query_id", F.round(F.least(F.coalesce("hit", F.lit(0)), F.col("size")) / F.col("size"), 6).alias("recall"))


def missed_neighbours(approx: DataFrame, exact: DataFrame) -> DataFrame:
    key = ["query_id", "series_id", "start"]
    return exact.join(approx.select(*key), key, "left_anti").select(*key, "rank")


def recall_intersect(approx: DataFrame, exact: DataFrame) -> DataFrame:
    key = ["query_id", "series_id", "start"]
    return exact.select(*key).intersect(approx.select(*key))


def except_missed(approx: DataFrame, exact: DataFrame) -> DataFrame:
    key = ["query_id", "series_id", "start"]
    return exact.select(*key).exceptAll(approx.select(*key))


def sparsity(codes: DataFrame, p: IndexParams) -> DataFrame:
    """Share of zero weights per window, averaged. codes: column codes."""
    return codes.agg(F.round(F.avg(1 - F.size(F.array_distinct("codes")) / F.lit(float(1 << p.gram))), 6).alias("sparsity"), F.count("*").alias("windows"))


def break_even(build: Column, scan: Column, search: Column) -> Column:
    """Queries until an index pays off, in the published form; 0 or less means at once."""
    return (build - (scan - search)) / scan


def break_even_natural(build: Column, scan: Column, search: Column) -> Column:
    return F.when(scan > search, build / (scan - search))


def selectivity(candidates: DataFrame, positions: DataFrame) -> DataFrame:
    """query_id, candidates, positions, fraction. positions: query_id, positions."""
    counts = candidates.groupBy("query_id").agg(F.count("*").alias("candidates"))
    return positions.join(counts, "query_id", "left").select("query_id", F.coalesce("candidates", F.lit(0)).alias("candidates"), "positions", F.round(F.coalesce("candidates", F.lit(0)) / F.col("positions"), 6).alias("fraction"))


def timed(action) -> tuple[float, object]:
    began = time.perf_counter()
    out = action()
    return time.perf_counter() - began, out


def drain(df: DataFrame) -> float:
    """Seconds to compute every row of df without keeping any."""
    return timed(lambda: df.write.format("noop").mode("overwrite").save())[0]


def stored_bytes(spark, path: str) -> int:
    """Bytes under a path of any file system that Spark reads."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()
