"""Scans: pruned Parquet, text formats, quarantine, length filter, generator and replicator."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import shared_folder

#: Points of a generated walk that are summed together.
BLOCK = 1 << 16


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def staged(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read back, so that what is read several times is made once."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_any(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """Declared schema, never inferred; malformed fields become null."""
    options = {"header": "true"} if fmt == "csv" else {}
    return spark.read.format(fmt).options(**options).schema(schema).load(path)


def split_invalid(readings: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(good, bad) readings: a bad one has a null key or place, or a value that is null or not finite."""
    x = F.col("x").cast("double")
    fine = F.col("series_id").isNotNull() & F.col("pos").isNotNull() & x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    fine = F.coalesce(fine, F.lit(False))
    return readings.where(fine), readings.where(~fine)


def filter_long_series(series: DataFrame, query_len: int) -> DataFrame:
    return series.where(F.col("n") >= query_len)


def generate_walk(spark: SparkSession, n: int, length: int, seed: int = 42) -> DataFrame:
    """n random walks, running sums of hash-drawn normal steps (scaled to integers): the same on any cluster."""
    return walk_of(spark.range(n).select("id", F.explode(F.sequence(F.lit(0), F.lit(length - 1))).alias("pos")), seed)


def generate_for(rows: DataFrame, key: str, n: int, seed: int = 42) -> DataFrame:
    """n random walks with one point for every row of a table, dealt by its integer key."""
    dealt = rows.where(F.col(key).isNotNull()).select(F.pmod(F.col(key), F.lit(n)).cast("long").alias("id"), F.col(key).alias("_key"))
    return walk_of(dealt.select("id", (F.row_number().over(W.partitionBy("id").orderBy("_key")) - 1).alias("pos")), seed)


def walk_of(places: DataFrame, seed: int) -> DataFrame:
    """places (id, pos) -> readings of the walks that have them."""
    u = lambda k: (F.pmod(F.xxhash64("id", "pos", F.lit(seed), F.lit(k)), F.lit(1 << 40)).cast("double") + 0.5) / F.lit(float(1 << 40))
    step = F.round(F.sqrt(-2 * F.ln(u(1))) * F.cos(2 * F.lit(3.141592653589793) * u(2)) * 1000).cast("long")
    # walks are cut into blocks, summed on their own, and moved by the blocks before: no task sums a whole walk
    block = F.floor(F.col("pos") / BLOCK)
    points = places.withColumn("step", step).withColumn("block", block)
    inside = points.withColumn("sum", F.sum("step").over(W.partitionBy("id", "block").orderBy("pos")))
    totals = points.groupBy("id", "block").agg(F.sum("step").alias("t"))
    before = totals.select("id", "block", F.coalesce(F.sum("t").over(W.partitionBy("id").orderBy("block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("moved"))
    return inside.join(before, ["id", "block"]).select(F.col("id").cast("string").alias("series_id"), F.col("pos").cast("long").alias("pos"), (F.col("sum") + F.col("moved")).alias("x"))


def replicate(df: DataFrame, times: int, jitter: int = 0) -> DataFrame:
    """Readings (series_id, pos, x) repeated as new series, each copy moved by a fixed integer noise."""
    copies = F.explode(F.sequence(F.lit(0), F.lit(times - 1)))
    noise = (F.pmod(F.col("pos") * 7919 + F.col("copy") * 104729, F.lit(101)) - 50) * F.lit(jitter)
    return df.withColumn("copy", copies).select(
        F.concat_ws("#", "series_id", F.col("copy").cast("string")).alias("series_id"),
        "pos",
        (F.col("x") + F.when(F.col("copy") > 0, noise).otherwise(0)).alias("x"),
    )
