"""Small helpers that every operator of this subpackage uses."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Used only where a session on one machine names no shared folder, as in tests.
LOCAL_FOLDER = "file:///tmp/checkpoints"


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; a cluster that names none is an error."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    set_before = spark.sparkContext._jsc.sc().getCheckpointDir()
    if set_before.isDefined():
        return set_before.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return LOCAL_FOLDER


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends, lost executors cost nothing already done."""
    path = f"{shared_folder(df.sparkSession)}/staged-{uuid.uuid4().hex}-{name}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def unstage(*frames: DataFrame) -> None:
    """Delete staged tables that nothing reads any more."""
    for df in frames:
        path = getattr(df, "staged_at", None)
        if path:
            spark = df.sparkSession
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def remainder(doc_id: Column, m: int) -> Column:
    """crc32(doc_id as text) mod m; null ids count as the empty text."""
    text = F.coalesce(doc_id.cast("string"), F.lit(""))
    return F.crc32(text.cast("binary")) % F.lit(m)


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def bounded_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Rows per Arrow batch between Spark and Python, so that batches of long texts stay small. A setting of the session at run time."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


#: Keys up to which the cuts of a sample are broadcast; beyond it they meet the rows in a salted join.
BROADCAST_CUTS, SALTS = 100_000, 64


def hash_sample(rows: DataFrame, key: str, most: int) -> DataFrame:
    """At most `most` distinct rows (doc_id, key) of every key, those of smallest hash.

    Every row meets its key's count by broadcast, or in a join salted by the
    row's hash, and is thinned there to about four times what is wanted. Only
    what is left is dealt by key, so a hot key never fills a task.
    """
    h = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 40))
    counts = rows.groupBy(key).agg(F.count("*").alias("_n"))
    hashed = rows.select("doc_id", key, h.alias("_h"))
    if counts.limit(BROADCAST_CUTS + 1).count() <= BROADCAST_CUTS:
        met = hashed.join(F.broadcast(counts), key)
    else:
        salted = counts.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        met = hashed.withColumn("_s", F.pmod(F.col("_h"), F.lit(SALTS)).cast("int")).join(salted, [key, "_s"])
    near = met.where(F.col("_h") <= F.least(F.lit(1.0), F.lit(4.0 * most) / F.col("_n")) * F.lit(float(1 << 40)))
    order = Window.partitionBy(key).orderBy("_h", "doc_id")
    return near.select("doc_id", key, "_h").distinct().withColumn("_at", F.row_number().over(order)).where(F.col("_at") <= most).select("doc_id", key)
