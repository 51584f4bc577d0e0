"""Streams of readings: event-time windows, deduplication, stateful chunks, probes and interval joins."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import kernel as K
from ..params import IndexParams
from ..session import shared_folder

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def with_event_time(df: DataFrame, delay: str) -> DataFrame:
    """Zone-free times cannot carry a watermark: cast, then declare it."""
    return df.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream of files."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def _cents():
    return F.round(F.col("value") * 100).cast("long")


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    g = events.groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.sum(_cents()).alias("cents"))
    return g.select("event_type", F.unix_micros("window.start").alias("start"), "n", "cents")


def sliding(events: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    g = events.groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n"), F.sum(_cents()).alias("cents"))
    return g.select("event_type", F.unix_micros("window.start").alias("start"), "n", "cents")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    g = events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"), F.sum(_cents()).alias("cents"))
    return g.select("user_id", F.unix_micros("session_window.start").alias("start"), "n", "cents")


def dedup(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def interval_join(events: DataFrame, left: str, right: str, within: str = "10 minutes") -> DataFrame:
    """Pairs of a left and a right event of one user, right at most `within` after left."""
    a = events.where(F.col("event_type") == left).select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("left_id"))
    b = events.where(F.col("event_type") == right).select(F.col("user_id").alias("u"), F.col("ts").alias("t2"), F.col("event_id").alias("right_id"))
    return a.join(b, F.expr(f"user_id = u and t2 >= t1 and t2 <= t1 + interval {within}")).select("user_id", "left_id", "right_id")


def stream_chunks(events: DataFrame, key: str, w: int) -> DataFrame:
    """Disjoint windows of w points of each key's running sum, out as soon as the watermark has passed their last reading.

    State per key: the readings that may still be preceded by late ones, the
    open tail of less than w points, the running sum and the next chunk number.
    Readings of equal time are ordered by event_id.
    """

    def step(k, frames, state: GroupState):
        buffered, tail, base, number = state.get if state.exists else ([], [], 0, 0)
        buffered = [tuple(x) for x in buffered]
        for f in frames:
            buffered += [(int(t), int(i), int(x)) for t, i, x in zip(f["at"], f["event_id"], f["step"], strict=True)]
        buffered.sort()
        mark = state.getCurrentWatermarkMs() * 1000
        ready = [b for b in buffered if b[0] <= mark]
        buffered = buffered[len(ready) :]
        tail, out = list(tail), []
        for _, _, x in ready:
            base += x
            tail.append(base)
            if len(tail) == w:
                out.append((str(k[0]), number, tail))
                tail, number = [], number + 1
        state.update(([list(b) for b in buffered], tail, base, number))
        if buffered:
            state.setTimeoutTimestamp(max(buffered[0][0] // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["series_id", "chunk_no", "vals"])

    rows = events.select(F.col(key).cast("string").alias("series_id"), "ts", F.unix_micros("ts").alias("at"), "event_id", (_cents() - 5000).alias("step"))
    return rows.groupBy("series_id").applyInPandasWithState(
        step, "series_id string, chunk_no int, vals array<long>", "buffered array<array<long>>, tail array<long>, base long, number int", "append", GroupStateTimeout.EventTimeTimeout
    )


def chunk_keys(chunks: DataFrame, p: IndexParams) -> DataFrame:
    """Keys of chunks (series_id, chunk_no, vals), batch or stream."""
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x = np.array(batch.column("vals").to_pylist(), dtype=np.int64)
            bucket, used = K.keys_of_bits(K.window_bits(x, p), p)
            r, t = np.nonzero(used)
            yield pa.RecordBatch.from_arrays(
                [batch.column("series_id").take(pa.array(r)), batch.column("chunk_no").take(pa.array(r)), pa.array(t.astype(np.int32)), pa.array(bucket[r, t])],
                names=["series_id", "chunk_no", "table_id", "bucket"],
            )

    return chunks.select("series_id", "chunk_no", "vals").mapInArrow(run, "series_id string, chunk_no int, table_id int, bucket long")


def probe(chunks: DataFrame, local: DataFrame, p: IndexParams) -> DataFrame:
    """Arriving chunks that share a bucket with indexed ones (stream-static join)."""
    keys = chunk_keys(chunks, p)
    return keys.join(local.select("table_id", "bucket", F.col("series_id").alias("near_id"), F.col("chunk_no").alias("near_no")), ["table_id", "bucket"]).select("series_id", "chunk_no", "near_id", "near_no", "table_id")


def bucket_sizes(local: DataFrame) -> DataFrame:
    """Indexed chunks of every bucket: table_id, bucket, near."""
    return local.groupBy("table_id", "bucket").agg(F.count("*").alias("near"))


def probe_buckets(chunks: DataFrame, sizes: DataFrame, p: IndexParams) -> DataFrame:
    """Buckets that arriving chunks share with indexed ones: series_id, chunk_no, table_id, bucket, near (indexed chunks in it).

    One row for each chunk and table, not for each pair: whom a bucket holds,
    the local index says once for all chunks that meet there.
    """
    return chunk_keys(chunks, p).join(sizes, ["table_id", "bucket"]).select("series_id", "chunk_no", "table_id", "bucket", "near")


def append_to(path: str, p: IndexParams):
    """foreachBatch sink: keys of arriving chunks, appended as a new directory per micro-batch."""

    def write(batch: DataFrame, epoch: int) -> None:
        chunk_keys(batch, p).withColumn("batch", F.lit(epoch)).write.mode("overwrite").parquet(f"{path}/epoch={epoch}")

    return write


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All rows of a finite stream, written to the shared folder batch by batch and read back; a batch done twice replaces itself."""
    spark = stream.sparkSession
    path = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, epoch: int) -> None:
        where = f"{path}/out" if mode == "complete" else f"{path}/out/epoch={epoch}"
        batch.write.mode("overwrite").parquet(where)

    q = stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(f"{path}/out")


def late_rows(query) -> int:
    """Rows that the watermark dropped, over all progress kept."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for s in p["stateOperators"])
