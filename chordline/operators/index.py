"""Layout, chunks, and the two tiers of the index."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


from ..functions import expressions as X
from ..functions import kernel as K
from ..params import IndexParams


def part_of(series_id: Column, n_parts: int, by_number: bool = False) -> Column:
    """Logical partition of a series; by_number only where another engine has to agree."""
    return F.pmod(series_id.cast("long") if by_number else F.xxhash64(series_id), F.lit(n_parts)).cast("int")


def layout(series: DataFrame, n_parts: int, by_number: bool = False) -> DataFrame:
    """series -> part_id, slot, series_id, n: where each record lies; slots are dense inside a part."""
    order = F.col("series_id").cast("long") if by_number else F.col("series_id")
    placed = series.select(part_of(F.col("series_id"), n_parts, by_number).alias("part_id"), "series_id", "n")
    slot = F.row_number().over(W.partitionBy("part_id").orderBy(order)) - 1
    return placed.select("part_id", slot.cast("int").alias("slot"), "series_id", "n")


def place(series: DataFrame, n_parts: int, by_number: bool = False) -> DataFrame:
    """series with part_id and slot: one exchange by part, after which store and index are built without another."""
    order = F.col("series_id").cast("long") if by_number else F.col("series_id")
    slot = F.row_number().over(W.partitionBy("part_id").orderBy(order)) - 1
    placed = series.withColumn("part_id", part_of(F.col("series_id"), n_parts, by_number))
    return placed.select("part_id", slot.cast("int").alias("slot"), "series_id", "n", "values")


def _placed(series: DataFrame, n_parts: int, by_number: bool) -> DataFrame:
    return series if "part_id" in series.columns else place(series, n_parts, by_number)


def organise(series: DataFrame, n_parts: int, seg_len: int, by_number: bool = False) -> DataFrame:
    """series -> segments (part_id, slot, series_id, seg_no, vals): the record store, the last piece shorter."""
    cut = F.transform(F.sequence(F.lit(0), F.floor((F.col("n") - 1) / seg_len).cast("int")), lambda i: F.slice("values", i * seg_len + 1, seg_len))
    return _placed(series, n_parts, by_number).where("n > 0").select("part_id", "slot", "series_id", F.posexplode(cut).alias("seg_no", "vals"))


def fetch_segments(store: DataFrame, keys: DataFrame) -> DataFrame:
    """Segments of keys (part_id, slot, seg_no): an equi-join that prunes parts."""
    return store.join(keys, ["part_id", "slot", "seg_no"], "left_semi")


def chunk_disjoint(series: DataFrame, w: int) -> DataFrame:
    """Disjoint windows of w points; the rest of a series is dropped."""
    whole = F.floor(F.col("n") / w).cast("int")
    cut = F.transform(F.sequence(F.lit(0), whole - 1), lambda i: F.slice("values", i * w + 1, w))
    return series.where(F.col("n") >= w).select("series_id", F.posexplode(cut).alias("chunk_no", "vals"))


def chunk_enumerate(series: DataFrame, w: int) -> DataFrame:
    """A window at every start: the costly alternative."""
    cut = F.transform(F.sequence(F.lit(0), (F.col("n") - w).cast("int")), lambda i: F.slice("values", i + 1, w))
    return series.where(F.col("n") >= w).select("series_id", F.posexplode(cut).alias("start", "vals"))


def chunk_sliding(queries: DataFrame, w: int) -> DataFrame:
    """One-step windows of queries (query_id, q)."""
    cut = F.transform(F.sequence(F.lit(0), F.size("q") - w), lambda i: F.slice("q", i + 1, w))
    return queries.where(F.size("q") >= w).select("query_id", F.posexplode(cut).alias("offset", "vals"))


def sketched(chunks: DataFrame, p: IndexParams) -> DataFrame:
    """Adds codes, loads and signature columns with built-in functions only."""
    out = X.hold(chunks, "bits", X.sketch_expr(F.col("vals"), p))
    out = X.hold(out, "codes", X.gram_codes_expr(F.col("bits"), p))
    out = X.hold(out, "loads", X.bin_loads_expr(F.col("codes"), p))
    return X.hold(out, "signature", X.signature_expr(F.col("codes"), F.col("loads"), p))


def keys_by_expressions(chunks: DataFrame, p: IndexParams, *ids: str) -> DataFrame:
    done = sketched(chunks, p).select(*ids, X.band_keys_expr(F.col("loads"), F.col("signature"), p).alias("keys"))
    return done.select(*ids, F.inline("keys")).drop("full")


def _series_rows(batch, p: IndexParams, enumerate_all: bool):
    """(row, chunk number, table, bucket) arrays of one batch of series."""
    col = batch.column("values")
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    rows, numbers, tables, buckets = [], [], [], []
    for r in range(batch.num_rows):
        v = col[r].values
        if v is None:
            continue
        x = v.to_numpy(zero_copy_only=False)
        if len(x) < p.window:
            continue
        if enumerate_all:
            bits = K.query_bits(x, p)
        else:
            k = len(x) // p.window
            bits = K.window_bits(x[: k * p.window].reshape(k, p.window), p)
        bucket, used = K.keys_of_bits(bits, p)
        n, t = np.nonzero(used)
        rows.append(np.full(len(n), r))
        numbers.append(n)
        tables.append(t)
        buckets.append(bucket[n, t])
    empty = np.empty(0, dtype=np.int64)
    return [np.concatenate(x) if x else empty for x in (rows, numbers, tables, buckets)]


def build_local(series: DataFrame, p: IndexParams, n_parts: int, by_number: bool = False, enumerate_all: bool = False) -> DataFrame:
    """series, placed or not -> local index entries: one Python crossing from values to keys, no exchange after the placing.

    enumerate_all indexes a window at every start instead of disjoint ones.
    """
    return build_locals(series, [p], n_parts, by_number, enumerate_all).drop("index_id")


def build_locals(series: DataFrame, params: list[IndexParams], n_parts: int, by_number: bool = False, enumerate_all: bool = False) -> DataFrame:
    """Entries of several indexes in one pass over the values; index_id is the place in params."""

    def run(batches):
        for batch in batches:
            for i, p in enumerate(params):
                rows, numbers, tables, buckets = _series_rows(batch, p, enumerate_all)
                take = pa.array(rows)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(rows), i, dtype=np.int32)), *(batch.column(c).take(take) for c in ("series_id", "part_id", "slot")),
                     pa.array(numbers.astype(np.int32)), pa.array(tables.astype(np.int32)), pa.array(buckets.astype(np.int64))],
                    names=["index_id", "series_id", "part_id", "slot", "chunk_no", "table_id", "bucket"],
                )

    placed = _placed(series, n_parts, by_number).select("part_id", "slot", "series_id", "values")
    return placed.mapInArrow(run, "index_id int, series_id string, part_id int, slot int, chunk_no int, table_id int, bucket long")


def count_entries(series: DataFrame, p: IndexParams, enumerate_all: bool = False) -> DataFrame:
    """table_id, entries: what build_local would give, counted where the entries are made."""

    def run(batches):
        for batch in batches:
            tables = np.zeros(p.bands, dtype=np.int64)
            for r in range(batch.num_rows):
                tables += np.bincount(_series_rows(batch.slice(r, 1), p, enumerate_all)[2], minlength=p.bands)
            t = np.flatnonzero(tables)
            yield pa.RecordBatch.from_arrays([pa.array(t.astype(np.int32)), pa.array(tables[t])], names=["table_id", "n"])

    counted = series.select("values").mapInArrow(run, "table_id int, n long")
    return counted.groupBy("table_id").agg(F.sum("n").alias("entries"))


def write_local(local: DataFrame, path: str) -> None:
    """One directory per part, entries sorted by key so that they delta-code well."""
    order = ["table_id", "bucket", "slot", "chunk_no"]
    local.repartition("part_id").sortWithinPartitions("part_id", *order).write.mode("overwrite").partitionBy("part_id").parquet(path)


def build_global(local: DataFrame) -> DataFrame:
    """(table_id, bucket) -> sorted part ids; the distinct keys of each part are combined before the exchange."""
    return local.groupBy("table_id", "bucket").agg(F.array_sort(F.collect_set("part_id")).alias("parts"))


def merge_global(a: DataFrame, b: DataFrame) -> DataFrame:
    """Union of two global indexes by key."""
    both = a.select("table_id", "bucket", "parts").unionByName(b.select("table_id", "bucket", "parts"))
    return both.groupBy("table_id", "bucket").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("parts")))).alias("parts"))


def encode_ranges(glob: DataFrame) -> DataFrame:
    """Part ids of each key as runs (lo, hi)."""
    ids = glob.select("table_id", "bucket", F.posexplode("parts").alias("at", "id"))
    runs = ids.groupBy("table_id", "bucket", (F.col("id") - F.col("at")).alias("g")).agg(F.min("id").alias("lo"), F.max("id").alias("hi"))
    return runs.groupBy("table_id", "bucket").agg(F.array_sort(F.collect_list(F.struct("lo", "hi"))).alias("ranges"))


def encode_bitmap(glob: DataFrame) -> DataFrame:
    """Part ids of each key as 32-bit words from the first word used to the last."""
    word = F.floor(F.col("id") / 32).cast("int")
    ids = glob.select("table_id", "bucket", F.explode("parts").alias("id")).withColumn("word", word)
    words = ids.groupBy("table_id", "bucket", "word").agg(F.bit_or(F.expr("shiftleft(1L, cast(id % 32 as int))")).alias("bits"))
    packed = words.groupBy("table_id", "bucket").agg(F.min("word").alias("first"), F.max("word").alias("last"), F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("m"))
    return packed.select(
        "table_id", "bucket", "first",
        F.transform(F.sequence("first", "last"), lambda i: F.coalesce(F.element_at("m", i), F.lit(0).cast("long"))).alias("words"),
    )


def compress(glob: DataFrame) -> DataFrame:
    """The smaller encoding of each entry; runs on a tie."""
    both = glob.select("table_id", "bucket", "parts").join(encode_ranges(glob), ["table_id", "bucket"]).join(encode_bitmap(glob), ["table_id", "bucket"])
    run_bytes, map_bytes = F.size("ranges") * 8, F.size("words") * 4 + 4
    runs = run_bytes <= map_bytes
    return both.select(
        "table_id", "bucket", F.size("parts").alias("n_parts"),
        F.when(runs, "range").otherwise("bitmap").alias("encoding"),
        F.least(run_bytes, map_bytes).alias("bytes"),
        F.when(runs, F.col("ranges")).alias("ranges"), F.when(~runs, F.col("words")).alias("words"), "first",
    )


def decode(packed: DataFrame) -> DataFrame:
    """Encoded global index -> one row per (table_id, bucket, part_id)."""
    from_runs = packed.where("encoding = 'range'").select("table_id", "bucket", F.explode("ranges").alias("r")).select("table_id", "bucket", F.explode(F.sequence("r.lo", "r.hi")).alias("part_id"))
    words = packed.where("encoding = 'bitmap'").select("table_id", "bucket", "first", F.posexplode("words").alias("at", "bits"))
    bits = words.select("table_id", "bucket", "first", "at", "bits", F.explode(F.sequence(F.lit(0), F.lit(31))).alias("i")).where("(shiftright(bits, i) & 1) = 1")
    return from_runs.union(bits.select("table_id", "bucket", ((F.col("first") + F.col("at")) * 32 + F.col("i")).cast("int").alias("part_id")))


