"""SQL front door: views, SQL functions and table functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from .handle import IndexHandle


@udtf(returnType="offset int, vals array<bigint>")
class SlidingWindows:
    """sliding_windows(values, w): one row per one-step window."""

    def eval(self, values: list, w: int):
        for i in range(len(values) - w + 1):
            yield i, values[i : i + w]


def register(spark: SparkSession, series: DataFrame | None = None, handle: IndexHandle | None = None) -> None:
    """Temporary views series, local_index, global_index and the functions ed2, ed, hamming, jaccard, sliding_windows."""
    if series is not None:
        series.createOrReplaceTempView("series")
    if handle is not None:
        handle.local.createOrReplaceTempView("local_index")
        handle.glob.createOrReplaceTempView("global_index")
    spark.udtf.register("sliding_windows", SlidingWindows)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ed2(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BIGINT RETURN aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0L, (s, d) -> s + d)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ed(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE RETURN sqrt(CAST(ed2(a, b) AS DOUBLE))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION hamming(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS INT RETURN aggregate(zip_with(a, b, (x, y) -> CASE WHEN x = y THEN 0 ELSE 1 END), 0, (s, d) -> s + d)")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION jaccard(a MAP<INT, INT>, b MAP<INT, INT>) RETURNS DOUBLE RETURN "
        "aggregate(map_values(map_zip_with(a, b, (k, x, y) -> least(coalesce(x, 0), coalesce(y, 0)))), 0, (s, v) -> s + v) / "
        "aggregate(map_values(map_zip_with(a, b, (k, x, y) -> greatest(coalesce(x, 0), coalesce(y, 0)))), 0, (s, v) -> s + v)"
    )


@udtf(returnType="offset int, table_id int, bucket bigint")
class QueryKeys:
    """query_keys(q, params): keys of every one-step window of a query under index parameters given as JSON."""

    def eval(self, q: list, params: str):
        import numpy as np

        from ..functions import kernel as K
        from ..params import IndexParams

        p, x = IndexParams.from_json(params), np.array(q or [], dtype=np.int64)
        if len(x) >= p.window:
            bucket, used = K.keys_of_bits(K.query_bits(x, p), p)
            for n, t in zip(*np.nonzero(used), strict=True):
                yield int(n), int(t), int(bucket[n, t])


def register_search(spark: SparkSession, handle: IndexHandle, series: DataFrame) -> None:
    """knn_subsequences(q, k): rank, series_id, start, dist over a written index; sketch(vals) and grams(vals) under its parameters."""
    register(spark, series, handle)
    p = handle.params
    spark.udtf.register("query_keys", QueryKeys)
    weights = "array(" + ", ".join(f"{x}L" for x in p.filter) + ")"
    dot = f"aggregate(zip_with(slice(vals, z * {p.step} + 1, {p.filter_len}), {weights}, (x, y) -> x * y), 0L, (s, d) -> s + d)"
    level = "0" if p.normalize == "none" else f"CAST(aggregate(vals, 0L, (s, x) -> s + x) AS DOUBLE) * {sum(p.filter)}"
    scale = "" if p.normalize == "none" else f" * {float(p.window)}D"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sketch(vals ARRAY<BIGINT>) RETURNS ARRAY<INT> RETURN transform(sequence(0, {p.n_bits - 1}), z -> CASE WHEN {dot}{scale} >= {level} THEN 1 ELSE 0 END)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION grams(bits ARRAY<INT>) RETURNS ARRAY<INT> RETURN transform(sequence(0, {p.n_grams - 1}), j -> aggregate(slice(bits, j + 1, {p.gram}), 0, (s, x) -> s * 2 + x))")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION knn_subsequences(q ARRAY<BIGINT>, k INT) RETURNS TABLE(rank INT, series_id STRING, start BIGINT, dist DOUBLE) RETURN "
        "SELECT rank, series_id, start, sqrt(CAST(d2 AS DOUBLE)) FROM (SELECT row_number() OVER (ORDER BY d2, series_id, start) AS rank, * FROM ("
        "SELECT c.series_id, c.start, ed2(slice(s.values, CAST(c.start AS INT) + 1, size(knn_subsequences.q)), knn_subsequences.q) AS d2 FROM ("
        f"SELECT DISTINCT l.series_id, CAST(l.chunk_no AS BIGINT) * {p.window} - w.offset AS start FROM query_keys(knn_subsequences.q, '{p.to_json()}') w JOIN local_index l ON l.table_id = w.table_id AND l.bucket = w.bucket"
        ") c JOIN series s ON s.series_id = c.series_id WHERE c.start >= 0 AND c.start + size(knn_subsequences.q) <= s.n)) WHERE rank <= knn_subsequences.k"
    )


def epsilon_ladder(spark: SparkSession, eps0: float, widest: float) -> DataFrame:
    """Doubling radii up to a bound, by a recursive query."""
    return spark.sql(f"WITH RECURSIVE e(eps) AS (SELECT CAST({eps0} AS DOUBLE) UNION ALL SELECT eps * 2 FROM e WHERE eps < {widest}) SELECT eps FROM e")
