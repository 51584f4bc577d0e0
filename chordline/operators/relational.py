"""Relational operators around the methods, each a plain DataFrame composition."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_grid(events: DataFrame, step: str = "hour") -> DataFrame:
    """Last reading at or before every grid time, per event type: event_type, slot, value.

    Readings and grid points are merged and the last value carried forward, so no range join is needed.
    """
    e = events.select("event_type", F.col("ts").cast("timestamp_ntz").alias("ts"), "event_id", F.round("value", 2).alias("value"))
    span = e.groupBy("event_type").agg(F.date_trunc(step, F.min("ts").cast("timestamp")).alias("lo"), F.date_trunc(step, F.max("ts").cast("timestamp")).alias("hi"))
    grid = span.select("event_type", F.explode(F.sequence("lo", "hi", F.expr(f"interval 1 {step}"))).alias("ts"))
    both = e.select("event_type", F.col("ts").cast("timestamp").alias("ts"), "event_id", "value", F.lit(0).alias("is_grid")).unionByName(
        grid.select("event_type", "ts", F.lit(2**62).alias("event_id"), F.lit(None).cast("double").alias("value"), F.lit(1).alias("is_grid"))
    )
    order = W.partitionBy("event_type").orderBy("ts", "is_grid", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("seen", F.last("value", ignorenulls=True).over(order)).where("is_grid = 1").select("event_type", F.unix_micros("ts").alias("slot"), F.col("seen").alias("value"))


def bucket_rollup(local: DataFrame) -> DataFrame:
    r = local.rollup("table_id", "part_id").agg(F.count("*").alias("entries"), F.count_distinct("bucket").alias("buckets"), F.grouping_id().cast("long").alias("level"))
    return r.select("table_id", "part_id", "entries", "buckets", "level")


def load_cube(readings: DataFrame) -> DataFrame:
    """readings (region, nation) -> counts of every combination."""
    return readings.cube("region", "nation").agg(F.count("*").alias("readings"))


def load_grouping_sets(spark, local: DataFrame) -> DataFrame:
    local.createOrReplaceTempView("chordline_loads")
    return spark.sql("SELECT table_id, part_id, count(*) AS entries FROM chordline_loads GROUP BY GROUPING SETS ((table_id), (part_id), ())")


def rank_functions(found: DataFrame) -> DataFrame:
    o = W.partitionBy("query_id").orderBy("dist")
    t = W.partitionBy("query_id").orderBy("rank")
    return found.select(
        "query_id", "rank",
        F.rank().over(o).alias("r"), F.dense_rank().over(o).alias("dr"), F.ntile(4).over(t).alias("tile"),
        F.round(F.percent_rank().over(o), 6).alias("pr"), F.round(F.cume_dist().over(o), 6).alias("cd"),
    )


def lag_steps(readings: DataFrame) -> DataFrame:
    """Steps of a walk and analytic neighbours."""
    o = W.partitionBy("series_id").orderBy("pos")
    whole = o.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return readings.select(
        "series_id", "pos", (F.col("x") - F.coalesce(F.lag("x").over(o), F.lit(0))).alias("step"), F.lead("x").over(o).alias("after"),
        F.first("x").over(whole).alias("first_x"), F.last("x").over(whole).alias("last_x"), F.nth_value("x", 3).over(whole).alias("third_x"),
    )


def moving_mean(readings: DataFrame, w: int) -> DataFrame:
    frame = W.partitionBy("series_id").orderBy("pos").rowsBetween(0, w - 1)
    out = readings.select("series_id", "pos", F.sum("x").over(frame).alias("total"), F.count("x").over(frame).alias("n"))
    return out.where(F.col("n") == w).select("series_id", "pos", F.round(F.col("total") / w, 6).alias("mean"))


#: Microseconds of the blocks in which a range frame's running sums start anew.
HOUR = 3_600_000_000


def range_frame(events: DataFrame) -> DataFrame:
    """Readings of the same type in the day up to each reading.

    A reading enters the sums at its time and leaves them behind the last frame
    that holds it, so each frame is one running sum: inside an hour, on top of
    what the hours before left. No frame is walked over.
    """
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    e = events.select("event_id", "event_type", micros.alias("at"), F.round(F.col("value") * 100).cast("long").alias("cents"))
    enter = F.struct(F.col("at").alias("t"), F.lit(1).cast("long").alias("sign"))
    leave = F.struct((F.col("at") + 86_400_000_001).alias("t"), F.lit(-1).cast("long").alias("sign"))
    # readings without a time are each other's frame
    moves = e.select("event_id", "event_type", "cents", F.explode(F.when(F.col("at").isNull(), F.array(enter)).otherwise(F.array(enter, leave))).alias("m"))
    given = F.when(F.col("cents").isNotNull(), F.col("m.sign")).otherwise(0)
    moves = moves.select(
        "event_id", "event_type", "m.t", "m.sign", F.floor(F.col("m.t") / HOUR).alias("block"), (F.coalesce("cents", F.lit(0)) * F.col("m.sign")).alias("sum"), given.alias("given")
    )
    inner = W.partitionBy("event_type", "block").orderBy("t").rangeBetween(W.unboundedPreceding, 0)
    sums = ("sign", "sum", "given")
    inside = moves.select("event_id", "event_type", "block", F.col("sign").alias("move"), *[F.sum(c).over(inner).alias(c) for c in sums]).where("move = 1")
    # one row for each type and hour
    hours = moves.where("block is not null").groupBy("event_type", "block").agg(*[F.sum(c).alias(c) for c in sums])
    before = W.partitionBy("event_type").orderBy("block").rowsBetween(W.unboundedPreceding, -1)
    left = hours.select(F.col("event_type").alias("of"), F.col("block").alias("hour"), *[F.sum(c).over(before).alias(f"{c}_before") for c in sums])
    met = inside.join(left, F.col("event_type").eqNullSafe(F.col("of")) & (F.col("block") == F.col("hour")), "left")
    n, cents, given = (F.col(c) + F.coalesce(f"{c}_before", F.lit(0)) for c in sums)
    return met.select("event_id", n.alias("n"), F.when(given > 0, cents).alias("cents"))


def json_k(events: DataFrame) -> DataFrame:
    k = F.from_json("props", "k int")["k"]
    return events.groupBy(k.alias("k")).agg(F.count("*").alias("n"), F.max(F.get_json_object("props", "$.k").cast("int")).alias("k_again"))


def pivot_eval(evaluation: DataFrame, ks: list[int]) -> DataFrame:
    """evaluation (query_id, k, recall) -> one column per k."""
    p = evaluation.groupBy("query_id").pivot("k", ks).agg(F.first("recall"))
    return p.select("query_id", *[F.col(str(k)).alias(f"k{k}") for k in ks])


def value_distribution(readings: DataFrame, lo: int, hi: int, buckets: int) -> DataFrame:
    b = F.width_bucket(F.col("x").cast("double"), F.lit(float(lo)), F.lit(float(hi)), F.lit(buckets))
    return readings.groupBy(b.cast("long").alias("bucket")).agg(F.count("*").alias("n"), F.min("x").alias("lo"), F.max("x").alias("hi"))


def bucket_load(local: DataFrame) -> DataFrame:
    return local.groupBy("table_id").agg(F.count_distinct("bucket").alias("buckets"), F.count("*").alias("entries"), F.count_distinct("series_id").alias("series"))


def approx_distinct_keys(local: DataFrame) -> DataFrame:
    return local.groupBy("table_id").agg(F.approx_count_distinct("bucket").alias("about"), F.hll_sketch_estimate(F.hll_sketch_agg("bucket")).alias("hll"))


def unhit_series(series: DataFrame, candidates: DataFrame) -> DataFrame:
    return series.select("series_id").join(candidates.select("series_id").distinct(), "series_id", "left_anti")


def prune_semi(candidates: DataFrame, layout: DataFrame, parts: DataFrame) -> DataFrame:
    """Candidates in kept parts only."""
    return candidates.join(layout.join(F.broadcast(parts), "part_id", "left_semi").select("series_id"), "series_id", "left_semi")


def weighted_jaccard(a: DataFrame, b: DataFrame) -> DataFrame:
    """a, b (id, gram, weight) of pairs with the same id -> id, jaccard, by a full outer join on gram."""
    both = a.select("id", "gram", F.col("weight").alias("x")).join(b.select("id", "gram", F.col("weight").alias("y")), ["id", "gram"], "full")
    x, y = F.coalesce("x", F.lit(0)), F.coalesce("y", F.lit(0))
    return both.groupBy("id").agg(F.round(F.sum(F.least(x, y)) / F.sum(F.greatest(x, y)), 6).alias("jaccard"))


def replicated_minhash(grams: DataFrame, size: int) -> DataFrame:
    """grams (id, gram, weight) -> id, draw, value: minimum of an md5-based hash over (gram, copy) elements."""
    elements = grams.select("id", "gram", F.explode(F.sequence(F.lit(1), F.col("weight").cast("int"))).alias("copy"))
    drawn = elements.select("id", F.explode(F.sequence(F.lit(0), F.lit(size - 1))).alias("draw"), "gram", "copy")
    h = F.md5(F.concat_ws(":", F.col("draw").cast("string"), F.col("gram").cast("string"), F.col("copy").cast("string")))
    return drawn.groupBy("id", "draw").agg(F.min(h).alias("value"))


def lateral_starts(series: DataFrame, q_len: int) -> DataFrame:
    """Every start at which a query of q_len points fits, by a lateral join."""
    fitting = series.where(F.col("n") >= q_len).select("series_id", "n")
    starts = fitting.sparkSession.tvf.explode(F.sequence(F.lit(0).cast("long"), F.col("n").outer() - q_len)).toDF("start")
    return fitting.lateralJoin(starts).select("series_id", "start")


def longest_props(events: DataFrame) -> DataFrame:
    """First and last text per type: string buffers have no fixed width, so the aggregation sorts and may spill."""
    return events.groupBy("event_type").agg(F.max("props").alias("last_props"), F.min("props").alias("first_props"), F.count("*").alias("n"))


def quantiles(readings: DataFrame) -> DataFrame:
    """Exact discrete quartiles per series."""
    at = lambda q: F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY x)").cast("long")
    return readings.groupBy("series_id").agg(at(0.25).alias("q1"), at(0.5).alias("q2"), at(0.75).alias("q3"))


def hot_buckets(local: DataFrame, windows: DataFrame, share: float) -> DataFrame:
    """Buckets that hold more than a share of all windows (windows: one row)."""
    load = local.groupBy("table_id", "bucket").agg(F.count("*").alias("entries"))
    return load.crossJoin(windows).where(F.col("entries") > F.lit(share) * F.col("windows")).select("table_id", "bucket", "entries")


def topk_merge(distances: DataFrame, k: int, salts: int = 16) -> DataFrame:
    """query_id, best: the k smallest squared distances, by a grouped-aggregate function in two steps, so that no group passes k * salts values."""
    @F.pandas_udf("array<long>")
    def least(v: pd.Series) -> list:
        return sorted(v.tolist())[:k]

    @F.pandas_udf("array<long>")
    def merge(v: pd.Series) -> list:
        return sorted(x for part in v for x in part)[:k]

    part = distances.groupBy("query_id", F.pmod(F.xxhash64("series_id", "start"), F.lit(salts)).alias("salt")).agg(least("dist2").alias("part"))
    best = part.groupBy("query_id").agg(merge("part").alias("best"))
    return best.select("query_id", F.array_join(F.transform("best", lambda x: x.cast("string")), ",").alias("best"))
