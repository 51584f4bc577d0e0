"""Series from rows, texts and vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .tables import read_table

PRICE_CENTRE, CENTS_CENTRE = 53000, 5000
ALPHABET = "abcdefghijklmnopqrstuvwxyz"


def build_walk(rows: DataFrame, key: str, order: list[str], step: Column) -> DataFrame:
    """rows -> readings (series_id, pos, x): x the running sum of the integer steps in the given total order."""
    w = W.partitionBy(key).orderBy(*order)
    keep = [c for c in dict.fromkeys([key, *order])]
    return rows.select(*keep, step.cast("long").alias("_step")).select(
        F.col(key).cast("string").alias("series_id"),
        (F.row_number().over(w) - 1).cast("long").alias("pos"),
        F.sum("_step").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("x"),
    )


def build_walk_blocks(rows: DataFrame, key: str, order: list[str], step: Column, block: Column) -> DataFrame:
    """The same readings without sorting a whole series in one task.

    block must rise with the order. Sums and counts run inside a block; the
    totals of the blocks before it, one row per series and block, are added.
    """
    inner = W.partitionBy(key, "_block").orderBy(*order)
    part = rows.select(*dict.fromkeys([key, *order]), step.cast("long").alias("_step"), block.alias("_block")).select(
        key, "_block",
        F.row_number().over(inner).alias("_at"),
        F.sum("_step").over(inner.rowsBetween(W.unboundedPreceding, 0)).alias("_sum"),
    )
    before = W.partitionBy(key).orderBy("_block").rowsBetween(W.unboundedPreceding, -1)
    totals = rows.groupBy(key, block.alias("_block")).agg(F.count("*").alias("_n"), F.sum(step.cast("long")).alias("_t"))
    totals = totals.select(key, "_block", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_n"), F.coalesce(F.sum("_t").over(before), F.lit(0)).alias("_t"))
    return part.join(totals, [key, "_block"]).select(
        F.col(key).cast("string").alias("series_id"), (F.col("_at") - 1 + F.col("_n")).cast("long").alias("pos"), (F.col("_sum") + F.col("_t")).alias("x")
    )


def gather(readings: DataFrame) -> DataFrame:
    """readings -> series (series_id, n, values); one row per series, for series that fit in a row."""
    packed = readings.groupBy("series_id").agg(F.array_sort(F.collect_list(F.struct("pos", "x"))).alias("p"))
    return packed.select("series_id", F.size("p").cast("long").alias("n"), F.transform("p", lambda s: s["x"]).alias("values"))


def cut_pieces(readings: DataFrame, size: int, overlap: int) -> DataFrame:
    """readings -> pieces (series_id, base, own, n, values) of series of any length.

    A piece owns the size starts from base on and holds overlap points behind
    them, so each stretch of overlap + 1 points lies whole in the piece of its start.
    """
    first = F.greatest(F.lit(0), F.floor((F.col("pos") - overlap) / size)).cast("long")
    piece = F.explode(F.sequence(first, F.floor(F.col("pos") / size).cast("long"))).alias("piece")
    packed = readings.select("series_id", "pos", "x", piece).groupBy("series_id", "piece").agg(F.array_sort(F.collect_list(F.struct("pos", "x"))).alias("p"))
    return packed.select(
        "series_id", (F.col("piece") * size).alias("base"), F.lit(size).cast("long").alias("own"), F.size("p").cast("long").alias("n"), F.transform("p", lambda s: s["x"]).alias("values")
    )


def letters_expr(text: Column, alphabet: str = ALPHABET) -> Column:
    """One integer step per character: its place in the alphabet, 0 if none, mod 5, less 2."""
    # split leaves an empty last piece, and one for the empty text
    return F.transform(F.filter(F.split(F.lower(text), ""), lambda ch: ch != ""), lambda ch: _place(alphabet, ch))


def _place(alphabet: str, ch: Column) -> Column:
    return F.pmod(F.position(ch, F.lit(alphabet)), F.lit(5)) - 2


def build_letters(rows: DataFrame, key: str, text: str, alphabet: str = ALPHABET) -> DataFrame:
    """texts -> readings (series_id, pos, x): running sum of the letter steps, inside each row."""
    steps = rows.select(F.col(key).cast("string").alias("series_id"), F.posexplode(letters_expr(F.col(text), alphabet)).alias("pos", "step"))
    w = W.partitionBy("series_id").orderBy("pos").rowsBetween(W.unboundedPreceding, 0)
    return steps.select("series_id", F.col("pos").cast("long").alias("pos"), F.sum("step").over(w).cast("long").alias("x"))


def letter_steps(rows: DataFrame, key: str, text: str) -> DataFrame:
    """texts -> series of raw steps, for searching passages."""
    v = F.transform(letters_expr(F.col(text)), lambda x: x.cast("long"))
    return rows.select(F.col(key).cast("string").alias("series_id"), F.size(v).cast("long").alias("n"), v.alias("values"))


def concat_and_cut(rows: DataFrame, group: str, order: str, text: str, length: int, jump: int | None = None) -> DataFrame:
    """Texts of a group joined in order, as letter steps summed over the whole, and cut every jump points into pieces of length.

    Offsets of the texts come from their lengths alone, so the letters of a
    group are never gathered in one place; only whole pieces leave.
    """
    jump = jump or length
    steps = letters_expr(F.col(text))
    total = F.aggregate(steps, F.lit(0).cast("long"), lambda a, x: a + x)
    # the running offsets see one narrow row per text
    w = W.partitionBy(group).orderBy(order).rowsBetween(W.unboundedPreceding, -1)
    narrow = rows.select(group, order, F.size(steps).alias("_n"), total.alias("_t"))
    offsets = narrow.select(group, order, F.coalesce(F.sum("_n").over(w), F.lit(0)).alias("first"), F.coalesce(F.sum("_t").over(w), F.lit(0)).alias("base"))
    placed = rows.select(group, order, steps.alias("steps")).join(offsets, [group, order]).withColumnRenamed(order, "_key")
    letters = placed.select(group, "_key", "first", "base", F.posexplode("steps").alias("at", "step"))
    run = W.partitionBy(group, "_key").orderBy("at").rowsBetween(W.unboundedPreceding, 0)
    points = letters.select(group, (F.col("first") + F.col("at")).alias("pos"), (F.col("base") + F.sum("step").over(run)).alias("x"))
    last = F.floor(F.col("pos") / jump)
    first = F.greatest(F.lit(0), F.ceil((F.col("pos") - (length - 1)) / jump))
    cut = points.select(group, "pos", "x", F.explode(F.sequence(first.cast("long"), last.cast("long"))).alias("piece"))
    return (
        cut.groupBy(group, "piece")
        .agg(F.array_sort(F.collect_list(F.struct("pos", "x"))).alias("p"))
        .where(F.size("p") == length)
        .select(F.concat_ws("/", group, F.col("piece").cast("string")).alias("series_id"), F.size("p").cast("long").alias("n"), F.transform("p", lambda s: s["x"].cast("long")).alias("values"))
    )


def build_vectors(vectors: DataFrame, scale: int = 1_000_000) -> DataFrame:
    v = F.transform("embedding", lambda x: F.round(x.cast("double") * scale).cast("long"))
    return vectors.select(F.col("vec_id").cast("string").alias("series_id"), F.size("embedding").cast("long").alias("n"), v.alias("values"))


# -- the series sets of the experiments


def price_step() -> Column:
    return F.floor("l_extendedprice").cast("long") - PRICE_CENTRE


def cents_step() -> Column:
    return F.round(F.col("value") * 100).cast("long") - CENTS_CENTRE


def walk_by_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_extendedprice"]
    return build_walk(read_table(spark, sf_dir, "lineitem", "l_suppkey", *order), "l_suppkey", order, price_step())


def walk_by_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "l_partkey", "l_extendedprice"]
    lines = read_table(spark, sf_dir, "lineitem", *order)
    supplier = read_table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")
    return build_walk(lines.join(supplier, F.col("l_suppkey") == F.col("s_suppkey")), "s_nationkey", order, price_step())


def walk_by_event(spark: SparkSession, sf_dir: str, key: str = "event_type") -> DataFrame:
    return build_walk(read_table(spark, sf_dir, "events", key, "ts", "event_id", "value"), key, ["ts", "event_id"], cents_step())


def walk_by_customer_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = read_table(spark, sf_dir, "orders", "o_custkey", "o_orderdate", "o_orderkey", "o_totalprice")
    customer = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    joined = orders.join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return build_walk(joined, "c_nationkey", ["o_orderdate", "o_orderkey"], F.floor("o_totalprice").cast("long") - 250000)
