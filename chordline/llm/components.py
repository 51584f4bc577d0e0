"""Distributed connected components by alternating star contraction.

Links never reach the driver: every half step is one grouped minimum and one
join, each state is a written table, and only a row count and a checksum come
back to decide when to stop.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import staged, unstage


def _state(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(
        F.count("*").alias("n"),
        F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)")).alias("s"),
    ).first()
    return int(row["n"]), int(row["s"])


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
    return both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", F.col("m").alias("v"))).distinct()


def connected(links: DataFrame) -> DataFrame:
    """links (a, b) of longs, either order -> (node, component): smallest node that each linked node reaches.

    Nodes without a link are absent. Self links, repeated links and nulls are
    ignored; an empty input gives an empty table. The rounds go on to the fixed
    point, which comes after a number of them that grows with the logarithm of
    the number of nodes.
    """
    edges = staged(
        links.where("a is not null and b is not null and a <> b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        .distinct(),
        "edges",
    )
    before = _state(edges)
    while before[0]:
        stars = staged(_small_star(_large_star(edges)), "edges")
        after = _state(stars)
        unstage(edges)
        edges = stars
        if after == before:
            break
        before = after
    # every edge now points from a node to the root of its star
    roots = edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)
