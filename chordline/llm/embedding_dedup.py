"""Near duplicates among embeddings: sign hashing in several tables, exact cosine, components.

Equal vectors of a label are one node with a count. Each table cuts a vector's
signs against random hyperplanes to one key; the number of tables follows from
the chance that a pair at the threshold meets in none (MISS). Only nodes that
share a key travel with their vectors. A bucket is cut into parts of at most
BLOCK nodes and every two parts form a block, so no bucket has to fit in one
task and no pair is written out: a block compares its vectors exactly, counts
for each the partners whose first common table this is, and gives back a
spanning forest of its links.

Defined results: a vector that is null, empty, zero or holds null or non-finite
components, or has a null label, links with nothing; vectors of different
lengths link with nothing; each repeated row counts as another vector; a row
without vec_id takes part but is never a component id.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import staged, unstage
from .components import connected

MISS = 0.002
BLOCK = 512


def plan(count: int, threshold: float) -> tuple[int, int]:
    """(bits per table, tables): buckets of a few unlike vectors, and at most MISS of the pairs at the threshold missed."""
    bits = max(8, min(24, math.ceil(math.log2(max(2, count))) - 4))
    meet = (1 - math.acos(threshold) / math.pi) ** bits
    return bits, math.ceil(math.log(MISS) / math.log(1 - meet))


def _keys(bits: int, tables: int, seed: int):
    def run(batches):
        planes: dict[int, np.ndarray] = {}
        weight = 1 << np.arange(bits, dtype=np.int64)
        for batch in batches:
            rows = [np.asarray(v, dtype=np.float64) for v in batch.column("v").to_pylist()]
            out = np.zeros((len(rows), tables), dtype=np.int64)
            sizes = np.array([len(v) for v in rows])
            for size in np.unique(sizes):
                if size not in planes:
                    planes[size] = np.random.default_rng([seed, int(size)]).standard_normal((int(size), bits * tables))
                at = np.flatnonzero(sizes == size)
                signs = np.stack([rows[i] for i in at]) @ planes[size] >= 0
                out[at] = signs.reshape(len(at), tables, bits) @ weight
            yield pa.RecordBatch.from_arrays([batch.column("node"), batch.column("label"), pa.array(list(out), pa.list_(pa.int64()))], names=["node", "label", "keys"])

    return run


def _block(threshold: float):
    def run(key, table):
        t = key[1].as_py()
        part = table.column("part").to_numpy()
        node, copies = table.column("node").to_numpy(), table.column("copies").to_numpy()
        keys = np.array(table.column("keys").to_pylist(), dtype=np.int64)
        v = [np.asarray(x, dtype=np.float64) for x in table.column("v").to_pylist()]
        linked = np.zeros((len(node), len(node)), dtype=bool)
        sizes = np.array([len(x) for x in v])
        for size in np.unique(sizes):
            at = np.flatnonzero(sizes == size)
            m = np.stack([v[i] for i in at])
            # scale first: squares of huge or tiny components stay finite
            m = m / np.abs(m).max(axis=1, keepdims=True)
            norm = np.sqrt((m * m).sum(axis=1))
            linked[np.ix_(at, at)] = (m @ m.T) / (norm[:, None] * norm[None, :]) >= threshold
        np.fill_diagonal(linked, False)
        if part.min() != part.max():
            linked &= part[:, None] != part[None, :]
        label = np.arange(len(node))
        reach = linked | np.eye(len(node), dtype=bool)
        while True:
            least = np.where(reach, label[None, :], len(node)).min(axis=1)
            least = least[least]
            if (least == label).all():
                break
            label = least
        for earlier in range(t):
            linked &= keys[:, None, earlier] != keys[None, :, earlier]
        return pa.table({"node": node, "links": pa.array(linked @ copies, pa.int64()), "root": node[label]})

    return run


def near_duplicates(vectors: DataFrame, threshold: float = 0.98, seed: int = 17) -> DataFrame:
    """vectors (vec_id, embedding, label) -> vec_id, n_links, component_id, kept, one row per input row."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    e = F.col("embedding")
    valid = F.coalesce(F.col("label").isNotNull() & (F.size(e) > 0) & F.forall(e, finite) & F.exists(e, lambda x: x != 0), F.lit(False))
    v = F.transform(e, lambda x: x.cast("double") + F.lit(0.0))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "label", F.when(valid, v).alias("v"))
    # two independent 64-bit hashes and the label stand for a vector
    marks = [F.xxhash64("v").alias("h1"), F.xxhash64(F.lit(1), F.reverse("v")).alias("h2")]
    marked = rows.select("vec_id", "label", "v", *marks)
    nodes = staged(
        marked.where("v is not null").groupBy("label", "h1", "h2")
        .agg(F.min("vec_id").alias("least"), F.count("*").alias("copies"), F.first("v").alias("v"))
        .withColumn("node", F.xxhash64("label", "h1", "h2")), "nodes",
    )
    bits, tables = plan(nodes.count(), threshold)
    keyed = staged(nodes.select("node", "label", "v").mapInArrow(_keys(bits, tables, seed), f"node long, label {dict(nodes.dtypes)['label']}, keys array<long>"), "keys")
    spread = keyed.select("node", "label", F.posexplode("keys").alias("tbl", "bucket"))
    shared = spread.groupBy("label", "tbl", "bucket").agg(F.count("*").alias("n")).where("n > 1").select("label", "tbl", "bucket", F.ceil(F.col("n") / BLOCK).cast("int").alias("parts"))
    member = spread.join(shared, ["label", "tbl", "bucket"]).withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other")
    placed = member.select("node", "tbl", "part", "label", "bucket", other).select(
        "node", "tbl", "part", F.xxhash64("label", "tbl", "bucket", F.least("part", "other"), F.greatest("part", "other")).alias("block")
    )
    body = nodes.select("node", "copies", "v").join(keyed.select("node", "keys"), "node")
    met = staged(
        placed.join(body, "node").select("block", "tbl", "part", "node", "copies", "keys", "v")
        .groupBy("block", "tbl").applyInArrow(_block(threshold), "node long, links long, root long"), "met",
    )
    links = met.groupBy("node").agg(F.sum("links").alias("links"))
    groups = connected(met.select(F.col("node").alias("a"), F.col("root").alias("b")))
    named = nodes.select("node", "label", "h1", "h2", "least", "copies").join(groups, "node", "left").withColumn("grp", F.coalesce("component", "node"))
    names = named.groupBy("grp").agg(F.min("least").alias("component_id"))
    found = named.join(names, "grp").join(links, "node", "left").select("label", "h1", "h2", "component_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n"))
    found = staged(found, "found")
    unstage(nodes, keyed, met)
    out = marked.drop("v").join(found, ["label", "h1", "h2"], "left")
    return out.select(
        "vec_id",
        F.coalesce("n", F.lit(0)).cast("long").alias("n_links"),
        F.coalesce("component_id", "vec_id").alias("component_id"),
        F.coalesce(F.col("vec_id") == F.coalesce("component_id", "vec_id"), F.lit(False)).alias("kept"),
    )
