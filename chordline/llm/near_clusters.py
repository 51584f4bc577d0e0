"""Clusters of near copies by sketches of word shingles, for operators that only need to know who may conflict.

A text's set of n-word shingles is cut into BINS ranges of the hash order, and
the smallest hash of every range is kept: one pass, and two sets agree in a bin
about as often as their Jaccard similarity says. Runs of BAND bins are
the keys by which texts meet. Equal sets are one node. Every node is compared
with one pivot of each key, by the agreement of all its bins, so a key of any
size costs one comparison per node; links are contracted to components.

A pair at the similarity asked for shares no key with a chance of
(1 - similarity ** BAND) ** (BINS / 2 / BAND), 0.0003 at 0.8. A link is taken from an estimated similarity
of SLACK below it on, so that pairs at the threshold are rarely lost; a few
pairs just below it link too.

Defined results: null and empty texts, and those without a word, have no
cluster; a text of 1 to n-1 words has its whole sequence as its one shingle; a
text like no other is alone in its cluster; repeated rows are one node.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _text as T
from ._common import staged, unstage
from .components import connected
from .ngram_join import _set_keys, _sets

#: Bins of a sketch; the first half of them make the bands.
BINS, BAND = 128, 4
SLACK = 0.08
_SHIFT = np.uint64(T.ID_BITS - (BINS - 1).bit_length())


def sketches(ids: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(rows x BINS) smallest identities; an empty bin takes the next filled one's, moved by the way there."""
    n_rows = len(bounds) - 1
    row = np.repeat(np.arange(n_rows), np.diff(bounds))
    cell = row * BINS + (ids >> _SHIFT).astype(np.int64)
    first = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]])) if len(cell) else cell
    out = np.zeros(n_rows * BINS, dtype=np.uint64)
    there = np.zeros(n_rows * BINS, dtype=bool)
    out[cell[first]], there[cell[first]] = ids[first], True
    out, there = out.reshape(n_rows, BINS), there.reshape(n_rows, BINS)
    # distance to the next filled bin, round the end
    at = np.where(np.tile(there, 2), np.arange(2 * BINS), 4 * BINS)
    after = np.minimum.accumulate(at[:, ::-1], axis=1)[:, ::-1][:, :BINS]
    way = np.where(after < 4 * BINS, after - np.arange(BINS), 0)
    moved = np.take_along_axis(out, (np.arange(BINS) + way) % BINS, axis=1)
    return T.mix(moved + way.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def _marks(n: int):
    def run(batches):
        seen: set[int] = set()
        for batch in batches:
            for lo, hi, ids, bounds in _sets(batch, n):
                nodes, sizes = _set_keys(ids, bounds), np.diff(bounds)
                cells = sketches(ids, bounds)
                half = cells[:, : BINS // 2].reshape(hi - lo, -1, BAND)
                number = np.arange(half.shape[1], dtype=np.uint64) + np.uint64(1)
                bands = T.signed(T.mix((half * (np.arange(BAND, dtype=np.uint64) * np.uint64(2) + np.uint64(3))).sum(axis=2, dtype=np.uint64) + T.mix(number)))
                short = (cells & np.uint64(255)).astype(np.uint8)
                # a node's sketch leaves a task once
                fresh = [k not in seen and not seen.add(k) for k in nodes.tolist()]
                if len(seen) > 200_000:
                    seen.clear()
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column("key").slice(lo, hi - lo),
                        pa.array(T.signed(nodes), mask=sizes == 0),
                        pa.array([b if f and s else None for b, f, s in zip(bands, fresh, sizes, strict=True)], pa.list_(pa.int64())),
                        pa.array([b.tobytes() if f and s else None for b, f, s in zip(short, fresh, sizes, strict=True)], pa.binary()),
                    ],
                    names=["key", "node", "bands", "cells"],
                )

    return run


def _alike(least: float):
    def run(batches):
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), dtype=np.uint8).reshape(-1, BINS) for c in ("cells_a", "cells_b"))
            near = pa.array((x == y).mean(axis=1) >= least)
            yield batch.select(["a", "b"]).filter(near)

    return run


def near_clusters(keyed: DataFrame, n: int = 5, similarity: float = 0.8) -> DataFrame:
    """keyed (key, text) -> key, cluster: one row per distinct key whose text has a word."""
    marks = staged(keyed.select("key", "text").mapInArrow(_marks(n), "key long, node long, bands array<long>, cells binary"), "marks")
    nodes = marks.where("bands is not null").select("node", "bands", "cells").dropDuplicates(["node"])
    nodes = staged(nodes, "nodes")
    band = nodes.select("node", F.explode("bands").alias("band"))
    pivots = band.groupBy("band").agg(F.min(F.struct(F.xxhash64("node"), "node")).alias("p"), F.count("*").alias("n")).where("n > 1").select("band", F.col("p.node").alias("b"))
    pairs = band.join(pivots, "band").where("node <> b").select(F.col("node").alias("a"), "b").distinct()
    one = nodes.select(F.col("node").alias("a"), F.col("cells").alias("cells_a"))
    two = nodes.select(F.col("node").alias("b"), F.col("cells").alias("cells_b"))
    links = pairs.join(one, "a").join(two, "b").select("a", "b", "cells_a", "cells_b").mapInArrow(_alike(similarity - SLACK), "a long, b long")
    groups = staged(connected(links), "clusters")
    unstage(nodes)
    rows = marks.where("node is not null").select("key", "node").distinct()
    found = rows.join(groups, "node", "left").select("key", F.coalesce("component", "node").alias("cluster"))
    return found.groupBy("key").agg(F.min("cluster").alias("cluster"))
