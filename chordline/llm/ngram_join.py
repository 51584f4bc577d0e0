"""Exact self join of texts on the Jaccard similarity of their word n-grams.

The global order of n-grams is (estimated frequency, identity), rarest first;
any total order keeps the join exact. A document's set is cut along that order
twice:

* its head (the part that two sets linked at the threshold must share) makes
  candidates, so frequent passages, which sort last, make none;
* its whole is cut into vertical fragments of the identity range. Fragments of
  a candidate pair are intersected apart from each other, and the partial
  overlaps are summed per pair.

Equal sets are one node from the start. Heads of nodes meet by n-gram: first
every node is compared with one pivot of each n-gram, links are contracted to
components, and then only n-grams whose nodes still lie in several components
are treated in full, in pairs where few nodes share the n-gram and in blocks
of nodes where many do. A block counts the overlaps of its pairs fragment by
fragment as matrix products and gives back a spanning forest of its links,
not its pairs. Nothing is capped or sampled.

Defined results: null or empty texts have the empty set and link with nothing;
a text of 1 to n-1 words has its whole sequence as its one n-gram; repeated
rows are separate rows of one component; a row without doc_id takes the
component of the documents with its text. Other columns of the input are
ignored.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Callable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _text as T
from ._common import staged, unstage
from .components import connected

#: Cells of the frequency sketch: 4 MB as int32 whatever the input.
CELL_BITS = 20
#: Vertical fragments of a set, by the top bits of the identity.
FRAGMENT_BITS = 2
#: An n-gram head shared by more nodes than this is treated in blocks.
HOT = 64
#: Nodes on each side of a block.
BLOCK = 256


def _cells(ids: np.ndarray) -> np.ndarray:
    return (ids >> np.uint64(T.ID_BITS - CELL_BITS)).astype(np.int64)


#: batch -> (from row, to row, distinct ID_BITS-bit identities ascending in each row, bounds) of slices of its texts.
Sets = Callable[[pa.RecordBatch], Iterator[tuple[int, int, np.ndarray, np.ndarray]]]


def _sets(batch: pa.RecordBatch, n: int):
    for lo, hi, data, offsets in T.slices(batch.column("text")):
        words = T.Words(T.LOWER[data], offsets)
        rows, hashes = T.windows(words, n)
        ids, bounds = T.sets_by_row(rows, hashes, hi - lo)
        yield lo, hi, ids, bounds


def _set_keys(ids: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """One 64-bit key per set, the same for equal sets."""
    total = np.zeros(len(ids) + 1, dtype=np.uint64)
    np.cumsum(T.mix(ids + np.uint64(1)), out=total[1:])
    sums = total[bounds[1:]] - total[bounds[:-1]]
    return T.mix(sums + np.diff(bounds).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def _profile(sets: Sets):
    def run(batches):
        cells = np.zeros(1 << CELL_BITS, dtype=np.int64)
        for batch in batches:
            keys, sizes = [], []
            for _, _, ids, bounds in sets(batch):
                cells += np.bincount(_cells(ids), minlength=len(cells))
                keys.append(_set_keys(ids, bounds))
                sizes.append(np.diff(bounds))
            if keys:
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column("doc_id"),
                        pa.array(np.concatenate(sizes), pa.int64()),
                        pa.array(T.signed(np.concatenate(keys)), pa.int64()),
                        pa.nulls(batch.num_rows, pa.binary()),
                    ],
                    names=["doc_id", "n_shingles", "node", "sketch"],
                )
        if cells.any():
            packed = zlib.compress(np.minimum(cells, 2**31 - 1).astype(np.int32).tobytes(), 1)
            yield pa.RecordBatch.from_arrays(
                [pa.nulls(1, pa.int64()), pa.array([-1], pa.int64()), pa.nulls(1, pa.int64()), pa.array([packed], pa.binary())],
                names=["doc_id", "n_shingles", "node", "sketch"],
            )

    return run


def _add(a: bytes, b: bytes) -> bytes:
    x = np.frombuffer(zlib.decompress(a), dtype=np.int32).astype(np.int64)
    x = np.minimum(x + np.frombuffer(zlib.decompress(b), dtype=np.int32), 2**31 - 1)
    return zlib.compress(x.astype(np.int32).tobytes(), 1)


def _frequency_ranks(profile: DataFrame) -> np.ndarray:
    """One byte per cell: the estimated frequency of its n-grams on a log scale."""
    rows = profile.where("sketch is not null").select("sketch").rdd.map(lambda r: bytes(r[0]))
    if rows.isEmpty():
        return np.zeros(1 << CELL_BITS, dtype=np.uint8)
    counts = np.frombuffer(zlib.decompress(rows.treeReduce(_add)), dtype=np.int32)
    return np.minimum(np.log2(counts.astype(np.float64) + 1) * 8, 255).astype(np.uint8)


def _heads(sets: Sets, percent: int, ranks):
    """Head entries of every distinct set that a task meets."""

    def run(batches):
        seen: set[int] = set()
        level = ranks.value
        for batch in batches:
            for _, _, ids, bounds in sets(batch):
                keys, sizes = _set_keys(ids, bounds), np.diff(bounds)
                if not len(ids):
                    continue
                row = np.repeat(np.arange(len(sizes)), sizes)
                # rank of each n-gram in its document: by frequency level, then identity
                # identities rise in a row, so the place breaks ties; the three are packed in a word
                packed = (row.astype(np.uint64) << np.uint64(40)) | (level[_cells(ids)].astype(np.uint64) << np.uint64(32)) | np.arange(len(ids), dtype=np.uint64)
                packed.sort()
                order = (packed & np.uint64(0xFFFFFFFF)).astype(np.int64)
                place = np.arange(len(ids)) - bounds[:-1][row]
                head = sizes - -(-percent * sizes // 100) + 1
                fresh = np.array([k not in seen and not seen.add(k) for k in keys.tolist()], dtype=bool)
                keep = (place < head[row]) & fresh[row]
                if keep.any():
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(ids[order][keep].astype(np.int64)),
                            pa.array(T.signed(keys)[row][keep]),
                            pa.array(sizes[row][keep].astype(np.int32)),
                        ],
                        names=["gram", "node", "n"],
                    )
                if len(seen) > 200_000:
                    seen.clear()

    return run


def _bits_of(values: np.ndarray, bits: int) -> np.ndarray:
    return (T.mix(values.astype(np.uint64)) >> np.uint64(64 - bits)).astype(np.int64)


def _membership(ids: DataFrame, bits: int):
    """A bitmap of 2**bits cells over hashed ids, gathered as a tree; it only ever lets too much through."""

    def mark(batches):
        cells = np.zeros(1 << bits, dtype=bool)
        for batch in batches:
            cells[_bits_of(batch.column(0).to_numpy(zero_copy_only=False), bits)] = True
        yield pa.RecordBatch.from_arrays([pa.array([zlib.compress(np.packbits(cells).tobytes(), 1)], pa.binary())], names=["cells"])

    def either(a: bytes, b: bytes) -> bytes:
        x, y = (np.frombuffer(zlib.decompress(z), dtype=np.uint8) for z in (a, b))
        return zlib.compress((x | y).tobytes(), 1)

    rows = ids.mapInArrow(mark, "cells binary").rdd.map(lambda r: bytes(r[0]))
    if rows.isEmpty():
        return np.zeros(1 << (bits - 3), dtype=np.uint8)
    return np.frombuffer(zlib.decompress(rows.treeReduce(either)), dtype=np.uint8)


def _segments(docs: DataFrame, wanted: DataFrame, sets: Sets, fragments: bool) -> DataFrame:
    """Sets of the wanted documents (doc, node), whole or one row per vertical fragment."""
    spark = docs.sparkSession
    count = wanted.count()
    bits = min(max(16, math.ceil(math.log2(16 * count + 1))), 28)
    cells = spark.sparkContext.broadcast(_membership(wanted.select("doc"), bits))
    parts = 1 << FRAGMENT_BITS if fragments else 1
    cut = np.arange(parts + 1, dtype=np.uint64) << np.uint64(T.ID_BITS - FRAGMENT_BITS)

    def run(batches):
        bitmap = cells.value
        for batch in batches:
            held = batch.column("doc_id")
            doc = held.fill_null(0).to_numpy(zero_copy_only=False)
            at = _bits_of(doc, bits)
            there = (bitmap[at >> 3] >> (7 - (at & 7)) & 1).astype(bool) & ~np.asarray(held.is_null())
            if not there.any():
                continue
            batch = batch.filter(pa.array(there))
            doc = doc[there]
            for lo, hi, ids, bounds in sets(batch):
                keys = T.signed(_set_keys(ids, bounds))
                out = []
                for r in range(hi - lo):
                    own = ids[bounds[r] : bounds[r + 1]]
                    if parts == 1:
                        out.append((r, 0, len(own), own.tobytes()))
                        continue
                    inner = np.searchsorted(own, cut)
                    inner[-1] = len(own)
                    out += [(r, f, len(own), own[inner[f] : inner[f + 1]].tobytes()) for f in range(parts)]
                r = np.array([x[0] for x in out])
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(doc[lo:hi][r]),
                        pa.array(keys[r]),
                        pa.array([x[1] for x in out], pa.int32()),
                        pa.array([x[2] for x in out], pa.int32()),
                        pa.array([x[3] for x in out], pa.binary()),
                    ],
                    names=["doc", "node", "fragment", "n", "ids"],
                )

    raw = docs.select("doc_id", "text").mapInArrow(run, "doc long, node long, fragment int, n int, ids binary")
    return raw.join(wanted, ["doc", "node"], "left_semi")


def _partial_overlaps(batches):
    for batch in batches:
        a, b = batch.column("ids_a"), batch.column("ids_b")
        got = [
            len(np.intersect1d(np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64), assume_unique=True))
            for x, y in zip(a, b, strict=True)
        ]
        yield pa.RecordBatch.from_arrays(
            [*(batch.column(c) for c in ("a", "b", "fragment", "n_a", "n_b")), pa.array(got, pa.int32())],
            names=["a", "b", "fragment", "n_a", "n_b", "overlap"],
        )


def _linked_pairs(docs: DataFrame, pairs: DataFrame, nodes: DataFrame, sets: Sets, percent: int) -> DataFrame:
    """Those of the staged pairs (a, b) whose summed fragment overlaps reach the threshold."""
    ends = pairs.select(F.col("a").alias("doc")).union(pairs.select(F.col("b").alias("doc"))).distinct()
    seg = _segments(docs, nodes.join(ends, "doc", "left_semi").select("doc", "node"), sets, True)
    one = seg.select(F.col("doc").alias("a"), "fragment", F.col("n").alias("n_a"), F.col("ids").alias("ids_a"))
    two = seg.select(F.col("doc").alias("b"), "fragment", F.col("n").alias("n_b"), F.col("ids").alias("ids_b"))
    parts = F.explode(F.sequence(F.lit(0), F.lit((1 << FRAGMENT_BITS) - 1)))
    met = pairs.select("a", "b", parts.alias("fragment")).join(one, ["a", "fragment"]).join(two, ["b", "fragment"])
    partial = met.select("a", "b", "fragment", "n_a", "n_b", "ids_a", "ids_b").mapInArrow(
        _partial_overlaps, "a long, b long, fragment int, n_a int, n_b int, overlap int"
    )
    # max first: a repeated input row repeats a fragment
    once = partial.groupBy("a", "b", "fragment").agg(F.max("overlap").alias("overlap"), F.max(F.col("n_a") + F.col("n_b")).alias("both"))
    whole = once.groupBy("a", "b").agg(F.sum("overlap").alias("overlap"), F.max("both").alias("both"))
    return whole.where(F.lit(100) * F.col("overlap") >= F.lit(percent) * (F.col("both") - F.col("overlap"))).select("a", "b")


def _block_forest(percent: int):
    """Spanning forest of the links inside one block of nodes."""

    def run(table):
        first = {}
        for i, doc in enumerate(table.column("doc").to_pylist()):
            first.setdefault(doc, i)
        docs = np.array(sorted(first), dtype=np.int64)
        cells = table.column("ids").to_pylist()
        own = [np.frombuffer(cells[first[d]], dtype=np.uint64) for d in docs.tolist()]
        sizes = np.array([len(x) for x in own], dtype=np.int64)
        row, ids = np.repeat(np.arange(len(docs)), sizes), np.concatenate(own)
        order = np.argsort(ids, kind="stable")
        row, ids = row[order], ids[order]
        new = np.concatenate([[True], ids[1:] != ids[:-1]])
        column = np.cumsum(new) - 1
        shared = np.bincount(column)[column] > 1
        row, column = row[shared], np.unique(column[shared], return_inverse=True)[1]
        overlap = np.zeros((len(docs), len(docs)), dtype=np.float32)
        width = 4096
        for lo in range(0, int(column.max()) + 1 if len(column) else 0, width):
            here = slice(*np.searchsorted(column, [lo, lo + width]))
            part = np.zeros((len(docs), width), dtype=np.float32)
            part[row[here], column[here] - lo] = 1
            overlap += part @ part.T
        counts = overlap.astype(np.int64)
        union = sizes[:, None] + sizes[None, :] - counts
        linked = (100 * counts >= percent * union) & (counts > 0)
        np.fill_diagonal(linked, True)
        label = np.arange(len(docs))
        while True:
            least = np.where(linked, label[None, :], len(docs)).min(axis=1)
            least = least[least]
            if (least == label).all():
                break
            label = least
        moved = label != np.arange(len(docs))
        return pa.table({"a": pa.array(docs[moved], pa.int64()), "b": pa.array(docs[label[moved]], pa.int64())})

    return run


def _hot_links(docs: DataFrame, live: DataFrame, hot: DataFrame, nodes: DataFrame, sets: Sets, percent: int) -> DataFrame | None:
    """Links among nodes that share a hot n-gram, found in blocks; None if there are none.

    Nodes chained by hot n-grams form a group. A group is cut by set size
    (linked sets lie in one size class or in neighbouring ones) and by hash,
    and every two cuts that can hold a link form a block.
    """
    shared = live.join(hot.select("gram", "pivot"), "gram")
    groups = staged(connected(shared.select(F.col("doc").alias("a"), F.col("pivot").alias("b"))), "groups")
    size_class = F.floor(F.log(F.col("n").cast("double")) / F.lit(math.log(100 / percent)))
    member = staged(
        shared.groupBy("doc").agg(F.max("n").alias("n")).join(groups.withColumnRenamed("node", "doc"), "doc")
        .select("doc", "n", F.col("component").alias("grp"), size_class.cast("int").alias("size_class")),
        "members",
    )
    unstage(groups)
    dealt = member.groupBy("grp", "size_class").agg(F.ceil(F.count("*") / F.lit(BLOCK)).cast("int").alias("cuts"))
    cut = dealt.select("grp", "size_class", "cuts", F.explode(F.sequence(F.lit(0), F.col("cuts") - 1)).alias("cut"))
    other = cut.select("grp", F.col("size_class").alias("size_b"), F.col("cut").alias("cut_b"))
    block = (
        cut.join(other, "grp")
        .where("(size_b = size_class and cut_b >= cut) or size_b = size_class + 1")
        .select("grp", "size_class", "cut", "size_b", "cut_b", F.xxhash64("grp", "size_class", "cut", "size_b", "cut_b").alias("block"))
    )
    sides = block.select("grp", "size_class", "cut", "block").union(block.select("grp", F.col("size_b"), F.col("cut_b"), "block")).distinct()
    placed = (
        member.join(dealt, ["grp", "size_class"])
        .select("doc", "grp", "size_class", F.pmod(F.xxhash64("doc"), F.col("cuts")).cast("int").alias("cut"))
        .join(sides, ["grp", "size_class", "cut"])
        .select("doc", "block")
    )
    seg = _segments(docs, nodes.join(member, "doc", "left_semi").select("doc", "node"), sets, False)
    return placed.join(seg, "doc").select("block", "doc", "ids").groupBy("block").applyInArrow(_block_forest(percent), "a long, b long")


def jaccard_components(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """docs (doc_id, text) -> doc_id, n_shingles, component_id, one row per input row.

    Two documents link when 100 * intersection >= percent * union of their
    distinct word n-grams; component_id is the smallest doc_id reachable.
    """
    return set_components(docs, partial(_sets, n=n), percent)


def set_components(docs: DataFrame, sets: Sets, percent: int) -> DataFrame:
    """The same for any sets of identities that texts give."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    profile = staged(docs.mapInArrow(_profile(sets), "doc_id long, n_shingles long, node long, sketch binary"), "profile")
    ranks = spark.sparkContext.broadcast(_frequency_ranks(profile))
    rows = profile.where("n_shingles >= 0").drop("sketch")
    nodes = staged(
        rows.where("n_shingles > 0 and doc_id is not null").groupBy("node").agg(F.min("doc_id").alias("doc")), "nodes"
    )
    heads = docs.mapInArrow(_heads(sets, percent, ranks), "gram long, node long, n int")
    met = heads.groupBy("gram").agg(F.min("node").alias("lo"), F.max("node").alias("hi")).where("lo < hi").select("gram")
    live = staged(heads.join(met, "gram").join(nodes, "node").select("gram", "doc", "n").distinct(), "live")

    fits = F.lit(100) * F.least("n", "m") >= F.lit(percent) * F.greatest("n", "m")
    # beyond the shared part of their heads, two sets can share only the rest of the set whose head ends first
    rest = F.greatest(*(F.ceil(F.lit(percent) * F.col(c) / F.lit(100)) - 1 for c in ("n", "m")))
    enough = (F.col("c") + rest) * F.lit(100 + percent) >= F.lit(percent) * (F.col("n") + F.col("m"))
    pivots = live.groupBy("gram").agg(F.min_by("doc", F.struct(F.xxhash64("doc"), "doc")).alias("b"), F.min_by("n", F.struct(F.xxhash64("doc"), "doc")).alias("m"))
    # a pair that this count passes over is looked at again below, with all its n-grams
    pairs = staged(
        live.join(pivots, "gram").where(fits & (F.col("doc") != F.col("b")))
        .groupBy(F.col("doc").alias("a"), "b").agg(F.count("*").alias("c"), F.first("n").alias("n"), F.first("m").alias("m"))
        .where(enough).select("a", "b"), "pairs",
    )
    links = staged(_linked_pairs(docs, pairs, nodes, sets, percent), "links")
    labels = staged(connected(links), "labels")

    labelled = staged(
        live.join(labels.withColumnRenamed("node", "doc"), "doc", "left")
        .select("gram", "doc", "n", F.coalesce("component", "doc").alias("label")), "labelled",
    )
    load = (
        labelled.groupBy("gram").agg(F.count("*").alias("c"), F.min("label").alias("lo"), F.max("label").alias("hi"), F.min("doc").alias("pivot"))
        .where("lo < hi").select("gram", "c", "pivot")
    )
    load = staged(load, "load")
    # a pair that shares a hot n-gram meets in a block; any other has all its shared n-grams counted here
    cold = labelled.join(load.where(F.col("c") <= HOT).select("gram"), "gram")
    # partitions by set size: a set meets those of its own class and of the next one up
    cls = F.floor(F.log(F.col("n").cast("double")) / F.lit(math.log(100 / percent))).cast("int")
    left = cold.select("gram", cls.alias("size_class"), F.col("doc").alias("a"), "n", F.col("label").alias("label_a"))
    right = cold.select("gram", F.explode(F.array(cls, cls - 1)).alias("size_class"), cls.alias("own"), F.col("doc").alias("b"), F.col("n").alias("m"), "label")
    once = (F.col("own") > F.col("size_class")) | (F.col("a") < F.col("b"))
    open_pairs = (
        left.join(right, ["gram", "size_class"]).where(fits & once & (F.col("label_a") != F.col("label")))
        .select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), F.when(F.col("a") < F.col("b"), F.col("n")).otherwise(F.col("m")).alias("n"), F.when(F.col("a") < F.col("b"), F.col("m")).otherwise(F.col("n")).alias("m"))
        .groupBy("a", "b").agg(F.count("*").alias("c"), F.first("n").alias("n"), F.first("m").alias("m"))
        .where(enough).select("a", "b")
        .join(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), ["a", "b"], "left_anti")
    )
    more = staged(open_pairs, "pairs")
    found = links.union(staged(_linked_pairs(docs, more, nodes, sets, percent), "links"))
    hot = staged(load.where(F.col("c") > HOT), "hot")
    if not hot.isEmpty():
        found = found.union(staged(_hot_links(docs, labelled, hot, nodes, sets, percent), "links"))
    final = staged(connected(found), "labels")
    unstage(live, labels, labelled, load, pairs, more, hot)
    by_node = nodes.join(final.withColumnRenamed("node", "doc"), "doc", "left").select("node", F.coalesce("component", "doc").alias("found"))
    return rows.join(by_node, "node", "left").select(
        "doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("found")).otherwise(F.col("doc_id")).alias("component_id")
    )
