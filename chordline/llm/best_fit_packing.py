"""Conflict-constrained best-fit packing of documents into bins of equal capacity.

A document longer than a bin is cut into full pieces, which fill bins alone,
and a rest. Rests are dealt by hash into packing groups of about GROUP pieces,
so that no source or cluster can fill a group beyond its share, and each group
is packed on its own, longest piece first. Open bins are ordered by residual; a
bin carries bitmaps of its sources (a source may come PER_SOURCE times, one
bitmap for each time) and of its duplicate clusters (once): near copies in the
whole input, found by sketches of their five-word shingles. The successor
search starts at the tightest residual that holds the piece and goes on until a
bin without conflict is found; among equal residuals the oldest bin wins.

Defined results: null and empty texts have one token, their end; a null source
is a source of its own and a null cluster conflicts with nothing; repeated rows
are packed each; pieces of no document are lost or repeated.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .near_clusters import near_clusters

CAPACITY = 2048
PER_SOURCE = 2
GROUP = 8192


class Bins:
    """Open bins of one group, ordered by (residual, age)."""

    def __init__(self, capacity: int, per_source: int):
        self.capacity, self.per_source = capacity, per_source
        self.order: list[tuple[int, int]] = []
        self.sources: list[list[int]] = []
        self.clusters: list[int] = []

    def place(self, length: int, source: int, cluster: int | None) -> int:
        """Bin of a piece; source and cluster are bit numbers of this group."""
        one, mark = 1 << source, 0 if cluster is None else 1 << cluster
        order = self.order
        at = bisect_left(order, (length, -1))
        while at < len(order):
            residual, b = order[at]
            planes = self.sources[b]
            if not planes[-1] & one and not self.clusters[b] & mark:
                del order[at]
                break
            at += 1
        else:
            b, residual = len(self.clusters), self.capacity
            self.sources.append([0] * self.per_source)
            self.clusters.append(0)
            planes = self.sources[b]
        for k, plane in enumerate(planes):
            if not plane & one:
                planes[k] = plane | one
                break
        self.clusters[b] |= mark
        if residual > length:
            insort(order, (residual - length, b))
        return b


def pack_group(pieces: list[tuple], capacity: int = CAPACITY, per_source: int = PER_SOURCE) -> list[int]:
    """Bin number of each piece (length, source, cluster, tie-break), best fit by falling length."""
    bins = Bins(capacity, per_source)
    source_bit: dict = {}
    times: dict = {}
    for _, _, cluster, _ in pieces:
        times[cluster] = times.get(cluster, 0) + 1
    # a cluster with one piece here cannot conflict
    cluster_bit = {c: i for i, c in enumerate(c for c, n in times.items() if n > 1 and c is not None)}
    out = [0] * len(pieces)
    for i in sorted(range(len(pieces)), key=lambda i: (-pieces[i][0], pieces[i][3])):
        length, source, cluster, _ = pieces[i]
        out[i] = bins.place(length, source_bit.setdefault(source, len(source_bit)), cluster_bit.get(cluster))
    return out


def token_count(text):
    """Words and one end."""
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")) + 1


def pack(docs: DataFrame, capacity: int = CAPACITY, per_source: int = PER_SOURCE, group: int = GROUP) -> DataFrame:
    """docs (doc_id, text, source) -> doc_id, piece, first_token, n_tokens, bin_id: where every token goes."""
    # digests only: whole texts never leave their scan
    key = F.xxhash64("doc_id", "text", "source")
    sized = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), "source", token_count(F.col("text")).cast("long").alias("tokens"), key.alias("key")
    )
    sized = sized.join(near_clusters(docs.select(key.alias("key"), F.lower("text").alias("text"))), "key", "left")
    groups = max(1, docs.count() // group)

    def run(table):
        names = ("doc_id", "source", "tokens", "cluster", "key", "grp")
        doc, source, tokens, cluster, key, grp = (table.column(c).to_pylist() for c in names)
        rest = [i for i in range(len(doc)) if tokens[i] % capacity]
        where = pack_group([(tokens[i] % capacity, source[i], cluster[i], (key[i], doc[i] is None, doc[i] or 0)) for i in rest], capacity, per_source)
        out, next_bin = [], max(where, default=-1) + 1
        for i, b in zip(rest, where, strict=True):
            full = tokens[i] // capacity
            out.append((doc[i], full, full * capacity, tokens[i] % capacity, b))
        for i in sorted(range(len(doc)), key=lambda i: (key[i], doc[i] is None, doc[i] or 0)):
            for k in range(tokens[i] // capacity):
                out.append((doc[i], k, k * capacity, capacity, next_bin))
                next_bin += 1
        g = grp[0] if grp else 0
        cols = list(zip(*out, strict=True)) if out else [[]] * 5
        return pa.table(
            {
                "doc_id": pa.array(cols[0], pa.int64()), "piece": pa.array(cols[1], pa.int64()), "first_token": pa.array(cols[2], pa.int64()),
                "n_tokens": pa.array(cols[3], pa.int64()), "bin_id": pa.array([(g << 32) | b for b in cols[4]], pa.int64()),
            }
        )

    # rows alike in all that matters are counted first and dealt by their number, so that no group takes them all
    alike = sized.groupBy("doc_id", "source", "tokens", "cluster", "key").agg(F.count("*").alias("times"))
    dealt = alike.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("times")))).withColumn("grp", F.pmod(F.xxhash64("key", "copy"), F.lit(groups)))
    return dealt.groupBy("grp").applyInArrow(run, "doc_id long, piece long, first_token long, n_tokens long, bin_id long")
