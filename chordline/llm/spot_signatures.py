"""Document fingerprints from chains of content words that follow common-word anchors.

A signature is an anchor with the next content words after it; a document's
fingerprint is its sorted set of 32-bit signatures. Likeness is the Jaccard
similarity of two sets, skipped when their lengths alone rule a match out.
`near_groups` finds all matches at a threshold: equal sets are one node, sets
are partitioned by length so that only equal or neighbouring partitions can
match, and candidates meet on the rarest signatures of their sets.

Defined results: null is the empty text; a text with words but no anchor chain
has one signature of its whole word sequence; a text without words has the
empty fingerprint, and two empty fingerprints have likeness 1. Rows without
doc_id come first in the order of documents; rows of one doc_id are ordered by
text; the document after the last is the first.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _text as T
from .ngram_join import set_components

# Common words of the languages served.
ANCHORS = (
    "a an and are as at be by for from had has have he her his in is it of on or she that the their there they this to was we were which with you "
    "au aux avec ce dans de des du elle en est et il la le les leur mais ne nous ou par pas pour qui que sa se son sur un une "
    "als auch auf aus bei das dem den der die ein eine er es für im ist mit nach nicht sich sie sind und von vor war wie zu zur "
    "al como con del el era los las lo más no para pero por su sus una uno y ya"
).split()
#: Content words of a chain, and the stride between them.
CHAIN, STRIDE = 2, 1
BLOCK_DOCS, MOST_BLOCKS = 2048, 2000

_CLEAN = T.LOWER.copy()
for _b in range(128):
    if not (48 <= _b <= 57 or 97 <= _CLEAN[_b] <= 122):
        _CLEAN[_b] = 0x20


def _hashes(words: list[str]) -> np.ndarray:
    data, offsets = T.buffers(pa.array([" ".join(words)]))
    return np.unique(T.Words(_CLEAN[data], offsets).hashes)


_ANCHOR_HASHES = _hashes(ANCHORS)


def fingerprints(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(32-bit signatures, bounds per row), ascending and distinct inside a row."""
    parts, bounds = [np.empty(0, dtype=np.uint32)], [0]
    for lo, hi, data, offsets in T.slices(texts):
        words = T.Words(_CLEAN[data], offsets)
        h, row = words.hashes, words.row
        at = np.searchsorted(_ANCHOR_HASHES, h).clip(max=len(_ANCHOR_HASHES) - 1)
        anchor = _ANCHOR_HASHES[at] == h
        spot, content = np.flatnonzero(anchor), np.flatnonzero(~anchor)
        first = np.searchsorted(content, spot)
        last = first + (CHAIN - 1) * STRIDE
        whole = last < len(content)
        spot, first, last = spot[whole], first[whole], last[whole]
        inside = row[content[last]] == row[spot] if len(spot) else np.empty(0, dtype=bool)
        spot, first = spot[inside], first[inside]
        value = h[spot] * np.uint64(0x9E3779B97F4A7C15)
        for k in range(CHAIN):
            value += T.mix(h[content[first + k * STRIDE]] + np.uint64(k + 1))
        rows, values = row[spot], T.mix(value)
        bare = np.flatnonzero((np.bincount(rows, minlength=hi - lo) == 0) & (np.diff(words.first) > 0))
        if len(bare):
            order = np.arange(len(h), dtype=np.uint64) - words.first[:-1][row].astype(np.uint64)
            sums = np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum(T.mix(h + T.mix(order + np.uint64(1))))])
            rows = np.concatenate([rows, bare])
            values = np.concatenate([values, T.mix(sums[words.first[bare + 1]] - sums[words.first[bare]])])
        ids, b = T.sets_by_row(rows, (values >> np.uint64(32)) << np.uint64(32), hi - lo)
        parts.append((ids >> np.uint64(T.ID_BITS - 32)).astype(np.uint32))
        bounds.extend((b[1:] + bounds[-1]).tolist())
    return np.concatenate(parts), np.array(bounds)


def likeness(a: np.ndarray, b: np.ndarray, at_least: float = 0.0) -> float:
    """Jaccard similarity of two sorted sets; 0 without comparing when the lengths cannot reach at_least."""
    if not len(a) and not len(b):
        return 1.0
    if min(len(a), len(b)) < at_least * max(len(a), len(b)) or not len(a) or not len(b):
        return 0.0
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def _hex(values: np.ndarray) -> str:
    return values.astype(">u4").tobytes().hex()


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text) -> doc_id, fingerprint, n_signatures."""

    def run(batches):
        for batch in batches:
            values, bounds = fingerprints(batch.column("text"))
            own = [_hex(values[a:b]) for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(own, pa.string()), pa.array(np.diff(bounds))], names=["doc_id", "fingerprint", "n_signatures"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fingerprint string, n_signatures long")


def _signature_sets(batch: pa.RecordBatch):
    """Signatures as identities of the set join; texts without a word, and rows without doc_id, have none."""
    values, bounds = fingerprints(batch.column("text"))
    yield 0, batch.num_rows, values.astype(np.uint64) << np.uint64(T.ID_BITS - 32), bounds


def near_groups(docs: DataFrame, percent: int = 80) -> DataFrame:
    """docs (doc_id, text) -> doc_id, near_group, n_signatures: the smallest doc_id reachable by matches.

    Two fingerprints match when their Jaccard similarity reaches the threshold.
    Equal sets are one node. Sets are partitioned by length class, and only
    equal or neighbouring partitions meet, on the signatures of their heads,
    rarest first; comparisons are pruned by both lengths and by how many
    signatures of their heads two sets share, and signatures that many sets
    share are worked off in blocks. Empty fingerprints match nothing here.
    """
    found = set_components(docs, _signature_sets, percent)
    return found.select("doc_id", F.col("component_id").alias("near_group"), F.col("n_shingles").alias("n_signatures"))


def _in_order(docs: DataFrame, groups: DataFrame) -> DataFrame:
    """Rows dealt by ranges of doc_id; the first rows of a range also go, as its tail, to the range before it.

    groups (doc_id, near_group), one row per doc_id, go the same way in front of their documents, so no result is dealt again.
    """
    rank = F.coalesce(F.col("doc_id"), F.lit(-(2**63)))
    count = docs.count()
    n = min(max(1, count // BLOCK_DOCS), MOST_BLOCKS)
    marks = docs.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)] or [1.0], 10 * n + 100).alias("m")).first()["m"] if n > 1 else []
    marks = sorted(set(marks or []))
    bounds = F.array(*[F.lit(m).cast("long") for m in marks]) if marks else F.array().cast("array<long>")
    block = F.size(F.filter(bounds, lambda m: m <= rank))
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), rank.alias("rank"), block.alias("block"))
    # one row per range, at most MOST_BLOCKS
    own = groups.select("doc_id", F.lit(None).cast("string").alias("text"), rank.alias("rank"), block.alias("block"), F.lit(0).alias("tail"), "near_group")
    heads = sorted((r["block"], r["head"]) for r in rows.groupBy("block").agg(F.min("rank").alias("head")).collect())
    if not heads:
        return own
    before = [(heads[i][1], heads[i - 1][0]) for i in range(len(heads))]
    tails = docs.sparkSession.createDataFrame(before, "rank long, before int")
    extra = rows.drop("block").join(F.broadcast(tails), "rank").select("doc_id", "text", "rank", F.col("before").alias("block"), F.lit(1).alias("tail"))
    texts = rows.withColumn("tail", F.lit(0)).unionByName(extra).withColumn("near_group", F.lit(None).cast("long"))
    # nulls first: a group before the texts of its documents, which are never null here
    return texts.unionByName(own).repartition("block").sortWithinPartitions("block", "tail", "rank", F.col("text").asc_nulls_first())


_SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, near_group long"


def _edit(batches):
    """Stream of ordered rows -> results; each row waits for the next one of its range."""

    def sets(texts):
        values, bounds = fingerprints(pa.array(texts, pa.string()))
        return [values[a:b] for a, b in zip(bounds[:-1], bounds[1:], strict=True)]

    pending = None  # (block, tail, doc_id, text, signatures, group)
    group_of, group = None, None
    for whole in batches:
        for at in range(0, whole.num_rows, 512):
            batch = whole.slice(at, 512)
            own = []
            for doc, text, found in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "near_group")), strict=True):
                if text is None:
                    group_of, group = doc, found
                else:
                    own.append(group if doc is not None and doc == group_of else None)
            batch = batch.filter(batch.column("text").is_valid())
            if not batch.num_rows:
                continue
            texts = batch.column("text").to_pylist()
            rows = list(zip(batch.column("block").to_pylist(), batch.column("tail").to_pylist(), batch.column("doc_id").to_pylist(), texts, sets(texts), own, strict=True))
            if pending is not None:
                rows.insert(0, pending)
            pending = rows[-1]
            done = [(x, y) for x, y in zip(rows, rows[1:], strict=False) if not x[1]]
            edited = [x[3][: len(x[3]) - len(x[3]) // 4] + y[3][: len(x[3]) // 4] for x, y in done]
            marks = sets(edited)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([x[2] for x, _ in done], pa.int64()),
                    pa.array([len(x[3]) for x, _ in done], pa.int64()),
                    pa.array([hashlib.sha256(e.encode("utf-8")).hexdigest() for e in edited], pa.string()),
                    pa.array([_hex(x[4]) for x, _ in done], pa.string()),
                    pa.array([_hex(m) for m in marks], pa.string()),
                    pa.array([likeness(x[4], m) for (x, _), m in zip(done, marks, strict=True)], pa.float64()),
                    pa.array([likeness(x[4], y[4]) for x, y in done], pa.float64()),
                    pa.array([x[5] for x, _ in done], pa.int64()),
                ],
                names=[c.split()[0] for c in _SCHEMA.split(", ")],
            )


def fingerprint_edits(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text) -> fingerprints of each text and of its edited text, their likenesses, and near_group (null without doc_id)."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    # rows of one doc_id with several texts take the smallest group of them
    groups = near_groups(docs).where("doc_id is not null").groupBy("doc_id").agg(F.min("near_group").alias("near_group"))
    return _in_order(docs, groups).select("block", "tail", "doc_id", "text", "near_group").mapInArrow(_edit, _SCHEMA)
