"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages. Every passage is encoded (rates of byte
classes, word lengths, repetition), gated attention learnt from document
labels alone weighs the passages, and the weighted representation is scored.
Training uses a bounded, hash-chosen sample (DOCS_PER_CLASS of each label);
scoring covers every passage of every text.

Defined results: a null or empty text is a bag of one blank passage; without
any labelled row every score is 0.5; repeated rows give one result row each.
Labels, lang, source and doc_id are never inputs of a score.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _text as T
from ._common import hash_sample, remainder

#: Bound of the training sample.
DOCS_PER_CLASS = 1200
PASSAGE_WORDS = 64
ENCODED, GATE = 12, 6
STEPS, BATCH, RATE = 400, 128, 0.02
KEEP_AT = 0.3

# Byte classes whose rates describe a passage.
_CLASSES = ["ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789", ".", ",", "!?", "|", "#$%&*@^~=+_<>{}[]/\\", "\n", "-'\"();:"]
_CLASS = np.zeros(256, dtype=np.int64)
for _i, _chars in enumerate(_CLASSES):
    _CLASS[[ord(c) for c in _chars]] = _i + 1
_CLASS[128:] = len(_CLASSES) + 1
_CLASS[[0x20, 0x09, 0x0D]] = 0
N_CLASSES = len(_CLASSES) + 2
FEATURES = N_CLASSES + 5


def passages(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(features per passage, bounds per row); every row has a passage at least."""
    n_rows = len(offsets) - 1
    words = T.Words(T.LOWER[data], offsets)
    counts = np.diff(words.first)
    per = np.maximum(1, -(-counts // PASSAGE_WORDS))
    bounds = np.concatenate([[0], np.cumsum(per)])
    out = np.zeros((bounds[-1], FEATURES), dtype=np.float32)
    n_words = len(words.starts)
    if n_words:
        index = np.arange(n_words) - words.first[:-1][words.row]
        passage = bounds[:-1][words.row] + index // PASSAGE_WORDS
        size = np.bincount(passage, minlength=len(out)).astype(np.float64)
        # bytes of a passage: from its first word to the next passage's first word
        heads = np.flatnonzero(np.concatenate([[True], passage[1:] != passage[:-1]]))
        owner = np.zeros(len(data), dtype=np.int64)
        owner[words.starts[heads[1:]]] = 1
        owner = passage[heads][np.cumsum(owner)]
        table = np.bincount(owner * N_CLASSES + _CLASS[data], minlength=len(out) * N_CLASSES).reshape(-1, N_CLASSES)
        length = np.maximum(1, table.sum(axis=1, keepdims=True))
        out[:, :N_CLASSES] = table / length
        packed = np.sort((passage.astype(np.uint64) << np.uint64(40)) | (words.hashes >> np.uint64(24)))
        fresh = np.concatenate([[True], packed[1:] != packed[:-1]])
        distinct = np.bincount((packed[fresh] >> np.uint64(40)).astype(np.int64), minlength=len(out))
        runs = np.flatnonzero(fresh)
        times = np.diff(np.append(runs, n_words))
        most = np.zeros(len(out))
        np.maximum.at(most, (packed[runs] >> np.uint64(40)).astype(np.int64), times)
        chars = words.ends - words.starts
        safe = np.maximum(size, 1)
        mean = np.bincount(passage, weights=chars, minlength=len(out)) / safe
        out[:, N_CLASSES] = distinct / safe
        out[:, N_CLASSES + 1] = most / safe
        out[:, N_CLASSES + 2] = np.minimum(mean, 40) / 10
        out[:, N_CLASSES + 3] = np.sqrt(np.maximum(np.bincount(passage, weights=chars.astype(float) ** 2, minlength=len(out)) / safe - mean**2, 0)).clip(0, 40) / 10
        out[:, N_CLASSES + 4] = size / PASSAGE_WORDS
    assert len(bounds) == n_rows + 1
    return out, bounds


class Scorer:
    """Encoder, gated attention and output weights, with the scaling of the features."""

    def __init__(self, seed: int = 3):
        rng = np.random.default_rng(seed)
        draw = lambda *s: rng.normal(0, s[0] ** -0.5, s)
        self.mean, self.scale = np.zeros(FEATURES), np.ones(FEATURES)
        self.p = {"w": draw(FEATURES, ENCODED), "b": np.zeros(ENCODED), "v": draw(ENCODED, GATE), "u": draw(ENCODED, GATE), "a": draw(GATE), "o": draw(ENCODED), "c": np.zeros(1)}

    def forward(self, x: np.ndarray, bounds: np.ndarray):
        p, starts = self.p, bounds[:-1]
        bag = np.repeat(np.arange(len(starts)), np.diff(bounds))
        f = (x - self.mean) / self.scale
        h = np.tanh(f @ p["w"] + p["b"])
        left, right = np.tanh(h @ p["v"]), 1 / (1 + np.exp(-(h @ p["u"])))
        e = (left * right) @ p["a"]
        e = np.exp(e - np.maximum.reduceat(e, starts)[bag])
        weight = e / np.add.reduceat(e, starts)[bag]
        z = np.add.reduceat(weight[:, None] * h, starts)
        score = 1 / (1 + np.exp(-np.clip(z @ p["o"] + p["c"][0], -30, 30)))
        return score, (bag, f, h, left, right, weight, z)

    def gradient(self, x, bounds, label) -> dict:
        p, starts = self.p, bounds[:-1]
        score, (bag, f, h, left, right, weight, z) = self.forward(x, bounds)
        d = (score - label) / len(label)
        g = {"o": z.T @ d, "c": np.array([d.sum()])}
        dz = (d[:, None] * p["o"])[bag]
        dw = (dz * h).sum(axis=1)
        de = weight * (dw - np.add.reduceat(weight * dw, starts)[bag])
        g["a"] = (left * right).T @ de
        dl, dr = de[:, None] * p["a"] * right * (1 - left**2), de[:, None] * p["a"] * left * right * (1 - right)
        g["v"], g["u"] = h.T @ dl, h.T @ dr
        dh = (weight[:, None] * dz + dl @ p["v"].T + dr @ p["u"].T) * (1 - h**2)
        g["w"], g["b"] = f.T @ dh, dh.sum(axis=0)
        return g


def train(bags: list[np.ndarray], labels: np.ndarray, steps: int = STEPS) -> Scorer:
    """Adam on batches with as many bags of either label."""
    net, rng = Scorer(), np.random.default_rng(5)
    every = np.concatenate(bags).astype(np.float64)
    net.mean, net.scale = every.mean(axis=0), every.std(axis=0) + 1e-3
    sides = [np.flatnonzero(labels == k) for k in (0, 1)]
    sides = [s for s in sides if len(s)]
    m = {k: np.zeros_like(v) for k, v in net.p.items()}
    s = {k: np.zeros_like(v) for k, v in net.p.items()}
    for step in range(1, steps + 1):
        pick = np.concatenate([rng.choice(side, BATCH // len(sides)) for side in sides])
        bounds = np.concatenate([[0], np.cumsum([len(bags[i]) for i in pick])])
        g = net.gradient(np.concatenate([bags[i] for i in pick]), bounds, labels[pick])
        rate = RATE * (1 - 0.9 * step / steps)
        for k, v in net.p.items():
            m[k] = 0.9 * m[k] + 0.1 * (g[k] + 1e-4 * v)
            s[k] = 0.99 * s[k] + 0.01 * g[k] ** 2
            v -= rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.99**step)) + 1e-8)
    return net


def learn(docs: DataFrame, labels: DataFrame) -> Scorer | None:
    """docs (doc_id, text) without held-out rows, labels (doc_id, quality) -> scorer; None if nothing is labelled."""
    known = labels.where("quality in (0, 1) and doc_id is not null").select("doc_id", F.col("quality").cast("int").alias("quality"))
    # repeated or contradicting labels of a document count as its largest
    known = known.groupBy("doc_id").agg(F.max("quality").alias("quality"))
    chosen = hash_sample(known.where(remainder(F.col("doc_id"), 5) != 0), "quality", DOCS_PER_CLASS)

    def encode(batches):
        for batch in batches:
            out = []
            for _, _, data, offsets in T.slices(batch.column("text")):
                x, bounds = passages(data, offsets)
                out += [x[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("quality"), pa.array(out, pa.binary())], names=["doc_id", "quality", "bag"])

    # at most 2 * DOCS_PER_CLASS ids are broadcast, and as many encoded bags return
    sample = docs.join(F.broadcast(chosen), "doc_id").select("doc_id", "quality", "text").mapInArrow(encode, "doc_id long, quality int, bag binary")
    rows = sorted((r["doc_id"], r["quality"], bytes(r["bag"])) for r in sample.collect())
    if not rows:
        return None
    bags = [np.frombuffer(b, dtype=np.float32).reshape(-1, FEATURES) for _, _, b in rows]
    return train(bags, np.array([q for _, q, _ in rows]))


def score(docs: DataFrame, net: Scorer | None, *kept: str) -> DataFrame:
    """docs (doc_id, text, ...) -> doc_id, *kept, score."""
    held = docs.sparkSession.sparkContext.broadcast(net)
    kinds = dict(docs.dtypes)

    def run(batches):
        net = held.value
        for batch in batches:
            got = np.full(batch.num_rows, 0.5)
            for lo, hi, data, offsets in T.slices(batch.column("text")) if net else ():
                x, bounds = passages(data, offsets)
                got[lo:hi] = net.forward(x, bounds)[0]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", *kept)), pa.array(got)], names=["doc_id", *kept, "score"])

    schema = ", ".join([f"`{c}` {kinds[c]}" for c in ("doc_id", *kept)] + ["score double"])
    return docs.select("doc_id", *[c for c in kept if c != "text"], "text").mapInArrow(run, schema)


def score_quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """-> doc_id, held_out, score, predicted (1 if score >= 0.3)."""
    fold = docs.select("doc_id", "text", (remainder(F.col("doc_id"), 5) == 0).alias("held_out"))
    net = learn(fold.where(~F.col("held_out")).select("doc_id", "text"), labels)
    return score(fold.select("doc_id", "held_out", "text"), net, "held_out").withColumn("predicted", F.when(F.col("score") >= KEEP_AT, 1).otherwise(0))
