"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads every byte of every text in windows, forwards and backwards,
labels every position with language probabilities, and a document's
probabilities are the mean over its positions. It is trained in numpy by
backpropagation through time on a bounded, hash-chosen sample of documents per
language (DOCS_PER_LANGUAGE), so training cost does not grow with the corpus;
the model is a few kilobytes and is broadcast.

Defined results: a null text or one without a letter is 'und' with score 0;
with no labelled text to learn from every document is 'und'; repeated rows give
one result row each; rows without lang are predicted but not learnt from.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _text as T
from ._common import hash_sample, remainder

#: Bounds of the training sample: documents of a language, and of all while every language has one.
DOCS_PER_LANGUAGE, WINDOWS_PER_DOC, DOCS = 160, 6, 40_960
HIDDEN, WINDOW = 8, 40
STEPS, BATCH, RATE = 260, 192, 0.02
UNKNOWN = "und"

_PAD = 256
_FLAT = T.LOWER.copy()


def _windows(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(windows x WINDOW byte codes, owning row); short ends are padded."""
    sizes = np.diff(offsets)
    per = -(-sizes // WINDOW)
    row = np.repeat(np.arange(len(sizes)), per)
    grid = np.full(int(per.sum()) * WINDOW, _PAD, dtype=np.int16)
    first = np.concatenate([[0], np.cumsum(per)])[:-1] * WINDOW
    at = np.arange(len(data)) + np.repeat(first - offsets[:-1], sizes)
    grid[at] = _FLAT[data]
    return grid.reshape(-1, WINDOW), row


class Network:
    """Weights of both directions and of the labelling layer."""

    def __init__(self, languages: list[str], seed: int = 7):
        rng = np.random.default_rng(seed)
        self.languages = languages
        h, c = HIDDEN, len(languages)
        self.p = {}
        for d in "fb":
            self.p["x" + d] = rng.normal(0, 0.3, (257, 3 * h)).astype(np.float32)
            self.p["u" + d] = rng.normal(0, h**-0.5, (h, 3 * h)).astype(np.float32)
        self.p["o"] = rng.normal(0, 0.3, (2 * h, c)).astype(np.float32)
        self.p["c"] = np.zeros(c, dtype=np.float32)

    def run(self, grid: np.ndarray, keep: bool = False):
        """States of both directions, time first; with keep also what backpropagation needs."""
        n, width = grid.shape
        states, tape = {}, {}
        for d in "fb":
            x, u = self.p["x" + d], self.p["u" + d]
            h = np.zeros((n, HIDDEN), dtype=np.float32)
            out = np.empty((width, n, HIDDEN), dtype=np.float32)
            for t in range(width) if d == "f" else range(width - 1, -1, -1):
                a = x[grid[:, t]]
                g = 0.5 * np.tanh(0.5 * (a[:, : 2 * HIDDEN] + h @ u[:, : 2 * HIDDEN])) + 0.5
                reset, update = g[:, :HIDDEN], g[:, HIDDEN:]
                held = reset * h
                new = np.tanh(a[:, 2 * HIDDEN :] + held @ u[:, 2 * HIDDEN :])
                if keep:
                    tape[d, t] = (h, g, held, new)
                h = h + update * (new - h)
                out[t] = h
            states[d] = out
        return states, tape

    def logits(self, states) -> np.ndarray:
        o = self.p["o"]
        return states["f"] @ o[:HIDDEN] + states["b"] @ o[HIDDEN:] + self.p["c"]

    def probabilities(self, grid: np.ndarray) -> np.ndarray:
        """(position, window, language) probabilities."""
        z = self.logits(self.run(grid)[0])
        z = np.exp(z - z.max(axis=2, keepdims=True))
        return z / z.sum(axis=2, keepdims=True)

    def gradient(self, grid: np.ndarray, label: np.ndarray) -> tuple[float, dict]:
        """Mean cross entropy over the real positions and its gradient, by backpropagation through time."""
        states, tape = self.run(grid, keep=True)
        z = self.logits(states)
        z = np.exp(z - z.max(axis=2, keepdims=True))
        z /= z.sum(axis=2, keepdims=True)
        real = (grid != _PAD).T.astype(np.float32)
        total = max(1.0, float(real.sum()))
        n, width = grid.shape
        loss = -float((np.log(z[:, np.arange(n), label] + 1e-9) * real).sum()) / total
        z[:, np.arange(n), label] -= 1
        z *= (real / total)[:, :, None]
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        g["c"] = z.sum(axis=(0, 1))
        o = self.p["o"]
        for k, d in enumerate("fb"):
            mine = slice(k * HIDDEN, (k + 1) * HIDDEN)
            g["o"][mine] = np.einsum("tnh,tnc->hc", states[d], z, optimize=True)
            above = z @ o[mine].T
            u, gx, gu = self.p["u" + d], g["x" + d], g["u" + d]
            back = np.zeros((n, HIDDEN), dtype=np.float32)
            for t in range(width - 1, -1, -1) if d == "f" else range(width):
                h, gates, held, new = tape[d, t]
                reset, update = gates[:, :HIDDEN], gates[:, HIDDEN:]
                back = back + above[t]
                d_new = back * update * (1 - new * new)
                d_held = d_new @ u[:, 2 * HIDDEN :].T
                d_gates = np.concatenate([d_held * h, back * (new - h)], axis=1) * gates * (1 - gates)
                gu[:, : 2 * HIDDEN] += h.T @ d_gates
                gu[:, 2 * HIDDEN :] += held.T @ d_new
                np.add.at(gx, grid[:, t], np.concatenate([d_gates, d_new], axis=1))
                back = back * (1 - update) + d_held * reset + d_gates @ u[:, : 2 * HIDDEN].T
        return loss, g


def train(grids: np.ndarray, labels: np.ndarray, languages: list[str], steps: int = STEPS) -> Network:
    """Adam on random batches; the same windows give the same network."""
    net, rng = Network(languages), np.random.default_rng(11)
    m = {k: np.zeros_like(v) for k, v in net.p.items()}
    s = {k: np.zeros_like(v) for k, v in net.p.items()}
    for step in range(1, steps + 1):
        pick = rng.integers(0, len(grids), BATCH)
        _, g = net.gradient(grids[pick], labels[pick])
        rate = RATE * (1 - 0.9 * step / steps)
        for k, v in net.p.items():
            m[k] = 0.9 * m[k] + 0.1 * g[k]
            s[k] = 0.99 * s[k] + 0.01 * g[k] ** 2
            v -= rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.99**step)) + 1e-7)
    return net


def learn(docs: DataFrame) -> Network | None:
    """docs (doc_id, text, lang) without held-out rows -> network; None if nothing is labelled."""
    labelled = docs.where("lang is not null and text is not null and doc_id is not null").select("doc_id", "lang")
    # one name per language
    names = sorted(r[0] for r in labelled.select("lang").distinct().collect())
    if not names:
        return None
    # at most max(DOCS, languages) ids
    picked = F.broadcast(hash_sample(labelled, "lang", max(1, min(DOCS_PER_LANGUAGE, DOCS // len(names)))))

    def cut(batches):
        for batch in batches:
            kept, langs = [], []
            for lo, _, data, offsets in T.slices(batch.column("text")):
                grid, row = _windows(data, offsets)
                key = T.mix(np.arange(len(row), dtype=np.uint64) - np.searchsorted(row, row).astype(np.uint64))
                order = np.lexsort((key, row))
                place = np.arange(len(row)) - np.searchsorted(row[order], row[order])
                take = order[place < WINDOWS_PER_DOC]
                kept += [grid[i].tobytes() for i in take]
                langs += [batch.column("lang")[lo + int(r)].as_py() for r in row[take]]
            yield pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(kept, pa.binary())], names=["lang", "codes"])

    sample = docs.join(picked, ["doc_id", "lang"], "left_semi").select("text", "lang").mapInArrow(cut, "lang string, codes binary")
    rows = sorted((r["lang"], bytes(r["codes"])) for r in sample.collect())
    if not rows:
        return None
    grids = np.stack([np.frombuffer(c, dtype=np.int16) for _, c in rows])
    labels = np.array([names.index(lang) for lang, _ in rows])
    # every language weighs the same: repeat indices up to the largest
    most = np.bincount(labels).max()
    even = np.concatenate([np.resize(np.flatnonzero(labels == i), most) for i in range(len(names)) if (labels == i).any()])
    return train(grids[even], labels[even], names)


def _has_letter(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    plain = ((data | 32) >= ord("a")) & ((data | 32) <= ord("z"))
    sums = np.concatenate([[0], np.cumsum(plain)])
    there = sums[offsets[1:]] > sums[offsets[:-1]]
    for r in np.flatnonzero(~there & (np.diff(offsets) > 0)):
        there[r] = any(c.isalpha() for c in data[offsets[r] : offsets[r + 1]].tobytes().decode("utf-8", "replace"))
    return there


def identify(docs: DataFrame, net: Network | None, *kept: str) -> DataFrame:
    """docs (doc_id, text, ...) -> doc_id, *kept, lang_pred, score over the whole texts."""
    held = docs.sparkSession.sparkContext.broadcast(net)
    kinds = dict(docs.dtypes)

    def run(batches):
        net = held.value
        for batch in batches:
            best, score = np.zeros(batch.num_rows, dtype=np.int64), np.zeros(batch.num_rows)
            for lo, hi, data, offsets in T.slices(batch.column("text"), T.SLICE_BYTES // 2) if net else ():
                grid, row = _windows(data, offsets)
                sums = np.zeros((hi - lo, len(net.languages)))
                for at in range(0, len(grid), 4096):
                    part = grid[at : at + 4096]
                    real = (part != _PAD).T.astype(np.float32)
                    np.add.at(sums, row[at : at + 4096], (net.probabilities(part) * real[:, :, None]).sum(axis=0))
                mean = sums / np.maximum(np.diff(offsets), 1)[:, None]
                there = _has_letter(data, offsets)
                best[lo:hi] = np.where(there, mean.argmax(axis=1), -1)
                score[lo:hi] = np.where(there, mean.max(axis=1), 0.0)
            if net is None:
                best[:] = -1
            names = [*(net.languages if net else ()), UNKNOWN]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("doc_id", *kept)), pa.array([names[i] for i in best], pa.string()), pa.array(np.minimum(score, 1.0), pa.float64())],
                names=["doc_id", *kept, "lang_pred", "score"],
            )

    schema = ", ".join([f"`{c}` {kinds[c]}" for c in ("doc_id", *kept)] + ["lang_pred string", "score double"])
    return docs.select("doc_id", *[c for c in kept if c != "text"], "text").mapInArrow(run, schema)


def predict_languages(docs: DataFrame, folds: int = 5) -> DataFrame:
    """docs (doc_id, text, lang) -> doc_id, held_out, lang_pred, score; rows with remainder 0 are not learnt from."""
    fold = docs.select("doc_id", "text", "lang", (remainder(F.col("doc_id"), folds) == 0).alias("held_out"))
    net = learn(fold.where(~F.col("held_out")).select("doc_id", "text", "lang"))
    return identify(fold.select("doc_id", "held_out", "text"), net, "held_out")
