"""Language-model scores of whole texts.

Two models learn from the documents that are not held out:

* base: a unigram model over words with add-0.1 smoothing, its counts taken
  over the whole corpus and joined back by word hash (64 bits);
* the model: causal self-attention over subword ids of a public vocabulary,
  trained in numpy on all windows of every training text: each
  task learns from its own, and the parameters are averaged by their numbers of
  windows. At every start of a word it predicts the word's class from the
  subwords before it, first a group of classes and then the class in it: the first subwords of most training words are a class each, all others
  share one. Inside its class a word follows its own smoothed count, one unknown
  word for each class, so the score is the base score corrected, word by word,
  by what the attention says of the class. Texts are scored in overlapping
  windows with masked attention: every window gives its last STRIDE tokens, so
  each token is scored once, with LENGTH - STRIDE tokens of context at least
  where the text has them. Attention and class layer are made only at places
  that start words; all other places are only seen.

Frequent words' counts (HOT_WORDS of them, a bounded table) are broadcast; all
others meet their counts in a join after being summed per document. Both ways
give the same sums, in both scores.

Defined results: null and empty texts are one end token; repeated rows give one
result row each; with nothing to learn from, the counts are zero and the
attention model is uniform.
"""

from __future__ import annotations

import base64
import copy
import re
from functools import cache
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _text as T
from ._common import remainder, staged, unstage

SMOOTH = 0.1
HOT_WORDS = 1 << 17
LENGTH, STRIDE = 32, 24
CLASSES, WIDTH, INNER = 256, 16, 32
BATCH, RATE = 256, 0.01
#: An input that gives fewer steps than this is read several times.
STEPS = 300
#: Parts in which parameters are averaged.
PIECES = 64
#: Windows get slots for their predictions by so many.
SLOTS = 3
#: Words kept with their ids in a worker.
KEPT_WORDS = 1 << 21
#: Key of the end token among word hashes.
END_KEY = 0x1D5E0F7A3C2B9481
PAD, START = -2, -1
#: Spaces inside words: words end at ASCII's only.
ODD_SPACE = re.compile(r"[^\S ]")


class Subwords:
    """Subword ids of words from a rank file; words met are kept by hash, with their ids, in flat tables of bounded size."""

    def __init__(self, path: str):
        import tiktoken
        from chordline._tokenizer_assets import PATTERN

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.encoding = tiktoken.Encoding("words", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.end = len(ranks)
        # words are encoded behind a space, so only their first ids start with one
        self.starts = np.ones(self.end + 1, dtype=bool)
        for token, i in ranks.items():
            self.starts[i] = token[:1] == b" "
        self._forget()

    def _forget(self) -> None:
        # where each word's ids lie in flat, and how many; the end id lies in front
        self.most = min(KEPT_WORDS, 1 << 17)
        self.known, self.at, self.size = T.Numbers(self.most), np.empty(0, np.int64), np.empty(0, np.int32)
        self.flat, self.used = np.array([self.end], dtype=np.int32), 1

    def full(self) -> bool:
        """Whether the words kept are forgotten before the next ones."""
        return self.known.count >= KEPT_WORDS or self.used >= 8 * KEPT_WORDS

    def _encoded(self, words: T.Words, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of words, each behind a space; number of ids of each), all words in one text: no piece of the pattern goes past a space into the next word."""
        size = words.ends[which] - words.starts[which] + 1
        first = np.cumsum(size) - size
        raw = words.data[np.arange(size.sum()) + np.repeat(words.starts[which] - 1 - first, size)]
        raw[first] = 0x20
        text = raw.tobytes().decode("utf-8", "replace")
        parts = [text]
        if ODD_SPACE.search(text):
            # a word with other spaces than ASCII's may hold on to the next space, so it stands alone
            parts = [" " + " ".join(part) for _, run in groupby(text.split(" ")[1:], key=_Alone()) for part in [list(run)]]
        ids = np.concatenate([self.encoding.encode_to_numpy(t, disallowed_special=()) for t in parts]).astype(np.int32)
        begins = np.flatnonzero(self.starts[ids])
        return ids, np.diff(begins, append=len(ids))

    def slots(self, words: T.Words) -> np.ndarray:
        """Place in the tables of every word; words not met before are encoded."""
        h = words.hashes
        if self.full():
            self._forget()
        at = self.known.find(h)
        lost = np.flatnonzero(at < 0)
        if len(lost):
            new, first = np.unique(h[lost], return_index=True)
            ids, size = self._encoded(words, lost[first])
            count = self.known.count
            if count + len(new) > self.most:
                self.most = 2 * (count + len(new))
                self.known = _grown(self.known, self.most)
            self.known.add(new)
            self.at = _appended(self.at, count, self.used + np.cumsum(size) - size)
            self.size = _appended(self.size, count, size)
            self.flat, self.used = _appended(self.flat, self.used, ids), self.used + len(ids)
            at[lost] = self.known.find(h[lost])
        return at

    def rows(self, words: T.Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids of all rows, each row closed by the end id; n_rows + 1 bounds; first id of every word and end)."""
        slot, n_rows = self.slots(words), len(words.first) - 1
        items = len(slot) + n_rows
        source, size = np.zeros(items, dtype=np.int64), np.ones(items, dtype=np.int64)
        own = np.arange(len(slot)) + words.row
        source[own], size[own] = self.at[slot], self.size[slot]
        first = np.concatenate([[0], np.cumsum(size)])
        ids = self.flat[np.arange(first[-1]) + np.repeat(source - first[:-1], size)]
        return ids, first[words.first + np.arange(n_rows + 1)], first[:-1]


class _Alone:
    """Key by which groupby leaves every word with odd spaces to itself."""

    def __init__(self):
        self.met = 0

    def __call__(self, word: str) -> int:
        if not ODD_SPACE.search(word):
            return 0
        self.met += 1
        return self.met


def _appended(have: np.ndarray, n: int, new: np.ndarray) -> np.ndarray:
    """have, of which n are in use, with new behind those; room grows by doubling."""
    if n + len(new) > len(have):
        have = np.concatenate([have[:n], np.zeros(n + 2 * len(new), dtype=have.dtype)])
    have[n : n + len(new)] = new
    return have


def _grown(old: T.Numbers, most: int) -> T.Numbers:
    out = T.Numbers(most)
    out.add(old.keys[: old.count])
    return out


@cache
def load(path: str) -> Subwords:
    return Subwords(path)


def _windows(ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(LENGTH + 1 ids per window, owning row): LENGTH inputs and, one place on, what each predicts."""
    sizes = np.diff(bounds)
    per = -(-sizes // STRIDE)
    row = np.repeat(np.arange(len(sizes)), per)
    number = np.arange(len(row)) - np.repeat(np.cumsum(per) - per, per)
    place = number[:, None] * STRIDE + np.arange(LENGTH + 1)[None, :] - (LENGTH - STRIDE) - 1
    at = bounds[:-1][row][:, None] + place
    out = ids[np.clip(at, 0, len(ids) - 1)]
    out = np.where(place >= sizes[row][:, None], PAD, out)
    return np.where(place < 0, np.where(place == -1, START, PAD), out), row


_COUNT_SCHEMA = "key long, n long, first int"


def _count(path: str):
    def run(batches):
        sub = load(path)
        # by the words' places in the worker's tables; ends apart
        times, met, held, ends = np.zeros(0, dtype=np.int64), [], 0, 0

        def added():
            out = np.bincount(np.concatenate(met), minlength=len(times))
            out[: len(times)] += times
            return out

        def summed():
            at = np.flatnonzero(times)
            keys, n = np.append(sub.known.keys[at], np.uint64(END_KEY)), np.append(times[at], ends)
            first = np.append(sub.flat[sub.at[at]], np.int32(sub.end))
            return pa.RecordBatch.from_arrays([pa.array(T.signed(keys)), pa.array(n), pa.array(first)], names=["key", "n", "first"])

        for batch in batches:
            for lo, hi, data, offsets in T.slices(batch.column("text")):
                if ends and (held > 2_000_000 or sub.full()):
                    times, met, held = added(), [], 0
                    if sub.full():
                        yield summed()
                        times, ends = times[:0], 0
                met.append(sub.slots(T.Words(T.LOWER[data], offsets)))
                held, ends = held + len(met[-1]), ends + hi - lo
        if ends:
            times = added()
            yield summed()

    return run


class Slots:
    """Places of windows at which a class is predicted: windows with about as many of them stand together and get one number of slots each."""

    def __init__(self, wanted: np.ndarray):
        """wanted: of every window, which of the last STRIDE places."""
        count = np.count_nonzero(wanted, axis=1)
        self.order = np.argsort(count.astype(np.uint8), kind="stable")
        n = count[self.order]
        width = -(-n // SLOTS) * SLOTS
        ends = np.cumsum(width)
        rank = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        # slot of every wanted place, in slots' order, and its number among all of them in the order given
        self.own = np.repeat(ends - width, n) + rank
        self.number = np.repeat((np.cumsum(count) - count)[self.order], n) + rank
        self.window = np.repeat(np.arange(len(n)), width)
        # empty slots stand at place 0
        self.place = np.zeros(len(self.window), dtype=np.int64)
        self.place[self.own] = np.flatnonzero(wanted.take(self.order, axis=0)) % STRIDE + LENGTH - STRIDE
        self.at = self.window * LENGTH + self.place
        # (windows, their slots, slots of each)
        cuts = [0, *(np.flatnonzero(np.diff(width)) + 1).tolist(), len(n)]
        self.runs = [(slice(lo, hi), slice(int(ends[lo] - width[lo]), int(ends[hi - 1])), int(width[lo])) for lo, hi in zip(cuts, cuts[1:], strict=False) if lo < hi and width[lo]]


class Attention:
    """One causal self-attention layer with a position table, a tanh layer and a class layer in two steps."""

    def __init__(self, classes: int, inputs: int | None = None, seed: int = 19):
        rng = np.random.default_rng(seed)
        draw = lambda *s: rng.normal(0, s[0] ** -0.5, s).astype(np.float32)
        self.inputs = classes if inputs is None else inputs
        # two more rows of e: the start and the padding
        self.p = {"e": rng.normal(0, 0.3, (self.inputs + 2, WIDTH)).astype(np.float32), "s": rng.normal(0, 0.2, (LENGTH, WIDTH)).astype(np.float32)}
        self.p |= {k: draw(WIDTH, WIDTH) for k in ("q", "k", "v", "o")}
        # classes stand in groups of about the square root of their number: group first, then member of the group
        self.groups = max(1, round(classes**0.5))
        self.members = -(-classes // self.groups)
        self.p |= {"f": draw(WIDTH, INNER), "g": 0.1 * draw(INNER, self.groups), "b": np.zeros(self.groups, dtype=np.float32)}
        self.p |= {"m": 0.1 * draw(INNER, self.groups * self.members).reshape(INNER, self.groups, self.members).swapaxes(0, 1).copy()}
        self.p["w"] = np.zeros((self.groups, self.members), dtype=np.float32)
        # places of no class
        self.p["w"].reshape(-1)[classes:] = -60
        self.ones = np.ones((LENGTH, 1), dtype=np.float32)
        # sums over the groups and over the members beside them
        self.halves = np.repeat(np.eye(2, dtype=np.float32), (self.groups, self.members), axis=0)
        # what every place sees; no class is predicted at place 0, whose row serves slots that stand empty
        self.mask = np.where(np.arange(LENGTH)[None, :] <= np.arange(LENGTH)[:, None], 0, -1e9).astype(np.float32)
        self.mask[0] = 0

    def hidden(self, c: np.ndarray, slots: Slots):
        """c: inputs (windows x LENGTH) -> what the class layer reads in every slot, and the rest for gradients.

        Products of weights are made first, (t Q)(x K)' = t (Q K') x' and (A x V) O = (A x)(V O), so keys and values are never made at places that are only seen.
        """
        p = self.p
        c = c.take(slots.order, axis=0)
        x = p["e"].take(c, axis=0)
        x += p["s"]
        near = p["q"] @ p["k"].T
        near *= np.float32(WIDTH**-0.5)
        # the place itself, and what it sees
        both = np.empty((len(slots.at), 2 * WIDTH), dtype=x.dtype)
        tail, mixed = both[:, :WIDTH], both[:, WIDTH:]
        tail[:] = x.reshape(-1, WIDTH).take(slots.at, axis=0)
        r = tail @ near
        a = np.empty((len(tail), LENGTH), dtype=x.dtype)
        for w, s, m in slots.runs:
            np.matmul(r[s].reshape(-1, m, WIDTH), x[w].transpose(0, 2, 1), out=a[s].reshape(-1, m, LENGTH))
        a += self.mask.take(slots.place, axis=0)
        short = np.flatnonzero((c[:, 0] == self.inputs + 1)[slots.window])
        if len(short):
            a[short] += np.where(c == self.inputs + 1, np.float32(-1e9), np.float32(0)).take(slots.window[short], axis=0)
        # far below the largest single-precision number, so no row needs its own maximum
        np.minimum(a, np.float32(60), out=a)
        np.exp(a, out=a)
        sums = a @ self.ones
        seen = np.empty((len(tail), WIDTH), dtype=x.dtype)
        for w, s, m in slots.runs:
            np.matmul(a[s].reshape(-1, m, LENGTH), x[w], out=seen[s].reshape(-1, m, WIDTH))
        np.divide(seen, sums, out=mixed)
        u = both @ np.concatenate([p["f"], p["v"] @ p["o"] @ p["f"]])
        np.tanh(u, out=u)
        return u, (c, x, both, near, r, a, sums)

    def copy(self) -> Attention:
        out = copy.copy(self)
        out.p = {k: v.copy() for k, v in self.p.items()}
        return out

    def flat(self) -> np.ndarray:
        return np.concatenate([v.ravel() for v in self.p.values()])

    def set_flat(self, x: np.ndarray) -> None:
        at = np.cumsum([v.size for v in self.p.values()])
        self.p = {k: part.reshape(v.shape).copy() for (k, v), part in zip(self.p.items(), np.split(x, at[:-1]), strict=True)}

    def prior(self, mass: np.ndarray) -> None:
        """Start from the classes' shares."""
        full = np.zeros(self.groups * self.members)
        full[: len(mass)] = mass
        full = full.reshape(self.groups, self.members)
        self.p["b"][:] = np.log(full.sum(axis=1) / mass.sum())
        self.p["w"][full > 0] = np.log(full / full.sum(axis=1, keepdims=True))[full > 0]

    def classes_of(self, u: np.ndarray) -> np.ndarray:
        """Log probability of every class."""
        z = _log_shares(u @ self.p["g"] + self.p["b"])
        t = _log_shares(np.einsum("...i,gim->...gm", u, self.p["m"]) + self.p["w"])
        return (z[..., None] + t).reshape(*u.shape[:-1], -1)

    def _grouped(self, goal: np.ndarray):
        """(group and member of each goal, order by group, its bounds)."""
        group, member = goal // self.members, goal % self.members
        order = np.argsort(group.astype(np.uint8 if self.groups < 256 else np.int64), kind="stable")
        return group, member, order, np.searchsorted(group[order], np.arange(self.groups + 1))

    def _logits(self, u: np.ndarray, bounds: np.ndarray):
        """Logits of the groups and, beside them, of the members of the goal's group, rows ordered by group; and the weights by group."""
        p = self.p
        joint = np.concatenate([np.broadcast_to(p["g"], (self.groups, *p["g"].shape)), p["m"]], axis=2)
        bias = np.concatenate([np.broadcast_to(p["b"], (self.groups, self.groups)), p["w"]], axis=1)
        out = bias.repeat(np.diff(bounds), axis=0)
        for k in np.flatnonzero(np.diff(bounds)).tolist():
            here = slice(bounds[k], bounds[k + 1])
            out[here] += u[here] @ joint[k]
        return out, joint

    def log_of(self, c: np.ndarray, target: np.ndarray) -> np.ndarray:
        """Log probability of the target classes, where there are any, in order; logits stay small, for they come from a tanh layer."""
        slots = Slots(target >= 0)
        u = self.hidden(c, slots)[0]
        group, member, order, bounds = self._grouped(target[target >= 0][slots.number])
        z, _ = self._logits(u.take(slots.own[order], axis=0), bounds)
        row = np.arange(len(z))
        own = z[row, group[order]] + z[row, self.groups + member[order]]
        np.exp(z, out=z)
        own -= np.log(z @ self.halves).sum(axis=1)
        out = np.empty_like(own)
        out[slots.number[order]] = own
        return out

    def forward(self, c: np.ndarray):
        u, rest = self.hidden(c, Slots(np.ones((len(c), STRIDE), dtype=bool)))
        u = u.reshape(len(c), STRIDE, INNER)
        return self.classes_of(u), (u, *rest)

    def gradient(self, c: np.ndarray, target: np.ndarray) -> tuple[float, dict]:
        """Mean loss over the places with a target, and gradients; that of e as (rows, values)."""
        p = self.p
        slots = Slots(target >= 0)
        u, (c, x, both, near, r, a, sums) = self.hidden(c, slots)
        y = target[target >= 0][slots.number]
        total = max(1, len(y))
        group, member, order, bounds = self._grouped(y)
        row, at = np.arange(len(y)), slots.own[order]
        goals = group[order], self.groups + member[order]
        seen = u.take(at, axis=0)
        d, joint = self._logits(seen, bounds)
        np.minimum(d, np.float32(60), out=d)
        loss = -sum(float(d[row, goal].sum()) for goal in goals)
        np.exp(d, out=d)
        mass = d @ self.halves
        loss = (loss + float(np.log(mass).sum())) / total
        mass *= np.float32(total)
        np.reciprocal(mass, out=mass)
        d *= mass @ self.halves.T
        for goal in goals:
            d[row, goal] -= np.float32(1 / total)
        by_group, back = np.zeros_like(joint), np.empty_like(seen)
        bias = np.zeros((self.groups, d.shape[1]), dtype=d.dtype)
        there = np.flatnonzero(np.diff(bounds))
        for i in there.tolist():
            here = slice(bounds[i], bounds[i + 1])
            np.matmul(seen[here].T, d[here], out=by_group[i])
            np.matmul(d[here], joint[i].T, out=back[here])
        if len(there):
            bias[there] = np.add.reduceat(d, bounds[there], axis=0)
        n = self.groups
        g = {"g": by_group[:, :, :n].sum(axis=0), "b": bias[:, :n].sum(axis=0), "m": by_group[:, :, n:], "w": bias[:, n:]}
        seen *= seen
        np.subtract(1, seen, out=seen)
        back *= seen
        # nothing comes back from empty slots
        du = np.zeros_like(u)
        du[at] = back
        # first of the products of weights, then of the weights
        heard = p["v"] @ p["o"]
        dread = both.T @ du
        dheard = dread[WIDTH:] @ p["f"].T
        g["f"], g["v"], g["o"] = dread[:WIDTH] + heard.T @ dread[WIDTH:], dheard @ p["o"].T, p["v"].T @ dheard
        dtail, dmixed = du @ p["f"].T, du @ (heard @ p["f"]).T
        dmixed /= sums
        ds, dr, dx = np.empty_like(a), np.empty_like(r), np.zeros_like(x)
        for w, s, m in slots.runs:
            np.matmul(dmixed[s].reshape(-1, m, WIDTH), x[w].transpose(0, 2, 1), out=ds[s].reshape(-1, m, LENGTH))
        # what a row of weights gets on the whole
        ds -= np.einsum("ij,ij->i", dmixed, both[:, WIDTH:])[:, None]
        ds *= a
        for w, s, m in slots.runs:
            ds_w, shape = ds[s].reshape(-1, m, LENGTH), (-1, m, WIDTH)
            np.matmul(ds_w, x[w], out=dr[s].reshape(shape))
            np.matmul(ds_w.transpose(0, 2, 1), r[s].reshape(shape), out=dx[w])
            dx[w] += a[s].reshape(-1, m, LENGTH).transpose(0, 2, 1) @ dmixed[s].reshape(shape)
        dnear = both[:, :WIDTH].T @ dr
        dnear *= np.float32(WIDTH**-0.5)
        g["q"], g["k"] = dnear @ p["k"], dnear.T @ p["q"]
        dtail += dr @ near.T
        flat = dx.reshape(-1, WIDTH)
        flat[slots.at] += dtail
        g["s"] = dx.sum(axis=0)
        rows = c.ravel()
        # numbers of 16 bits are sorted by digits
        order = np.argsort(rows.astype(np.uint16) if self.inputs < (1 << 16) - 2 else rows, kind="stable")
        rows = rows.take(order)
        first = np.flatnonzero(np.concatenate([[True], rows[1:] != rows[:-1]]))
        g["e"] = rows[first], np.add.reduceat(flat.take(order, axis=0), first, axis=0)
        return loss, g


def _log_shares(z: np.ndarray) -> np.ndarray:
    z = z - z.max(axis=-1, keepdims=True)
    return z - np.log(np.exp(z).sum(axis=-1, keepdims=True))


class Adam:
    """Steps of a net; rows of e move only when a batch has them."""

    def __init__(self, net: Attention):
        self.net, self.done = net, 0
        self.m = {k: np.zeros_like(v) for k, v in net.p.items()}
        self.s = {k: np.zeros_like(v) for k, v in net.p.items()}

    def step(self, c: np.ndarray, target: np.ndarray) -> None:
        _, g = self.net.gradient(c, target)
        self.done += 1
        rate, spread = RATE * min(1.0, (100 / self.done) ** 0.5), (0.01 / (1 - 0.99**self.done)) ** 0.5
        for k, v in self.net.p.items():
            at, new = g[k] if k == "e" else (slice(None), g[k])
            m, s = (x[k].take(at, axis=0) if k == "e" else x[k] for x in (self.m, self.s))
            # sums of gradients and of squares, in place of means
            m *= 0.9
            m += new
            s *= 0.99
            new *= new
            s += new
            self.m[k][at], self.s[k][at] = m, s
            by = np.sqrt(s, out=new)
            by += 1e-8 / spread
            np.divide(m, by, out=by)
            by *= rate * 0.1 / (1 - 0.9**self.done) / spread
            v[at] -= by


class Model:
    """Attention over subword ids, the class of every word by its first id, and the counted mass of each class."""

    def __init__(self, starts: np.ndarray, totals: np.ndarray, distinct: np.ndarray):
        """starts: ids that start words; totals, distinct: training words and distinct ones with this first id."""
        order = np.lexsort((np.arange(len(totals)), -totals))
        k = min(CLASSES, len(totals))
        self.starts, self.class_of = starts, np.full(len(totals), k - 1, dtype=np.int16)
        self.class_of[order[: k - 1]] = np.arange(k - 1)
        # one unknown word in each class
        self.mass = np.bincount(self.class_of, weights=totals + SMOOTH * distinct, minlength=k) + SMOOTH
        self.net = Attention(k, len(totals))
        self.net.prior(self.mass)

    def places(self, records: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(inputs, class to predict at each of the last STRIDE places, -1 where no word starts)."""
        c = records[:, :LENGTH].astype(np.int64)
        goal = records[:, 1 + LENGTH - STRIDE :]
        # START and PAD follow the ids
        return np.where(c < 0, self.net.inputs - 1 - c, c), np.where((goal >= 0) & self.starts[goal], self.class_of[goal], -1).astype(np.int64)

    def word_scores(self, ids: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        """log10 of (probability of its class / counted mass of its class) for every word and end of every row, in order."""
        c, goal = self.places(_windows(ids, bounds)[0])
        real = goal >= 0
        number = (np.cumsum(real) - 1).reshape(real.shape)
        out = -np.log10(self.mass)[goal[real]]
        # windows with about as many words go together
        order = np.argsort(np.count_nonzero(real, axis=1), kind="stable")
        for at in range(0, len(order), 256):
            some = order[at : at + 256]
            out[number[some][real[some]]] += self.net.log_of(c[some], goal[some]).astype(np.float64) / np.log(10)
        return out


def _learn(path: str, held, passes: int):
    """Steps of one task from the shared start over all windows of its texts -> its parameters in PIECES parts."""

    def run(batches):
        sub, model = load(path), held.value
        rng, adam, kept, n = np.random.default_rng(23), Adam(model.net.copy()), [], 0

        def steps(c, target):
            for at in np.array_split(rng.permutation(len(c)), max(1, len(c) // BATCH)):
                adam.step(c.take(at, axis=0), target.take(at, axis=0))

        for batch in batches:
            for _, _, data, offsets in T.slices(batch.column("text")):
                ids, bounds, _ = sub.rows(T.Words(T.LOWER[data], offsets))
                records = _windows(ids, bounds)[0]
                n += len(records)
                if passes > 1:
                    # a small input, so all of it can be held
                    kept.append(records)
                else:
                    steps(*model.places(records))
        if kept:
            places = model.places(np.concatenate(kept))
            for _ in range(passes):
                steps(*places)
        if n:
            parts = np.array_split(adam.net.flat(), PIECES)
            task = TaskContext.get().partitionId()
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.arange(PIECES)), pa.array(np.full(PIECES, task)), pa.array(np.full(PIECES, n)), pa.array([x.tobytes() for x in parts], pa.binary())],
                names=["piece", "task", "n", "body"],
            )

    return run


def _mean(table: pa.Table) -> pa.Table:
    table = table.sort_by("task")
    n = table.column("n").to_numpy()
    total = 0
    for k, body in zip(n.tolist(), table.column("body"), strict=True):
        total = total + k * np.frombuffer(body.as_buffer(), dtype=np.float32).astype(np.float64)
    return pa.table({"piece": table.column("piece")[:1], "n": pa.array([int(n.sum())]), "body": pa.array([(total / n.sum()).astype(np.float32).tobytes()], pa.binary())})


def learn(texts: DataFrame, path: str, model: Model, n_train: int) -> int:
    """Trains the model's net on every window of texts, n_train tokens in all; returns how many there were."""
    passes = -(-STEPS // max(1, n_train // (BATCH * STRIDE)))
    start = texts.sparkSession.sparkContext.broadcast(model)
    ended = staged(texts.mapInArrow(_learn(path, start, passes), "piece long, task long, n long, body binary"), "nets")
    # PIECES rows, one net in all
    parts = sorted(ended.groupBy("piece").applyInArrow(_mean, "piece long, n long, body binary").collect(), key=lambda r: r["piece"])
    unstage(ended)
    start.destroy()
    if parts:
        model.net.set_flat(np.frombuffer(b"".join(bytes(r["body"]) for r in parts), dtype=np.float32))
    return parts[0]["n"] if parts else 0


def _score(path: str, held):
    def run(batches):
        sub = load(path)
        model, hot, logs, known, log_bottom = held.value
        for batch in batches:
            n = np.zeros(batch.num_rows, dtype=np.int64)
            k, base, own = np.zeros_like(n), np.zeros(batch.num_rows), np.zeros(batch.num_rows)
            for lo, hi, data, offsets in T.slices(batch.column("text"), T.SLICE_BYTES // 2):
                data = T.LOWER[data]
                words = T.Words(data, offsets)
                counts = np.diff(words.first)
                there, value, seen = _look_up(words.hashes, hot, logs, known)
                row = words.row
                end = _look_up(np.array([END_KEY], dtype=np.uint64), hot, logs, known)
                n[lo:hi] = counts + 1
                k[lo:hi] = np.bincount(row, weights=seen, minlength=hi - lo) + end[2][0]
                base[lo:hi] = np.bincount(row, weights=value, minlength=hi - lo) + end[1][0]
                ids, bounds, _ = sub.rows(words)
                own[lo:hi] = np.add.reduceat(model.word_scores(ids, bounds) + log_bottom, words.first[:-1] + np.arange(hi - lo))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("body"), batch.column("held_out"), *map(pa.array, (n, k, base, own))],
                names=["doc_id", "body", "held_out", "n_tokens", "hot_known", "hot_score", "gain"],
            )

    return run


def _look_up(h, hot, logs, known):
    """(is hot, its value, 1 if it occurred) of word hashes."""
    at = hot.find(h)
    there = at >= 0
    return there, np.where(there, logs[at], 0), np.where(there, known[at], 0)


def _cold(held):
    def run(batches):
        _, hot, logs, known, _ = held.value
        for batch in batches:
            for lo, hi, data, offsets in T.slices(batch.column("text")):
                words = T.Words(T.LOWER[data], offsets)
                there = _look_up(words.hashes, hot, logs, known)[0]
                h, row = words.hashes[~there], words.row[~there]
                if not len(h):
                    continue
                order = np.lexsort((h, row))
                h, row = h[order], row[order]
                first = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (row[1:] != row[:-1])]))
                times = np.diff(np.append(first, len(h)))
                h, row = h[first], row[first]
                mark = np.concatenate([[1], (row[1:] != row[:-1]).astype(np.int64)])
                at = pa.array(lo + row)
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").take(at), batch.column("body").take(at), pa.array(T.signed(h)), pa.array(times), pa.array(mark)],
                    names=["doc_id", "body", "word", "times", "mark"],
                )

    return run


def score_texts(docs: DataFrame, path: str, folds: int = 10) -> DataFrame:
    """docs (doc_id, text) -> doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    spark = docs.sparkSession
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), (remainder(F.col("doc_id"), folds) == 0).alias("held_out")
    )
    counted = staged(rows.where(~F.col("held_out")).select("text").mapInArrow(_count(path), _COUNT_SCHEMA), "counts")
    words = staged(counted.groupBy("key").agg(F.sum("n").alias("c"), F.min("first").alias("first")), "words")
    n_train, n_words = words.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    bottom = n_train + SMOOTH * (n_words + 1)
    by_first = words.groupBy("first").agg(F.sum("c").alias("c"), F.count("*").alias("n")).collect()  # at most one row per id of the vocabulary
    # a bounded table, cut on executors before it comes here
    top = staged(words.where("c > 1").orderBy(F.desc("c"), "key").limit(HOT_WORDS).select("key", "c"), "top").toArrow()
    sub = load(path)
    totals, distinct = np.zeros(sub.end + 1), np.zeros(sub.end + 1)
    for r in by_first:
        totals[r["first"]], distinct[r["first"]] = r["c"], r["n"]
    model = Model(sub.starts, totals, distinct)
    learn(rows.where(~F.col("held_out")).select("text"), path, model, n_train)
    hot_keys, c = top.column("key").to_numpy().astype(np.int64).view(np.uint64), top.column("c").to_numpy().astype(np.float64)
    # the end token is always looked up, counted or not
    if END_KEY not in hot_keys:
        row = words.where(F.col("key") == int(T.signed(np.array([END_KEY], dtype=np.uint64))[0])).first()
        hot_keys, c = np.append(hot_keys, np.uint64(END_KEY)), np.append(c, float(row["c"]) if row else 0.0)
    hot = T.Numbers(len(hot_keys))
    hot.add(hot_keys)
    logs = np.log10((c + SMOOTH) / bottom)
    held = spark.sparkContext.broadcast((model, hot, logs, (c > 0).astype(np.int64), float(np.log10(bottom))))

    keyed = rows.withColumn("body", F.xxhash64("text"))
    cold = keyed.select("doc_id", "body", "text").mapInArrow(_cold(held), "doc_id long, body long, word long, times long, mark long")
    seen = F.coalesce("c", F.lit(0))
    part = (
        cold.join(words.select(F.col("key").alias("word"), "c"), "word", "left")
        .select("doc_id", "body", "mark", (F.col("times") * F.log10((seen + F.lit(SMOOTH)) / F.lit(float(bottom)))).alias("base"), F.when(seen > 0, F.col("times")).otherwise(0).alias("known"))
        .groupBy("doc_id", "body").agg(F.sum("mark").alias("copies"), F.sum("base").alias("base"), F.sum("known").alias("known"))
        .select(F.col("doc_id").alias("d"), F.col("body").alias("t"), (F.col("base") / F.col("copies")).alias("base"), (F.col("known") / F.col("copies")).cast("long").alias("known"))
    )
    whole = keyed.select("doc_id", "body", "held_out", "text").mapInArrow(
        _score(path, held), "doc_id long, body long, held_out boolean, n_tokens long, hot_known long, hot_score double, gain double"
    )
    unstage(counted)
    out = whole.join(part, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("body") == F.col("t")), "left")
    base = F.col("hot_score") + F.coalesce("base", F.lit(0.0))
    return out.select(
        "doc_id", "held_out", "n_tokens",
        (F.col("hot_known") + F.coalesce("known", F.lit(0))).alias("n_known"),
        F.lit(int(n_train)).cast("long").alias("train_tokens"),
        base.alias("base_score"),
        (base + F.col("gain")).alias("score"),
    )
