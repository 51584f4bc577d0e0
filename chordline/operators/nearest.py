"""Search beside the data: keys of a series are made, probed and verified by the task that holds it, so nothing but answers moves."""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernel as K
from ..params import IndexParams
from . import search as Q

#: Cells (query x start) of a block that are worked on together, and hits that are spread together.
CELLS, HITS = 1 << 21, 1 << 20
#: Candidates among so many cells from which a matrix product gives their distances.
DENSE = 64


class Batch:
    """Queries of any lengths, grouped by length, as integers and as doubles."""

    def __init__(self, queries):
        self.ids = [qid for qid, _ in queries]
        self.q = [np.array(q, dtype=np.int64) for _, q in queries]
        self.size = np.array([len(q) for q in self.q], dtype=np.int64)
        self.groups = []
        for length in sorted(set(self.size.tolist()) - {0}):
            own = np.flatnonzero(self.size == length)
            whole = np.stack([self.q[i] for i in own])
            real = whole.astype(np.float64)
            self.groups.append((length, own, whole, real.T.copy(), (real * real).sum(axis=1)))
        self.heaps: dict[str, list] = {qid: [] for qid in self.ids}

    def bound(self, i: int, k: int) -> float:
        heap = self.heaps[self.ids[i]]
        return -heap[0][0] if len(heap) >= k else np.inf

    def push(self, i: int, k: int, d2, sids, starts) -> None:
        heap = self.heaps[self.ids[i]]
        for d, sid, start in zip(d2.tolist(), sids, starts.tolist(), strict=True):
            e = (-d, Q._Down((Q._number(sid), sid, start)), 0, sid, start)
            if len(heap) < k:
                heapq.heappush(heap, e)
            elif e[:2] > heap[0][:2]:
                heapq.heapreplace(heap, e)


def _bounds(windows: np.ndarray, real: np.ndarray, squares: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Numbers that the exact squared distances of all windows and queries are not below and not above.

    A product in doubles may be off by its rounding, which the number of points
    and the sums of squares bound; who stays in question is computed in integers.
    """
    v = windows.astype(np.float64)
    total = np.einsum("ij,ij->i", v, v)[:, None] + squares[None, :]
    cross = v @ real
    cross *= 2
    slack = total * ((2 * windows.shape[1] + 16) * 2.0**-53) + 1
    total -= cross
    return total - slack, total + slack


def _near(low: np.ndarray, high: np.ndarray, k: int, bound: float) -> np.ndarray:
    """Rows that can be among the k nearest."""
    at = np.flatnonzero(low <= bound)
    if len(at) > k:
        at = at[low[at] <= np.partition(high[at], k - 1)[k - 1]]
    return at


def _flat(batch):
    """(values of all rows, first place of each row and the end, owned starts of each row, first start of each row)."""
    col = batch.column("values")
    n = col.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    cut = "base" in batch.schema.names
    own = batch.column("own").to_numpy() if cut else n
    base = batch.column("base").to_numpy() if cut else np.zeros(len(n), dtype=np.int64)
    return col.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(n)]), own, base


def scan_rows(held, k: int):
    """Every start of every series for all queries of a task: k rows of each query leave it."""

    def run(batches):
        asked = Batch(held.value)
        for batch in batches:
            ids = batch.column("series_id").to_pylist()
            x, edge, own, base = _flat(batch)
            for length, mine, whole, real, squares in asked.groups if k > 0 else ():
                fit = np.maximum(np.minimum(np.diff(edge) - length + 1, own), 0)
                row = np.repeat(np.arange(len(ids)), fit)
                if not len(row):
                    continue
                at = edge[row] + np.arange(len(row)) - np.repeat(np.cumsum(fit) - fit, fit)
                view = np.lib.stride_tricks.sliding_window_view(x, length)
                step = max(64, CELLS // max(length, len(mine)))
                for lo in range(0, len(at), step):
                    here = at[lo : lo + step]
                    low, high = _bounds(view[here], real, squares)
                    bound = np.array([asked.bound(i, k) for i in mine])
                    for j in np.flatnonzero((low <= bound).any(axis=0)):
                        near = _near(low[:, j], high[:, j], k, bound[j])
                        d = view[here[near]] - whole[j]
                        owner = row[lo + near]
                        asked.push(mine[j], k, (d * d).sum(axis=1), [ids[r] for r in owner], here[near] - edge[owner] + base[owner])
        yield Q._heap_rows(asked.heaps)

    return run


class Keys:
    """Keys of all windows of a query batch, with the queries and offsets that have each."""

    def __init__(self, asked: Batch, p: IndexParams):
        codes, number, offset = [np.empty(0, dtype=np.int64)], [np.empty(0, dtype=np.int64)], [np.empty(0, dtype=np.int64)]
        for i, q in enumerate(asked.q):
            if len(q) >= p.window:
                bucket, used = K.keys_of_bits(K.query_bits(q, p), p)
                n, t = np.nonzero(used)
                codes.append(t * p.prime + bucket[n, t])
                number.append(np.full(len(n), i))
                offset.append(n)
        codes = np.concatenate(codes)
        order = np.argsort(codes, kind="stable")
        self.codes, first = np.unique(codes[order], return_index=True)
        self.first = np.append(first, len(codes))
        self.number, self.offset = np.concatenate(number)[order], np.concatenate(offset)[order]
        self.reach = int(self.offset.max(initial=0))


def _hits(x: np.ndarray, start: int, width: int, n: int, keys: Keys, p: IndexParams, every: bool, min_hits: int) -> np.ndarray:
    """(queries x width) whether at least min_hits windows of x, one key each, put a query at start + column."""
    step = 1 if every else p.window
    first = -(-start // step)
    last = min((start + width - 1 + keys.reach) // step, (len(x) - p.window) // step)
    wide = width + 2 * keys.reach
    seen = np.zeros(n * wide, dtype=bool if min_hits <= 1 else np.int32)
    if last >= first and len(keys.codes):
        cut = x[first * step : last * step + p.window]
        bits = K.query_bits(cut, p) if every else K.window_bits(cut.reshape(-1, p.window), p)
        bucket, used = K.keys_of_bits(bits, p)
        w, t = np.nonzero(used)
        codes = t * p.prime + bucket[w, t]
        at = np.minimum(np.searchsorted(keys.codes, codes), len(keys.codes) - 1)
        met = keys.codes[at] == codes
        at, place = at[met], (first + w[met]) * step - start + keys.reach
        times = keys.first[at + 1] - keys.first[at]
        ends = np.cumsum(times)
        where = keys.number * wide - keys.offset
        lo = 0
        while lo < len(at):
            done = ends[lo - 1] if lo else 0
            hi = max(lo + 1, int(np.searchsorted(ends, done + HITS, side="right")))
            count = times[lo:hi]
            source = np.arange(ends[hi - 1] - done) + np.repeat(keys.first[at[lo:hi]] - (ends[lo:hi] - count - done), count)
            cell = where[source] + np.repeat(place[lo:hi], count)
            if min_hits <= 1:
                seen[cell] = True
            else:
                seen += np.bincount(cell, minlength=len(seen)).astype(np.int32)
            lo = hi
    return (seen.reshape(n, wide) >= max(1, min_hits))[:, keys.reach : keys.reach + width]


def _blocks(x: np.ndarray, own: int, asked: Batch, keys: Keys, p: IndexParams, every: bool, min_hits: int):
    """(first start, candidates of all queries from there) of one series, block by block."""
    n = len(asked.ids)
    most = min(own, len(x) - min((s for s in asked.size.tolist() if s >= p.window), default=len(x) + 1) + 1)
    step = max(1024, CELLS // max(1, n))
    for start in range(0, most, step):
        width = min(step, most - start)
        found = _hits(x, start, width, n, keys, p, every, min_hits)
        found &= (np.arange(start, start + width)[None, :] + asked.size[:, None]) <= len(x)
        yield start, found


def _distances(x: np.ndarray, start: int, found: np.ndarray, asked: Batch, k: int, zone: bool):
    """(query, starts, squared distances) of candidates within the k-th best answer so far; with zone all of those, else k of a block at most but for ties."""
    for length, mine, whole, real, squares in asked.groups:
        hit = found[mine]
        rows = np.flatnonzero(hit.any(axis=0))
        if not len(rows):
            continue
        view = np.lib.stride_tricks.sliding_window_view(x, length)
        dense = DENSE * np.count_nonzero(hit) >= len(rows) * len(mine)
        step = max(64, CELLS // max(length, len(mine))) if dense else len(rows)
        for lo in range(0, len(rows), step):
            here = rows[lo : lo + step]
            part = hit[:, here]
            if dense:
                low, high = _bounds(view[start + here], real, squares)
                low[~part.T] = np.inf
            for j in np.flatnonzero(part.any(axis=1)):
                bound = asked.bound(mine[j], k)
                if not dense:
                    near = np.flatnonzero(part[j])
                elif zone:
                    near = np.flatnonzero(low[:, j] <= bound) if np.isfinite(bound) else np.flatnonzero(part[j])
                else:
                    own = np.flatnonzero(part[j])
                    near = own[_near(low[own, j], high[own, j], k, bound)]
                for a in range(0, len(near), 4096):
                    at = start + here[near[a : a + 4096]]
                    d = view[at] - whole[j]
                    d2 = (d * d).sum(axis=1)
                    keep = d2 <= bound
                    if keep.any():
                        yield mine[j], at[keep], d2[keep]


def apart(starts: np.ndarray, d2: np.ndarray, zone: int) -> np.ndarray:
    """Places of the answers of one series of which none is closer than zone to a better one."""
    left, out = np.lexsort((starts, d2)), []
    while len(left):
        best, left = left[0], left[1:]
        out.append(best)
        left = left[np.abs(starts[left] - starts[best]) >= zone]
    return np.array(out, dtype=np.int64)


def search_rows(held, p: IndexParams, k: int, min_hits: int, every: bool, zone: int):
    def run(batches):
        asked = Batch(held.value)
        keys = Keys(asked, p)
        for batch in batches:
            x, edge, own, base = _flat(batch)
            for r, sid in enumerate(batch.column("series_id").to_pylist() if k > 0 else ()):
                values, kept = x[edge[r] : edge[r + 1]], {}
                for start, found in _blocks(values, int(own[r]), asked, keys, p, every, min_hits):
                    for i, at, d2 in _distances(values, start, found, asked, k, zone > 0):
                        if zone > 0:
                            kept.setdefault(i, []).append((at, d2))
                        else:
                            asked.push(i, k, d2, [sid] * len(at), at + base[r])
                # answers of one series alone exclude each other, so the whole series is met first
                for i, parts in kept.items():
                    at, d2 = (np.concatenate(c) for c in zip(*parts, strict=True))
                    best = apart(at, d2, zone)
                    asked.push(i, k, d2[best], [sid] * len(best), at[best] + base[r])
        yield Q._heap_rows(asked.heaps)

    return run


def packed_rows(held, p: IndexParams, min_hits: int, seg_len: int):
    """Candidates of a series in one row: query numbers, starts, and the pieces of seg_len points that they cover."""

    def run(batches):
        asked = Batch(held.value)
        keys = Keys(asked, p)
        for batch in batches:
            x, edge, own, _ = _flat(batch)
            ids, who, where, need = [], [], [], []
            for r in range(batch.num_rows):
                values = x[edge[r] : edge[r + 1]]
                pairs = [(i, s + start) for start, found in _blocks(values, int(own[r]), asked, keys, p, False, min_hits) for i, s in (np.nonzero(found),)]
                i, s = (np.concatenate(c) for c in zip(*pairs, strict=True)) if pairs else (np.empty(0, dtype=np.int64),) * 2
                if not len(i):
                    continue
                # +1 where a candidate's pieces begin, -1 behind the last
                ends = np.zeros(len(values) // seg_len + 2, dtype=np.int64)
                np.add.at(ends, s // seg_len, 1)
                np.add.at(ends, (s + asked.size[i] - 1) // seg_len + 1, -1)
                ids.append(r)
                who.append(i.astype(np.int32))
                where.append(s.astype(np.int32))
                need.append(np.flatnonzero(np.cumsum(ends) > 0).astype(np.int32))
            lists = lambda parts: pa.array(parts, pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([batch.column("series_id").take(pa.array(ids, pa.int64())), lists(who), lists(where), lists(need)], names=["series_id", "asked", "starts", "need"])

    return run


def piece_rows(held, k: int, seg_len: int):
    """Distances of packed candidates from the pieces that they cover: k rows of each query leave a task."""

    def run(batches):
        asked = Batch(held.value)
        for batch in batches:
            for r, sid in enumerate(batch.column("series_id").to_pylist()):
                pieces = sorted(zip(*(batch.column("pieces")[r].values.field(f).to_pylist() for f in ("seg_no", "vals")), strict=True))
                # pieces that no candidate covers stay away, so a start is moved to where its piece lies
                moved = np.full(pieces[-1][0] + 1, 0, dtype=np.int64)
                for at, (number, _) in enumerate(pieces):
                    moved[number] = (at - number) * seg_len
                x = np.concatenate([np.array(v, dtype=np.int64) for _, v in pieces])
                i, s = (batch.column(c)[r].values.to_numpy(zero_copy_only=False).astype(np.int64) for c in ("asked", "starts"))
                gap = moved[s // seg_len]
                found = np.zeros((len(asked.ids), len(x)), dtype=bool)
                found[i, s + gap] = True
                back = np.zeros(len(x), dtype=np.int64)
                back[s + gap] = gap
                for q, at, d2 in _distances(x, 0, found, asked, k, False):
                    asked.push(q, k, d2, [sid] * len(at), at - back[at])
        yield Q._heap_rows(asked.heaps)

    return run


ANSWERS = "query_id string, series_id string, start long, dist2 long"


def batches_of(queries: DataFrame):
    """The query set as broadcasts of bounded size."""
    spark = queries.sparkSession
    rows = queries.select("query_id", "q")
    blocks = max(1, -(-rows.count() // Q.QUERY_BLOCK))
    for i in range(blocks):
        mine = rows.where(F.pmod(F.xxhash64("query_id"), F.lit(blocks)) == i) if blocks > 1 else rows
        yield spark.sparkContext.broadcast([(r["query_id"], list(r["q"])) for r in mine.collect()])


def for_batches(queries: DataFrame, part) -> DataFrame:
    out = None
    for held in batches_of(queries):
        one = part(held)
        out = one if out is None else out.unionByName(one)
    return out


def held_columns(series: DataFrame) -> DataFrame:
    return series.select(*[c for c in ("series_id", "base", "own", "values") if c in series.columns])


def search(series: DataFrame, queries: DataFrame, p: IndexParams, k: int, min_hits: int = 1, every: bool = False, zone: int = 0) -> DataFrame:
    """Approximate k nearest subsequences of whole series, or of their overlapping pieces.

    The same candidates as by a written local index: a bucket shared by a window
    and a query window at the offset puts the query there. every indexes a window
    at every start. With zone, of whole series alone, no answer is closer than
    zone to a better one of its series.
    """
    if zone and "base" in series.columns:
        raise ValueError("answers exclude each other inside whole series")
    return Q.top_k(for_batches(queries, lambda held: held_columns(series).mapInArrow(search_rows(held, p, k, min_hits, every, zone), ANSWERS)), k)


def search_segments(series: DataFrame, store: DataFrame, queries: DataFrame, p: IndexParams, k: int, seg_len: int, min_hits: int = 1) -> DataFrame:
    """The same, verified from the record store: only the pieces that a candidate covers are taken, and they meet all candidates of their series once."""

    def part(held):
        found = held_columns(series).mapInArrow(packed_rows(held, p, min_hits, seg_len), "series_id string, asked array<int>, starts array<int>, need array<int>")
        # one key for both exchanges: pieces and candidates of a series come together
        wanted = found.select("series_id", "need")
        covered = store.select("series_id", F.col("seg_no").cast("int").alias("seg_no"), "vals").join(wanted.hint("shuffle_hash"), "series_id").where(F.array_contains("need", F.col("seg_no")))
        pieces = covered.groupBy("series_id").agg(F.collect_list(F.struct("seg_no", "vals")).alias("pieces"))
        return pieces.join(found.select("series_id", "asked", "starts"), "series_id").mapInArrow(piece_rows(held, k, seg_len), ANSWERS)

    return Q.top_k(for_batches(queries, part), k)
