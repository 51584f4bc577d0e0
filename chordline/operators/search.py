"""Query life: hash, prune, probe, align, verify, merge; and exact search as truth and baselines."""

from __future__ import annotations

import heapq
from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import kernel as K
from ..params import IndexParams

#: Key rows of a query batch up to which they are broadcast; beyond it both sides are shuffled.
BROADCAST_KEYS = 2_000_000


def pick_queries(series: DataFrame, n: int, length: int, jitter: int = 0, per_series: int = 10) -> DataFrame:
    """n cuts of length points: query_id, series_id, start, q. Each series offers per_series starts, drawn by md5; the smallest md5 are taken.

    Series may come as pieces (base, own) that overlap by length - 1 points at least; a cut lies whole in the piece of its start.
    """
    tries = F.explode(F.sequence(F.lit(0), F.lit(per_series - 1))).alias("try")
    pieces = "base" in series.columns
    sizes = series.groupBy("series_id").agg(F.max(F.col("base") + F.col("n")).alias("n")) if pieces else series
    offered = sizes.where(F.col("n") >= length).select("series_id", "n", tries)
    key = F.md5(F.concat_ws(":", "series_id", F.col("try").cast("string")))
    start = (F.conv(F.substring("key", 1, 8), 16, 10).cast("long") % (F.col("n") - length + 1)).cast("int")
    chosen = offered.withColumn("key", key).select("series_id", "key", start.alias("start")).orderBy("key").limit(n)
    # n rows
    number = F.row_number().over(W.orderBy("key")) - 1
    base = F.col("base").cast("int") if pieces else F.lit(0)
    cut = F.slice("values", F.col("start") - base + 1, length)
    # starts of a long series times a prime pass an int
    noise = F.transform(cut, lambda x, i: x + (F.pmod((F.col("start") + i).cast("long") * 7919, F.lit(101)) - 50) * jitter)
    numbered, held = chosen.withColumn("number", number), series.select("series_id", "values", *(["base", "own"] if pieces else []))
    met = numbered.join(held, "series_id")
    if pieces:
        met = met.where((F.col("start") >= F.col("base")) & (F.col("start") < F.col("base") + F.col("own")))
    return met.select(
        F.concat(F.lit("q"), F.col("number").cast("string")).alias("query_id"), "series_id", "start", (noise if jitter else cut).alias("q")
    )


def hash_queries(queries: DataFrame, p: IndexParams) -> DataFrame:
    """queries (query_id, q) -> query_id, offset, table_id, bucket of every one-step window; shorter queries give none."""

    def run(batches):
        for batch in batches:
            for r in range(batch.num_rows):
                q = np.array(batch.column("q")[r].as_py(), dtype=np.int64)
                if len(q) < p.window:
                    continue
                bucket, used = K.keys_of_bits(K.query_bits(q, p), p)
                n, t = np.nonzero(used)
                yield pa.RecordBatch.from_arrays(
                    [batch.column("query_id").take(pa.array(np.full(len(n), r))), pa.array(n.astype(np.int32)), pa.array(t.astype(np.int32)), pa.array(bucket[n, t].astype(np.int64))],
                    names=["query_id", "offset", "table_id", "bucket"],
                )

    return queries.select("query_id", "q").mapInArrow(run, "query_id string, offset int, table_id int, bucket long")


def prune_parts(keys: DataFrame, glob: DataFrame, min_hits: int = 1, window: int = 1) -> DataFrame:
    """Parts that can hold a candidate of a query: query_id, part_id.

    A candidate's hits come from query offsets a whole number of windows apart,
    so a part needs min_hits keys of one such class of offsets.
    """
    held = keys.join(glob.select("table_id", "bucket", F.explode("parts").alias("part_id")), ["table_id", "bucket"])
    if min_hits <= 1:
        return held.select("query_id", "part_id").distinct()
    classes = held.groupBy("query_id", "part_id", F.pmod("offset", F.lit(window)).alias("c")).agg(F.count("*").alias("n"))
    return classes.where(F.col("n") >= min_hits).select("query_id", "part_id").distinct()


def probe_local(local: DataFrame, keys: DataFrame, lengths: DataFrame, p: IndexParams, min_hits: int = 1, strategy: str = "auto", parts: DataFrame | None = None, stride: int | None = None) -> DataFrame:
    """Candidates (query_id, series_id, start, hits) by aligning chunk hits with query offsets.

    lengths: query_id, q_len. The key side is small for one query and is
    broadcast up to BROADCAST_KEYS rows; beyond it, or on request, both sides
    are shuffled by key. parts (query_id, part_id) keeps each query to its own
    parts. stride is the distance of indexed windows: 1 where all are indexed.
    hits counts distinct (table, chunk) pairs.
    """
    on = ["table_id", "bucket"]
    if parts is not None:
        keys, on = keys.join(parts, "query_id"), ["part_id", *on]
    grouped = keys.groupBy("query_id", *on).agg(F.collect_list("offset").alias("offsets"))
    if strategy == "auto":
        strategy = "broadcast" if keys.limit(BROADCAST_KEYS + 1).count() <= BROADCAST_KEYS else "merge"
    grouped = F.broadcast(grouped) if strategy == "broadcast" else grouped.hint(strategy)
    # no more queries than keys
    lengths = F.broadcast(lengths) if strategy == "broadcast" else lengths
    hit = local.join(grouped, on).select("query_id", "series_id", "table_id", "chunk_no", F.explode("offsets").alias("offset"))
    hit = hit.withColumn("start", (F.col("chunk_no") * (stride or p.window) - F.col("offset")).cast("long")).where("start >= 0")
    # a (table, chunk) pair meets one start through one offset only, so distinct pairs are counted by rows
    once = hit.groupBy("query_id", "series_id", "start").agg(F.count("*").alias("hits"))
    return once.where(F.col("hits") >= min_hits).join(lengths, "query_id")


def fitting(candidates: DataFrame, sizes: DataFrame) -> DataFrame:
    """Candidates whose whole length lies inside the series. sizes: series_id, n."""
    return candidates.join(sizes.select("series_id", "n"), "series_id").where(F.col("start") + F.col("q_len") <= F.col("n")).select("query_id", "series_id", "start", "hits")


#: Starts of a series that are verified together, over one stretch of its values.
STRETCH = 4096


def _distance_rows(k: int | None, abandon: bool):
    """Distances of all starts, or the k best of each query that a task meets."""

    def run(batches):
        heaps: dict[str, list] = {}
        for batch in batches:
            ids, sids, values, starts, q, base = (batch.column(c) for c in ("query_id", "series_id", "values", "starts", "q", "base"))
            out, at, where = [], [], []
            for r in range(batch.num_rows):
                x = values[r].values.to_numpy(zero_copy_only=False)
                s = starts[r].values.to_numpy(zero_copy_only=False)
                y = q[r].values.to_numpy(zero_copy_only=False)
                first = base[r].as_py()
                view = np.lib.stride_tricks.sliding_window_view(x, len(y))
                if k is not None:
                    heap = heaps.setdefault(ids[r].as_py(), [])
                    bound = -heap[0][0] if len(heap) >= k > 0 else None
                    if abandon:
                        near, d2 = _abandon(view, s - first, y, bound)
                    else:
                        near, d = s - first, view[s - first] - y
                        d2 = (d * d).sum(axis=1)
                    _push(heap, k, d2, sids[r].as_py(), near + first)
                    continue
                d = view[s - first] - y
                out.append((d * d).sum(axis=1))
                at.append(s)
                where.append(np.full(len(s), r))
            if k is None:
                take = pa.array(np.concatenate(where) if where else np.empty(0, dtype=np.int64))
                yield pa.RecordBatch.from_arrays(
                    [ids.take(take), sids.take(take), pa.array(np.concatenate(at) if at else np.empty(0, dtype=np.int64)), pa.array(np.concatenate(out) if out else np.empty(0, dtype=np.int64))],
                    names=["query_id", "series_id", "start", "dist2"],
                )
        if k is not None:
            yield _heap_rows(heaps)

    return run


def _heap_rows(heaps: dict[str, list]) -> pa.RecordBatch:
    rows = [(qid, *e[3:], -e[0]) for qid, h in heaps.items() for e in h]
    cols = list(zip(*rows, strict=True)) if rows else [[], [], [], []]
    return pa.RecordBatch.from_arrays(
        [pa.array(cols[0], pa.string()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int64())], names=["query_id", "series_id", "start", "dist2"]
    )


def verify(candidates: DataFrame, series: DataFrame, queries: DataFrame, k: int | None = None, abandon: bool = False, few: bool = False) -> DataFrame:
    """Squared distances of candidates: query_id, series_id, start, dist2.

    Starts travel together by stretches of STRETCH, with the values that they
    cover alone. With k no task gives more than k rows of a query, whatever k
    is; with abandon a task also stops a sum at its k-th best so far. Starts
    beyond a series' end are passed over. few says that the queries' number is
    known to be small, so that they are broadcast.
    """
    stretch = F.floor(F.col("start") / STRETCH).alias("stretch")
    wanted = candidates.groupBy("query_id", "series_id", stretch).agg(F.collect_list("start").alias("starts"))
    asked = queries.select("query_id", "q")
    met = wanted.join(F.broadcast(asked) if few else asked, "query_id").join(series.select("series_id", F.col("values").alias("all")), "series_id")
    met = met.withColumn("starts", F.filter("starts", lambda s: s + F.size("q") <= F.size("all"))).where(F.size("starts") > 0)
    base = F.array_min("starts")
    cut = F.slice("all", (base + 1).cast("int"), (F.array_max("starts") - base + F.size("q")).cast("int"))
    return met.select("query_id", "series_id", cut.alias("values"), "starts", "q", base.alias("base")).mapInArrow(
        _distance_rows(k, abandon), "query_id string, series_id string, start long, dist2 long"
    )


def verify_segments(candidates: DataFrame, store: DataFrame, queries: DataFrame, seg_len: int) -> DataFrame:
    """The same from the record store: only the segments that a candidate covers are joined, by (series_id, seg_no)."""
    span = F.sequence(F.floor(F.col("start") / seg_len), F.floor((F.col("start") + F.size("q") - 1) / seg_len))
    need = candidates.join(queries.select("query_id", "q"), "query_id").select("query_id", "series_id", "start", F.explode(span).alias("seg_no"))
    pieces = need.join(store.select("series_id", F.col("seg_no").cast("long").alias("seg_no"), "vals"), ["series_id", "seg_no"])
    whole = pieces.groupBy("query_id", "series_id", "start").agg(F.array_sort(F.collect_list(F.struct("seg_no", "vals"))).alias("p"))
    row = whole.join(queries.select("query_id", "q"), "query_id")
    values = F.flatten(F.transform("p", lambda s: s["vals"]))
    cut = F.slice(values, (F.col("start") - F.floor(F.col("start") / seg_len) * seg_len + 1).cast("int"), F.size("q"))
    d2 = F.aggregate(F.zip_with(cut, "q", lambda a, b: (a - b) * (a - b)), F.lit(0).cast("long"), lambda s, d: s + d)
    return row.select("query_id", "series_id", "start", d2.alias("dist2"))


def top_k(distances: DataFrame, k: int) -> DataFrame:
    """Best k per query, ties by series (those that are no number first, then by number) and start: adds rank and dist."""
    order = W.partitionBy("query_id").orderBy("dist2", F.col("series_id").try_cast("long").asc_nulls_first(), "series_id", "start")
    ranked = distances.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "series_id", "start", F.round(F.sqrt(F.col("dist2").cast("double")), 6).alias("dist"))


def knn(
    series: DataFrame, local: DataFrame, queries: DataFrame, p: IndexParams, k: int, glob: DataFrame | None = None, min_hits: int = 1, on_short: str = "return", abandon: bool = True, stride: int | None = None
) -> DataFrame:
    """Approximate k nearest subsequences; on_short='scan' fills answers of fewer than k by exact search."""
    keys = hash_queries(queries, p)
    lengths = queries.select("query_id", F.size("q").alias("q_len"))
    parts = None if glob is None else prune_parts(keys, glob, min_hits, stride or p.window)
    few = keys.limit(BROADCAST_KEYS + 1).count() <= BROADCAST_KEYS
    cand = probe_local(local, keys, lengths, p, min_hits, "broadcast" if few else "merge", parts, stride)
    found = top_k(verify(cand, series, queries, k, abandon, few), k)
    if on_short == "return":
        return found
    counts = found.groupBy("query_id").count()
    short = queries.join(counts.where(F.col("count") >= k), "query_id", "left_anti")
    return found.join(short, "query_id", "left_anti").unionByName(exact_knn(series, short, k))


# -- exact search


def _scan(queries, k: int, method: str):
    """Per-task scan of all series for all queries with one heap per query."""

    def run(batches):
        loaded = [(qid, np.array(q, dtype=np.int64)) for qid, q in queries.value]
        heaps: dict[str, list] = {qid: [] for qid, _ in loaded}
        for batch in batches:
            ids, col = batch.column("series_id").to_pylist(), batch.column("values")
            for r, sid in enumerate(ids):
                x = col[r].values.to_numpy(zero_copy_only=False)
                squares = np.concatenate([[0], np.cumsum(x * x)]) if method == "prefix" else None
                for qid, q in loaded:
                    if len(x) < len(q) or not len(q):
                        continue
                    view = np.lib.stride_tricks.sliding_window_view(x, len(q))
                    heap = heaps[qid]
                    for lo in range(0, len(view), 2048):
                        starts = np.arange(lo, min(lo + 2048, len(view)))
                        bound = -heap[0][0] if len(heap) >= k > 0 else None
                        if method == "bounded":
                            starts, d2 = _abandon(view, starts, q, bound)
                        else:
                            # sum of squares by prefix sums, and one product with the query
                            d2 = squares[starts + len(q)] - squares[starts] - 2 * (view[starts] @ q) + int(q @ q)
                        _push(heap, k, d2, sid, starts)
        yield _heap_rows(heaps)

    return run


def _number(sid: str) -> int:
    return int(sid) if sid.lstrip("-").isdigit() else -(1 << 63)


def _push(heap, k, d2, sid, starts):
    """Keep the k smallest (dist2, series, start); the heap's top is the worst kept."""
    if len(d2) > k:
        near = np.argpartition(d2, k - 1)[:k] if k else np.empty(0, dtype=np.int64)
        edge = d2[near].max() if k else 0
        keep = np.flatnonzero(d2 <= edge)
    else:
        keep = np.arange(len(d2))
    for i in keep if k else ():
        e = (-int(d2[i]), _Down((_number(sid), sid, int(starts[i]))), 0, sid, int(starts[i]))
        if len(heap) < k:
            heapq.heappush(heap, e)
        elif e[:2] > heap[0][:2]:
            heapq.heapreplace(heap, e)


class _Down(tuple):
    """A tuple that sorts in falling order."""

    __slots__ = ()

    def __new__(cls, value):
        return super().__new__(cls, (value,))

    def __lt__(self, other):
        return self[0] > other[0]

    def __gt__(self, other):
        return self[0] < other[0]


def _abandon(view, starts, q, bound, block: int = 32):
    """Exact squared distances of the starts that stay within bound; points of largest magnitude go first."""
    order = np.argsort(-np.abs(q), kind="stable")
    total = np.zeros(len(starts), dtype=np.int64)
    for lo in range(0, len(q), block):
        at = order[lo : lo + block]
        d = view[starts[:, None], at[None, :]] - q[at]
        total += (d * d).sum(axis=1)
        if bound is not None:
            keep = total <= bound
            starts, total = starts[keep], total[keep]
            if not len(starts):
                break
    return starts, total


#: Queries that a scan holds at a time; a larger batch is scanned in blocks.
QUERY_BLOCK = 4096


def _scanned(series: DataFrame, queries: DataFrame, k: int, method: str) -> DataFrame:
    from . import nearest as N

    def part(held):
        if method == "plain":
            return N.held_columns(series).mapInArrow(N.scan_rows(held, k), N.ANSWERS)
        return series.select("series_id", "values").mapInArrow(_scan(held, k, method), N.ANSWERS)

    return top_k(N.for_batches(queries, part), k)


def exact_knn(series: DataFrame, queries: DataFrame, k: int, method: str = "plain") -> DataFrame:
    """Ground truth: every start of every series, or of its pieces; method 'prefix' takes the sums of squares from prefix sums."""
    return _scanned(series, queries, k, method)


def bounded_scan(series: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Baseline without index: abandons a sum beyond the k-th best so far; k rows per task and query leave."""
    return _scanned(series, queries, k, "bounded")


def all_pairs_ed(a: DataFrame, b: DataFrame) -> DataFrame:
    """Distances of a few queries to whole series of the same length, a nested loop over the query set, broadcast after a count."""
    from ..functions.expressions import ed2_expr

    few = a.select("query_id", "q")
    if few.limit(QUERY_BLOCK + 1).count() <= QUERY_BLOCK:
        few = F.broadcast(few)
    return b.select("series_id", "values").join(few, (F.size("q") <= F.size("values")) & (F.size("q") >= F.size("values"))).select("query_id", "series_id", F.round(F.sqrt(ed2_expr(F.col("q"), F.col("values")).cast("double")), 6).alias("dist"))


def knn_vote(found: DataFrame, labels: DataFrame) -> DataFrame:
    """Label of each query by its neighbours: the most frequent, the smallest on a tie. labels: series_id, label."""
    counts = found.join(labels, "series_id", "left").groupBy("query_id", "label").agg(F.count("*").alias("votes"))
    order = W.partitionBy("query_id").orderBy(F.desc("votes"), "label")
    return counts.withColumn("at", F.row_number().over(order)).where("at = 1").select("query_id", "label", "votes")


def knn_series(distances: DataFrame, k: int) -> DataFrame:
    """k distinct series per query, each by its best start."""
    best = distances.groupBy("query_id", "series_id").agg(F.min(F.struct("dist2", "start")).alias("b"))
    return top_k(best.select("query_id", "series_id", "b.start", "b.dist2"), k)


def knn_exclusion(distances: DataFrame, k: int, zone: int) -> DataFrame:
    """k best answers of which none is closer than zone points to a better one of its series.

    Answers exclude each other only inside a series, so the zone holds over all
    of its verified starts, and the cut to k comes after it.
    """

    def run(pdf):
        taken: list[int] = []
        rows = []
        for i, start in enumerate(pdf.sort_values(["dist2", "start"])["start"]):
            at = bisect_left(taken, start)
            # starts taken are zone apart, so only the two beside it can be near
            if all(abs(start - s) >= zone for s in taken[max(at - 1, 0) : at + 1]):
                taken.insert(at, start)
                rows.append(i)
        return pdf.sort_values(["dist2", "start"]).iloc[rows]

    apart = distances.select("query_id", "series_id", "start", "dist2")
    return top_k(apart.groupBy("query_id", "series_id").applyInPandas(run, apart.schema), k)


def exclusion_filter(found: DataFrame, zone: int) -> DataFrame:
    """Drop answers closer than zone points to a better one of the same series."""

    def run(pdf):
        kept: dict[str, list[int]] = {}
        rows = []
        for row in pdf.sort_values("rank").itertuples(index=False):
            near = kept.setdefault(row.series_id, [])
            if all(abs(row.start - s) >= zone for s in near):
                near.append(row.start)
                rows.append(row)
        return type(pdf)(rows, columns=pdf.columns)

    return found.groupBy("query_id").applyInPandas(run, found.schema)


# -- mean-keyed interval index


def window_means(series: DataFrame, w: int) -> DataFrame:
    """Sum of the w points from every start: series_id, start, total."""
    points = series.select("series_id", "n", F.posexplode("values").alias("pos", "x"))
    frame = W.partitionBy("series_id").orderBy("pos").rowsBetween(0, w - 1)
    return points.select("series_id", F.col("pos").cast("long").alias("start"), F.sum("x").over(frame).alias("total"), "n").where(F.col("start") + w <= F.col("n")).drop("n")


def build_mean_index(series: DataFrame, w: int, width: int) -> DataFrame:
    """Intervals of consecutive starts whose window means fall in one bucket: series_id, mean_bucket, lo, hi."""
    keyed = window_means(series, w).withColumn("mean_bucket", F.floor(F.col("total") / F.lit(float(w * width))))
    order = W.partitionBy("series_id", "mean_bucket").orderBy("start")
    runs = keyed.withColumn("run", F.col("start") - F.row_number().over(order))
    return runs.groupBy("series_id", "mean_bucket", "run").agg(F.min("start").alias("lo"), F.max("start").alias("hi")).drop("run")


def mean_probe(index: DataFrame, queries: DataFrame, w: int, width: int, expand: bool = True) -> DataFrame:
    """Intervals of possible starts per query window (i): query_id, i, parts, series_id, lo, hi. queries have eps.

    With expand the few buckets of a query window are listed and met by an
    equi-join; else the range condition itself is the join.
    """
    windows = queries.withColumn("parts", F.floor(F.size("q") / w).cast("int")).select(
        "query_id", "eps", "parts", F.size("q").alias("q_len"),
        F.posexplode(F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda i: F.aggregate(F.slice("q", i * w + 1, w), F.lit(0).cast("long"), lambda s, x: s + x.cast("long")))).alias("i", "total"),
    )
    reach = F.col("eps") / F.sqrt(F.lit(float(w)))
    bounds = windows.select(
        "query_id", "i", "parts",
        F.floor((F.col("total") / F.lit(float(w)) - reach) / F.lit(float(width))).alias("b_lo"),
        F.floor((F.col("total") / F.lit(float(w)) + reach) / F.lit(float(width))).alias("b_hi"),
    )
    if expand:
        listed = bounds.select("query_id", "i", "parts", F.explode(F.sequence("b_lo", "b_hi")).alias("mean_bucket"))
        met = index.join(listed, "mean_bucket")
    else:
        met = index.join(F.broadcast(bounds), F.col("mean_bucket").between(F.col("b_lo"), F.col("b_hi")))
    return met.select("query_id", "i", "parts", "series_id", (F.col("lo") - F.col("i") * w).alias("lo"), (F.col("hi") - F.col("i") * w).alias("hi"))


def interval_intersect(probed: DataFrame) -> DataFrame:
    """Starts allowed by every window of a query, as intervals: sweep over interval ends, one running sum per query and series."""
    ends = probed.select("query_id", "series_id", "parts", F.greatest("lo", F.lit(0)).alias("at"), F.lit(1).alias("d")).where("at is not null").unionByName(
        probed.select("query_id", "series_id", "parts", (F.col("hi") + 1).alias("at"), F.lit(-1).alias("d"))
    )
    # intervals of one window never overlap, so a depth of `parts` means every window
    net = ends.where("at >= 0").groupBy("query_id", "series_id", "parts", "at").agg(F.sum("d").alias("d"))
    order = W.partitionBy("query_id", "series_id").orderBy("at")
    depth = net.withColumn("depth", F.sum("d").over(order.rowsBetween(W.unboundedPreceding, 0))).withColumn("next", F.lead("at").over(order))
    return depth.where("depth = parts and next is not null").select("query_id", "series_id", F.col("at").alias("lo"), (F.col("next") - 1).alias("hi"))


def range_candidates(index: DataFrame, queries: DataFrame, w: int, width: int) -> DataFrame:
    """query_id, series_id, start that the means do not rule out."""
    kept = interval_intersect(mean_probe(index, queries, w, width).where("hi >= 0"))
    return kept.select("query_id", "series_id", F.explode(F.sequence("lo", "hi")).alias("start"))


def range_query(index: DataFrame, series: DataFrame, queries: DataFrame, w: int, width: int) -> DataFrame:
    """All starts within eps of each query (query_id, q, eps): nothing within eps is missed."""
    cand = range_candidates(index, queries, w, width).join(queries.select("query_id", F.size("q").alias("q_len")), "query_id").withColumn("hits", F.lit(1))
    found = verify(fitting(cand, series), series, queries)
    return found.join(queries.select("query_id", "eps"), "query_id").where(F.sqrt(F.col("dist2").cast("double")) <= F.col("eps")).select("query_id", "series_id", "start", "dist2")


def knn_by_doubling(index: DataFrame, series: DataFrame, queries: DataFrame, w: int, width: int, k: int, eps0: float = 20.0) -> DataFrame:
    """Exact k nearest by range queries of doubled radius; a query leaves once it has k answers or every start."""
    # every round reads both; a lost block is computed again from its lineage
    index, series = index.persist(), series.persist()
    open_queries = queries.select("query_id", "q").persist().withColumn("eps", F.lit(float(eps0)))
    limit = series.agg(F.max(F.greatest(F.abs(F.array_max("values")), F.abs(F.array_min("values"))))).first()[0] or 0
    widest = float(limit) * 4 * max(1.0, (queries.agg(F.max(F.size("q"))).first()[0] or 1) ** 0.5)
    most = queries.agg(F.max(F.array_max(F.transform("q", lambda x: F.abs(x))))).first()[0] or 0
    widest += float(most) * 4 * 1000
    eps, out = float(eps0), None
    while True:
        found = range_query(index, series, open_queries, w, width).persist()
        counts = found.groupBy("query_id").agg(F.count("*").alias("c"))
        done = [r["query_id"] for r in counts.where(F.col("c") >= k).select("query_id").collect()]  # at most the query batch
        last = eps > widest
        ready = found if last else found.where(F.col("query_id").isin(done))
        out = ready if out is None else out.unionByName(ready)
        open_queries = open_queries.where(~F.col("query_id").isin(done)) if done else open_queries
        if last or open_queries.isEmpty():
            return top_k(out, k)
        eps *= 2
        open_queries = open_queries.withColumn("eps", F.lit(eps))
