"""The experiments, re-expressed on the given tables; each returns rows of measured figures.

python -m chordline.plans.workloads NAME SF_DIR... prints one of them, for one
data size after the other. Every workload takes the number of queries of a
batch (50 unless told otherwise) and the grids that it sweeps.
"""

from __future__ import annotations

import json
import subprocess
import sys
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import index as I
from ..operators import measures as M
from ..operators import registry as R
from ..operators import search as Q
from ..params import LETTER_PARAMS, SELECTIVE, SMALL, WALK_PARAMS, WINDOW_STUDY, IndexParams
from ..session import get_session, shared_folder
from ..sources import series as S
from ..sources import tables as T
from . import handle as H

#: Queries of a batch, parts of an index, steps over which the mean-keyed index spreads the values.
BATCH, PARTS, STEPS = 50, 16, 500
BOTH = ("walk_short", "letters")


def dataset(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name == "walk_short":
        return S.gather(S.walk_by_supplier(spark, sf_dir))
    if name == "walk_long":
        return S.gather(S.walk_by_nation(spark, sf_dir))
    if name == "walk_events":
        return S.gather(S.walk_by_event(spark, sf_dir))
    if name == "letters":
        return S.concat_and_cut(T.read_table(spark, sf_dir, "documents", "doc_id", "text", "lang"), "lang", "doc_id", "text", 1000)
    raise ValueError(name)


def _points(series: DataFrame) -> int:
    return series.agg(F.sum("n")).first()[0] or 0


def _trimmed(series: DataFrame, points: int) -> DataFrame:
    """About `points` points of a data set: a share of every series where that leaves long ones, else a share of the series, chosen by hash."""
    share = min(1.0, points / max(1, _points(series)))
    if points < 4 * SMALL.window * series.count():
        return series.where(F.pmod(F.xxhash64("series_id"), F.lit(1 << 20)) < share * (1 << 20))
    n = F.floor(F.col("n") * share).cast("int")
    return series.select("series_id", n.cast("long").alias("n"), F.slice("values", 1, n).alias("values"))


def _mean_width(series: DataFrame) -> int:
    lo, hi = series.agg(F.min(F.array_min("values")), F.max(F.array_max("values"))).first()
    return max(1, ((hi or 0) - (lo or 0)) // STEPS)


def _lengths(queries: DataFrame) -> DataFrame:
    return queries.select("query_id", F.size("q").alias("q_len"))


class Bench:
    """One data set with one index, kept while several batches are measured; exact answers are shared by all k."""

    def __init__(self, series: DataFrame, p: IndexParams):
        self.series, self.p = series, p
        self.local = I.build_local(series, p, PARTS).persist()
        self.build_seconds, self.entries = M.timed(self.local.count)

    def close(self) -> None:
        self.local.unpersist()

    def batches(self, n: int, length: int, ks, min_hits: int = 1):
        """Rows of figures, one for each k, of one batch of n cuts of length points."""
        queries = Q.pick_queries(self.series, n, length, 200, max(10, n)).persist()
        asked = queries.count()
        truth = Q.exact_knn(self.series, queries, max(ks)).persist()
        cand = Q.fitting(Q.probe_local(self.local, Q.hash_queries(queries, self.p), _lengths(queries), self.p, min_hits), self.series).count()
        positions = self.series.where(F.col("n") >= length).agg(F.sum(F.col("n") - length + 1)).first()[0] or 1
        for k in ks if asked else ():
            approx = Q.knn(self.series, self.local, queries, self.p, k, min_hits=min_hits).persist()
            t_index = M.timed(approx.count)[0]
            t_scan = M.drain(Q.bounded_scan(self.series, queries, k))
            exact = truth.where(F.col("rank") <= k)
            yield {
                "queries": asked, "query_len": length, "k": k, "seconds_index": t_index / asked, "seconds_scan": t_scan / asked, "scan_over_index": t_scan / t_index,
                "error_ratio": M.error_ratio(approx, exact).agg(F.avg("error_ratio")).first()[0], "recall": M.recall(approx, exact).agg(F.avg("recall")).first()[0],
                "candidate_share": cand / asked / positions,
            }
            approx.unpersist()
        queries.unpersist(), truth.unpersist()


def _accuracy(series: DataFrame, p: IndexParams, n: int, length: int, ks, min_hits: int = 1) -> list[dict]:
    bench = Bench(series, p)
    out = list(bench.batches(n, length, ks, min_hits))
    bench.close()
    return out


def _over(spark, sf_dir, names, measure, trim=lambda s: s) -> list[dict]:
    """Rows of measure(series) for each data set, trimmed first."""
    out = []
    for name in names:
        series = trim(dataset(spark, sf_dir, name)).persist()
        out += [{"dataset": name, "points": _points(series), **row} for row in measure(series)]
        series.unpersist()
    return out


# -- build


def _build_rows(spark, series: DataFrame, base: str, kinds=("single_pass", "sampling", "mean_keyed")) -> list[dict]:
    """Seconds of each tier apart and bytes of each, per method."""
    data_bytes = 8 * _points(series)
    out = []
    for kind in kinds:
        path = f"{base}/{kind}"
        if kind == "mean_keyed":
            local, glob = M.timed(lambda: Q.build_mean_index(series, SMALL.window, _mean_width(series)).write.mode("overwrite").parquet(f"{path}/local"))[0], 0.0  # noqa: B023
            sizes = {"local_bytes": M.stored_bytes(spark, f"{path}/local"), "global_bytes": 0}
        else:
            p = replace(SMALL, hash=kind)
            local = M.timed(lambda: I.write_local(I.build_local(series, p, PARTS), f"{path}/local"))[0]  # noqa: B023
            glob = M.timed(lambda: I.build_global(spark.read.schema(H.LOCAL).parquet(f"{path}/local")).write.mode("overwrite").parquet(f"{path}/global"))[0]  # noqa: B023
            sizes = {"local_bytes": M.stored_bytes(spark, f"{path}/local"), "global_bytes": M.stored_bytes(spark, f"{path}/global")}
        out.append({"method": kind, "local_seconds": local, "global_seconds": glob, "total_seconds": local + glob, **sizes, "share": sizes["local_bytes"] / max(1, data_bytes)})
    return out


def build_cost(spark: SparkSession, sf_dir: str, names=("walk_short",), base: str | None = None) -> list[dict]:
    """Build time and size: single-pass, sampling and mean-keyed index."""
    base = base or f"{shared_folder(spark)}/workloads"
    return _over(spark, sf_dir, names, lambda s: _build_rows(spark, s, base))


def build_two_sets(spark: SparkSession, sf_dir: str, names=("walk_long", "letters"), base: str | None = None) -> list[dict]:
    """Build on two data sets of equal size: the larger is cut to the points of the smaller."""
    base = base or f"{shared_folder(spark)}/workloads"
    least = min(_points(dataset(spark, sf_dir, n)) for n in names)
    return _over(spark, sf_dir, names, lambda s: _build_rows(spark, s, base), lambda s: _trimmed(s, least))


def build_windows(spark: SparkSession, sf_dir: str, name: str = "walk_long", base: str | None = None) -> list[dict]:
    """Two windows indexed in one pass over the series, against one after the other."""
    base = base or f"{shared_folder(spark)}/workloads"
    pair = [SMALL, replace(SMALL, window=128)]
    one = lambda s: M.timed(lambda: H.build_multi(s, pair, f"{base}/multi", PARTS))[0]
    two = lambda s: sum(M.timed(lambda p=p: H.build_index(s, p, f"{base}/single-{p.window}", PARTS))[0] for p in pair)
    return _over(spark, sf_dir, (name,), lambda s: [{"one_pass_seconds": one(s), "apart_seconds": two(s)}])


# -- search


def accuracy_by_length(spark, sf_dir, names=("walk_short",), n: int = BATCH, multiples=(2, 3, 4, 5), k: int = 50, p: IndexParams = SMALL) -> list[dict]:
    """Response, error ratio and recall against query length; with several data sizes, against size too."""
    return _over(spark, sf_dir, names, lambda s: [r for m in multiples for r in _accuracy(s, p, n, m * p.window, (k,))])


def accuracy_by_k(spark, sf_dir, names=("walk_short",), n: int = BATCH, multiples=(2, 5), ks=(10, 50, 100, 500, 1000, 5000), p: IndexParams = SMALL) -> list[dict]:
    """The same against k, for several lengths."""
    return _over(spark, sf_dir, names, lambda s: [r for m in multiples for r in _accuracy(s, p, n, m * p.window, ks)])


def single_pass_against_sampling(spark, sf_dir, names=BOTH, n: int = BATCH, multiples=(2, 3, 5), k: int = 50) -> list[dict]:
    def measure(series):
        for h in ("single_pass", "sampling"):
            bench = Bench(series, replace(SMALL, hash=h))
            for m in multiples:
                yield from ({"method": h, "build_seconds": bench.build_seconds, **r} for r in bench.batches(n, m * SMALL.window, (k,)))
            bench.close()

    return _over(spark, sf_dir, names, measure)


def against_bounded_scan(spark, sf_dir, names=BOTH, n: int = BATCH, multiples=(2, 3, 5), k: int = 5000, p: IndexParams = SELECTIVE) -> list[dict]:
    """Index search and bounded exact scan at large k; scan_over_index above 1 means that the index wins."""
    return _over(spark, sf_dir, names, lambda s: [r for m in multiples for r in _accuracy(s, p, n, m * p.window, (k,))])


def window_study(spark, sf_dir, name: str = "walk_long", n: int = BATCH, settings=WINDOW_STUDY, length: int = 1000, k: int = 50) -> list[dict]:
    """Build time, size, response and accuracy against the window."""

    def measure(series):
        for p in settings:
            bench = Bench(series, p)
            cost = {"window": p.window, "build_seconds": bench.build_seconds, "entries": bench.entries}
            yield from ({**cost, **r} for r in bench.batches(n, length, (k,)))
            bench.close()

    return _over(spark, sf_dir, (name,), measure)


def probe_cost(spark, sf_dir, names=BOTH, n: int = BATCH, p: IndexParams = SELECTIVE) -> list[dict]:
    """Seconds to reach candidates, signature index against mean-keyed index at a radius of 5 of its steps a point."""

    def measure(series):
        width = _mean_width(series)
        queries = Q.pick_queries(series, n, 160, 200, max(10, n)).persist()
        asked = max(1, queries.count())
        local, means = I.build_local(series, p, PARTS).persist(), Q.build_mean_index(series, p.window, width).persist()
        local.count(), means.count()
        a = M.drain(Q.probe_local(local, Q.hash_queries(queries, p), _lengths(queries), p))
        b = M.drain(Q.range_candidates(means, queries.withColumn("eps", F.lit(5.0 * width)), p.window, width))
        for x in (queries, local, means):
            x.unpersist()
        return [{"method": "signature", "seconds": a / asked}, {"method": "mean_keyed", "seconds": b / asked}]

    return _over(spark, sf_dir, names, measure)


def tuning(spark, sf_dir, name: str = "walk_short", n: int = BATCH, filters=(8, 16, 32), steps=(1, 2, 3), grams=(6, 8, 10)) -> list[dict]:
    grid = [(f, d, g) for f in filters for d in steps for g in grams if (SMALL.window - f) // d >= g]

    def measure(series):
        for f, d, g in grid:
            yield from ({"filter": f, "step": d, "gram": g, **r} for r in _accuracy(series, replace(SMALL, filter_len=f, step=d, gram=g), n, 160, (10,)))

    return _over(spark, sf_dir, (name,), measure)


def ablation(spark, sf_dir, name: str = "walk_short", n: int = BATCH, skips=(False, True), norms=("none", "center"), primes=(7, 101, 503, 100003), hits=(2, 4, 8)) -> list[dict]:
    """What each choice of the build and of the probe changes, one at a time."""

    def measure(series):
        one = lambda p, h=1: _accuracy(series, p, n, 160, (10,), h)
        for skip in skips:
            for norm in norms:
                yield from ({"skip_empty": skip, "normalize": norm, **r} for r in one(replace(SMALL, skip_empty=skip, normalize=norm)))
        for prime in primes:
            yield from ({"prime": prime, **r} for r in one(replace(SMALL, prime=prime)))
        for h in hits:
            yield from ({"min_hits": h, **r} for r in one(SMALL, h))

    return _over(spark, sf_dir, (name,), measure)


def pay_back(spark, sf_dir, names=("walk_short",), n: int = BATCH, p: IndexParams = SELECTIVE) -> list[dict]:
    """Queries until the build is paid back, at a middle length."""

    def measure(series):
        bench = Bench(series, p)
        for a in bench.batches(n, int(3.5 * p.window), (50,)):
            b, s, t = bench.build_seconds, a["seconds_scan"], a["seconds_index"]
            yield {"build": b, "scan": s, "index": t, "printed": (b - (s - t)) / s, "natural": b / (s - t) if s > t else None}
        bench.close()

    return _over(spark, sf_dir, names, measure)


def classify(spark, sf_dir, n: int = BATCH, ks=(50, 500, 5000), length: int = 160, p: IndexParams = SELECTIVE) -> list[dict]:
    """Cuts of letter series named by the languages of their k nearest cuts in other series, for large k: share named rightly."""
    language = F.substring_index("series_id", "/", 1)

    def measure(series):
        labels = series.select("series_id", language.alias("label"))
        queries = Q.pick_queries(series, n, length, 0, max(10, n)).persist()
        local = I.build_local(series, p, PARTS).persist()
        cand = Q.probe_local(local, Q.hash_queries(queries, p), _lengths(queries), p)
        own = queries.select("query_id", "series_id")
        cand = Q.fitting(cand, series).join(own, ["query_id", "series_id"], "left_anti")
        found = Q.verify(cand, series, queries).persist()
        truth = queries.select("query_id", language.alias("truth"))
        for k in ks:
            named = Q.knn_vote(Q.top_k(found, k), labels).join(truth, "query_id")
            row = named.agg(F.count("*").alias("n"), F.avg((F.col("label") == F.col("truth")).cast("int")).alias("right")).first()
            yield {"k": k, "queries": row["n"], "right": row["right"]}
        for x in (queries, local, found):
            x.unpersist()

    return _over(spark, sf_dir, ("letters",), measure)


def planted_search(spark, sf_dir, p: IndexParams = SELECTIVE) -> list[dict]:
    """Benchmark passages as letter queries against documents: share of the true places (equal text) that the index finds at distance 0."""
    docs = S.letter_steps(T.read_table(spark, sf_dir, "documents", "doc_id", "text"), "doc_id", "text").persist()
    items = T.read_table(spark, sf_dir, "benchmark", "item_id", "text")
    queries = S.letter_steps(items, "item_id", "text").where(F.col("n") >= 2 * p.window - 1).select(F.col("series_id").alias("query_id"), F.col("values").alias("q")).persist()
    local = I.build_local(docs, p, PARTS)
    cand = Q.fitting(Q.probe_local(local, Q.hash_queries(queries, p), _lengths(queries), p), docs)
    found = Q.verify(cand, docs, queries).where("dist2 = 0").groupBy("query_id", "series_id").agg(F.min("start").alias("start"))
    truth = R.planted_passages(spark, sf_dir).select(F.col("item_id").cast("string").alias("query_id"), F.col("doc_id").cast("string").alias("series_id"), F.col("start").alias("true"))
    both = truth.join(queries.select("query_id"), "query_id", "left_semi").join(found, ["query_id", "series_id"], "left")
    row = both.agg(F.count("*").alias("places"), F.count("start").alias("found"), F.count(F.when(F.col("start") == F.col("true"), 1)).alias("same_start")).first()
    out = [{"queries": queries.count(), **row.asDict(), "recall": row["found"] / row["places"] if row["places"] else None}]
    docs.unpersist(), queries.unpersist()
    return out


# -- hashing


def sparsity_by_dataset(spark, sf_dir) -> list[dict]:
    out = []
    for name, p in (("walk_long", WALK_PARAMS), ("walk_short", SMALL), ("letters", LETTER_PARAMS)):
        series = dataset(spark, sf_dir, name)
        row = M.sparsity(I.sketched(I.chunk_disjoint(series, p.window), p).select("codes") if p.gram <= 10 else _codes(series, p), p).first()
        out.append({"dataset": name, "windows": row["windows"], "sparsity": row["sparsity"]})
    return out


def _codes(series: DataFrame, p: IndexParams) -> DataFrame:
    import pyarrow as pa

    from ..functions import kernel as K

    def run(batches):
        for batch in batches:
            for r in range(batch.num_rows):
                x = batch.column("values")[r].values.to_numpy(zero_copy_only=False)
                k = len(x) // p.window
                codes = K.gram_codes(K.window_bits(x[: k * p.window].reshape(k, p.window), p), p)
                yield pa.RecordBatch.from_arrays([pa.array(list(codes), pa.list_(pa.int64()))], names=["codes"])

    return series.where(F.col("n") >= p.window).select("values").mapInArrow(run, "codes array<long>")


def hash_speed(spark, sf_dir, windows: int = 200) -> list[dict]:
    """Signature time on the same grams, single-pass against repeated sampling, one core."""
    import numpy as np

    from ..functions import kernel as K

    p = WALK_PARAMS
    bits = (np.random.default_rng(1).random((windows, p.n_bits)) < 0.5).astype(np.uint8)
    codes = K.gram_codes(bits, p)
    one, _ = M.timed(lambda: K.single_pass(codes, p))
    many, _ = M.timed(lambda: K.sampling_signature(codes, p))
    return [{"single_pass": one, "sampling": many, "ratio": many / one}]


# -- executors


def scale_point(spark, sf_dir, name: str = "walk_short", n: int = BATCH, k: int = 50, p: IndexParams = SELECTIVE) -> list[dict]:
    """Build and response of the session as it is; on a cluster, run it once for every number of executors."""

    def measure(series):
        bench = Bench(series, p)
        rows = [{"build_seconds": bench.build_seconds, "response_seconds": r["seconds_index"]} for r in bench.batches(n, 160, (k,))]
        bench.close()
        return [{"cores": spark.sparkContext.defaultParallelism, **r} for r in rows]

    return _over(spark, sf_dir, (name,), measure)


def scale_out(spark, sf_dir, cores=(1, 2, 4, 8)) -> list[dict]:
    """scale_point in a process of its own for every number of cores of this machine; no session is shared."""
    out = []
    for c in cores:
        said = subprocess.run([sys.executable, "-m", __spec__.name if __spec__ else __name__, "scale_point", sf_dir, "--cores", str(c)], capture_output=True, text=True, check=True)
        out += [json.loads(line) for line in said.stdout.splitlines() if line.startswith("{")]
    return out


ALL = {
    f.__name__: f
    for f in (
        build_cost, build_two_sets, build_windows, accuracy_by_length, accuracy_by_k, single_pass_against_sampling, against_bounded_scan, window_study, sparsity_by_dataset,
        probe_cost, hash_speed, tuning, ablation, pay_back, classify, planted_search, scale_point, scale_out,
    )
}


def main(args: list[str]) -> None:
    cores = args[args.index("--cores") + 1] if "--cores" in args else "*"
    name, *dirs = args[: args.index("--cores")] if "--cores" in args else args
    spark = None if name == "scale_out" else get_session(master=f"local[{cores}]", shuffle_partitions=8)
    for sf_dir in dirs:
        for row in ALL[name](spark, sf_dir):
            print(json.dumps({"sf_dir": sf_dir, **row}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
