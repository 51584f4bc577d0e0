"""Search beside the data gives the answers of the joined search, and moves answers alone."""

from dataclasses import replace

import numpy as np
import pytest

from chordline.functions import kernel as K
from chordline.operators import index as I
from chordline.operators import nearest as N
from chordline.operators import registry
from chordline.operators import search as Q
from chordline.params import SELECTIVE, SMALL
from chordline.sources import series as S


@pytest.fixture(scope="module")
def walks(spark, sf):
    s = S.gather(S.walk_by_supplier(spark, sf)).persist()
    yield s
    s.unpersist()


def rows(df):
    return sorted(map(tuple, df.collect()))


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("p, hits, every", [(SELECTIVE, 1, False), (SMALL, 3, False), (SELECTIVE, 1, True), (replace(SMALL, hash="sampling"), 4, False)])
def test_same_answers_as_by_joins(spark, walks, p, hits, every):
    queries = Q.pick_queries(walks, 6, 160, 200)
    joined = Q.knn(walks, I.build_local(walks, p, 4, enumerate_all=every), queries, p, 10, min_hits=hits, stride=1 if every else None)
    want = rows(joined)
    assert rows(N.search(walks, queries, p, 10, hits, every)) == want


def test_blocks_and_ways_to_distances_change_nothing(monkeypatch):
    import pyarrow as pa

    rng = np.random.default_rng(3)
    series = [rng.integers(-9, 10, n).cumsum() for n in (40, 700, 3000, 64)]

    class Held:
        value = [("a", series[1][20:180].tolist()), ("b", series[2][900:1100].tolist()), ("c", [1, 2])]

    batch = pa.RecordBatch.from_arrays([pa.array(["1", "2", "3", "4"]), pa.array([x.tolist() for x in series], pa.list_(pa.int64()))], names=["series_id", "values"])
    answers = lambda: sorted(map(tuple, list(N.search_rows(Held, SMALL, 7, 2, True, 0)([batch]))[0].to_pandas().itertuples(index=False)))
    monkeypatch.setattr(N, "DENSE", 0)
    want = answers()
    assert ("a", "2", 20, 0) in want and ("b", "3", 900, 0) in want
    for name, value in (("DENSE", 10**9), ("CELLS", 1), ("HITS", 5)):
        monkeypatch.setattr(N, name, value)
        assert answers() == want


def test_cuts_far_into_a_long_series(spark):
    # as before: an int overflow where a start times 7919 passes 2 ** 31
    series = spark.range(1).selectExpr("'a' AS series_id", "600000L AS n", "sequence(1L, 600000L) AS values")
    cuts = Q.pick_queries(series, 10, 160, 200).collect()
    far = [r for r in cuts if r["start"] > 300_000]
    assert far and all(r["q"][i] == r["start"] + i + 1 + ((r["start"] + i) * 7919 % 101 - 50) * 200 for r in far for i in (0, 159))


def test_pieces_are_searched_like_whole_series(spark, sf):
    readings = S.walk_by_event(spark, sf)
    whole, pieces = S.gather(readings).persist(), S.cut_pieces(readings, 128, 159).persist()
    assert pieces.selectExpr("max(n)").first()[0] <= 128 + 159
    queries = Q.pick_queries(whole, 8, 160, 200)
    assert rows(queries) == rows(Q.pick_queries(pieces, 8, 160, 200))
    assert rows(N.search(pieces, queries, SELECTIVE, 10)) == rows(Q.knn(whole, I.build_local(whole, SELECTIVE, 4), queries, SELECTIVE, 10))
    assert rows(Q.exact_knn(pieces, queries, 10)) == rows(Q.bounded_scan(whole, queries, 10))
    whole.unpersist(), pieces.unpersist()


@pytest.mark.parametrize("name", ["knn_cws", "knn_enumerated", "knn_exclusion"])
def test_hits_are_not_shuffled(spark, sf, name):
    text = plan(registry.queries()[name](spark, sf))
    # the exchange of the answers, k of each query and task, is the only one
    assert text.count("Exchange") == 1 and "Join" not in text


def test_exclusion_equals_the_join(spark, walks):
    queries = Q.pick_queries(walks, 5, 160, 200)
    local, keys = I.build_local(walks, SELECTIVE, 4), Q.hash_queries(queries, SELECTIVE)
    lengths = queries.selectExpr("query_id", "size(q) AS q_len")
    found = Q.verify(Q.fitting(Q.probe_local(local, keys, lengths, SELECTIVE), walks), walks, queries)
    assert rows(N.search(walks, queries, SELECTIVE, 20, zone=80)) == rows(Q.knn_exclusion(found, 20, 80))


def test_segments_meet_candidates_once(spark, sf, walks):
    queries = Q.pick_queries(walks, 5, 160, 200)
    local, keys = I.build_local(walks, SELECTIVE, 4), Q.hash_queries(queries, SELECTIVE)
    lengths = queries.selectExpr("query_id", "size(q) AS q_len")
    store = I.organise(walks, 4, 64)
    cand = Q.fitting(Q.probe_local(local, keys, lengths, SELECTIVE), walks)
    assert rows(N.search_segments(walks, store, queries, SELECTIVE, 10, 64)) == rows(Q.top_k(Q.verify_segments(cand, store, queries, 64), 10))
    # a candidate is never repeated for each of its pieces
    text = plan(registry.queries()["knn_segments"](spark, sf))
    assert "Generate explode(sequence" not in text and "array_contains" in text


def test_exact_scan_of_large_values(spark):
    # squares beyond what doubles hold; distances differ in their last digits only
    big = 40_000_001
    df = spark.createDataFrame([(str(i), 70, [big + (i * j) % 3 for j in range(70)]) for i in range(40)], "series_id string, n long, values array<long>")
    q = spark.createDataFrame([("a", [big] * 64), ("b", [1 - big] * 64)], "query_id string, q array<long>")
    assert rows(Q.exact_knn(df, q, 25)) == rows(Q.bounded_scan(df, q, 25))


def test_a_scan_takes_many_queries_at_once(monkeypatch):
    import pyarrow as pa

    made = []
    bounds = N._bounds
    monkeypatch.setattr(N, "_bounds", lambda *a: made.append(1) or bounds(*a))
    vectors = np.arange(64 * 500).reshape(500, 64) * 7919 % 1009

    class Held:
        value = [(str(i), vectors[i].tolist()) for i in range(0, 500, 5)]

    batch = pa.RecordBatch.from_arrays([pa.array(map(str, range(500))), pa.array(vectors.tolist(), pa.list_(pa.int64()))], names=["series_id", "values"])
    out = list(N.scan_rows(Held, 1)([batch]))[0].to_pydict()
    # each is its own nearest; one product for all 100 queries
    assert out["query_id"] == out["series_id"] and out["dist2"] == [0] * 100 and len(made) == 1


def test_sampling_signatures_of_a_block_equal_those_of_each_window():
    p = replace(SMALL, hash="sampling")
    codes = K.gram_codes((np.random.default_rng(1).random((2100, p.n_bits)) < 0.7).astype(np.uint8), p)
    got = K.sampling_signature(codes, p)
    for i in (0, 1, 2047, 2048, 2099):
        pairs = K.weighted_sampling(*np.unique(codes[i], return_counts=True), p.signature, p.seed)
        key = K._mix(pairs[:, 0].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + pairs[:, 1].astype(np.uint64))
        assert (got[i] == (key % np.uint64(p.z)).astype(np.int64)).all()


def test_entries_are_counted_where_they_are_made(spark, sf, walks):
    p = replace(SMALL, hash="sampling")
    want = I.build_local(walks, p, 4, enumerate_all=True).groupBy("table_id").count()
    assert rows(I.count_entries(walks, p, True)) == rows(want)
    # as before: one row left Python for every window and table
    assert "bucket" not in plan(registry.queries()["multi_pass_entries"](spark, sf))
