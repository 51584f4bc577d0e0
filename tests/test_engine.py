"""The engine on Spark: equality of forms, invariants, edge cases, plans and SQL twins."""

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from chordline.functions import expressions as X
from chordline.operators import index as I
from chordline.operators import measures as M
from chordline.operators import registry
from chordline.operators import search as Q
from chordline.params import SMALL, IndexParams
from chordline.plans import handle as H
from chordline.plans import sql_surface
from chordline.sources import segment_store, tables
from chordline.sources import series as S

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _rows(df: pd.DataFrame) -> list[str]:
    def text(v):
        if hasattr(v, "tolist"):
            v = v.tolist()
        if not isinstance(v, list) and pd.isna(v):
            return "null"
        if isinstance(v, float):
            return repr(int(v)) if v == int(v) else repr(round(v, 6))
        return str(v)

    df = df[sorted(df.columns)]
    return sorted("|".join(map(text, r)) for r in df.itertuples(index=False))


@pytest.mark.parametrize("name", ["walk_by_supplier", "walk_blocks", "band_keys_arrow", "signature_sparse", "global_choice", "knn_approx", "bounded_scan", "range_query", "recall", "asof_grid", "stream_session"])
def test_query_equals_its_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert _rows(registry.queries()[name](spark, sf).toPandas()) == _rows(con.execute(registry.oracle_sql()[name]).df())


@pytest.fixture(scope="module")
def walks(spark, sf):
    s = S.gather(S.walk_by_supplier(spark, sf)).persist()
    yield s
    s.unpersist()


def test_both_engines_make_the_same_keys(spark, walks):
    a = I.keys_by_expressions(I.chunk_disjoint(walks, SMALL.window), SMALL, "series_id", "chunk_no")
    b = I.build_local(walks, SMALL, 4).select(*a.columns)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_unchanged_cut_is_found_at_distance_zero(spark, walks):
    queries = Q.pick_queries(walks, 4, 200)
    found = Q.knn(walks, I.build_local(walks, SMALL, 4), queries, SMALL, 3)
    best = {r["query_id"]: r["dist"] for r in found.where("rank = 1").collect()}
    assert len(best) == 4 and set(best.values()) == {0.0}


def test_search_never_beats_the_truth(spark, walks):
    queries = Q.pick_queries(walks, 3, 160, 200)
    approx = Q.knn(walks, I.build_local(walks, SMALL, 4), queries, SMALL, 10)
    exact = Q.exact_knn(walks, queries, 10)
    assert all(r["error_ratio"] >= 1 for r in M.error_ratio(approx, exact).collect())
    assert approx.select("query_id", "series_id", "start").distinct().count() == approx.count()


def test_edges(spark, walks):
    empty = walks.where("false")
    assert I.build_local(empty, SMALL, 4).count() == 0
    short = spark.createDataFrame([("1", 3, [1, 2, 3])], "series_id string, n long, values array<long>")
    assert I.chunk_disjoint(short, 64).count() == 0 and I.build_local(short, SMALL, 4).count() == 0
    q = spark.createDataFrame([("a", [1, 2])], "query_id string, q array<long>")
    assert Q.hash_queries(q, SMALL).count() == 0
    assert [r["start"] for r in Q.exact_knn(short, q, 5).collect()] == [0, 1]
    assert Q.exact_knn(short, q, 0).count() == 0
    assert Q.exact_knn(empty, q, 3).count() == 0
    flat = spark.createDataFrame([("1", 128, [7] * 128), ("2", 128, [7] * 128)], "series_id string, n long, values array<long>")
    assert I.build_local(flat, SMALL, 4).groupBy("bucket", "table_id").count().where("count < 4").count() == 0
    for norm in ("center", "znorm"):
        p = IndexParams(window=64, filter_len=16, step=2, gram=8, signature=32, bands=16, normalize=norm)
        assert I.build_local(flat, p, 4).count() > 0


def test_short_answers_are_filled_by_a_scan(spark, walks):
    queries = Q.pick_queries(walks, 2, 160, 200)
    none = I.build_local(walks, SMALL, 4).where("false")
    got = Q.knn(walks, none, queries, SMALL, 5, on_short="scan")
    assert got.count() == 10 and Q.knn(walks, none, queries, SMALL, 5).count() == 0


def test_bad_readings_are_set_aside(spark):
    df = spark.createDataFrame([("a", 0, 1.0), ("a", 1, None), ("a", 2, float("nan")), (None, 3, 1.0), ("a", 4, float("inf"))], "series_id string, pos long, x double")
    good, bad = tables.split_invalid(df)
    assert good.count() == 1 and bad.count() == 4


def test_expressions(spark):
    df = spark.createDataFrame([([1, 2, 3], [1, 5, 3], {1: 2, 2: 1}, {1: 1, 3: 4})], "a array<long>, b array<long>, m map<int,int>, n map<int,int>")
    r = df.select(X.ed2_expr(F.col("a"), F.col("b")), X.ed_expr(F.col("a"), F.col("b")), X.hamming_expr(F.col("a"), F.col("b")), X.jaccard_map_expr(F.col("m"), F.col("n")), X.gram_text_expr(F.lit(5), 4)).first()
    assert tuple(r) == (9, 3.0, 1, 1 / 7, "0101")


def test_exclusion_keeps_the_best_of_neighbours(spark):
    df = spark.createDataFrame([("q", 1, "s", 10, 0.0), ("q", 2, "s", 12, 1.0), ("q", 3, "s", 40, 2.0)], "query_id string, rank int, series_id string, start long, dist double")
    assert [r["start"] for r in Q.exclusion_filter(df, 5).orderBy("rank").collect()] == [10, 40]


def test_written_index_round_trip(spark, walks, tmp_path):
    h = H.build_index(walks, SMALL, f"file://{tmp_path}/ix", 4)
    again = H.load_index(spark, f"file://{tmp_path}/ix")
    assert again.params == SMALL and again.local.count() == h.local.count() > 0
    queries = Q.pick_queries(walks, 2, 160, 200)
    a = Q.top_k(Q.verify(Q.fitting(Q.probe_local(I.build_local(walks, SMALL, 4), Q.hash_queries(queries, SMALL), queries.select("query_id", F.size("q").alias("q_len")), SMALL), walks), walks, queries), 5)
    assert sorted(map(tuple, again.search(walks, queries, 5).collect())) == sorted(map(tuple, a.collect()))
    assert again.choose(walks, queries) in ("index", "scan")
    before = again.local.count()
    more = walks.withColumn("series_id", F.concat(F.lit("x"), "series_id"))
    again.append(more)
    assert again.local.count() == 2 * before
    whole = H.build_index(walks.unionByName(more), SMALL, f"file://{tmp_path}/whole", 4)
    parts = lambda g: sorted((r["table_id"], r["bucket"], list(r["parts"])) for r in g.collect())
    assert parts(again.glob) == parts(whole.glob)
    again.compact().vacuum()
    assert again.local.count() == 2 * before and H.load_index(spark, again.path).local_dirs == again.local_dirs
    assert H.pick_index([again], 200).params.window == 64
    with pytest.raises(ValueError):
        H.pick_index([again], 100)
    assert again.drop_part(0).local.where("part_id = 0").count() == 0


def test_segment_store_prunes_parts(spark, walks, tmp_path):
    segment_store.register(spark)
    store = I.organise(walks, 4, 64)
    segment_store.write_store(store, f"file://{tmp_path}/store")
    got = spark.read.format("segment_store").option("path", f"{tmp_path}/store").load()
    assert got.count() == store.count()
    one = got.where("part_id = 1")
    assert one.rdd.getNumPartitions() <= 1 and one.count() == store.where("part_id = 1").count()


def test_sql_functions(spark, walks):
    sql_surface.register(spark, walks)
    r = spark.sql("SELECT ed2(array(1L, 2L), array(3L, 2L)), ed(array(0L, 3L), array(4L, 0L)), hamming(array(1L, 2L), array(1L, 3L)), jaccard(map(1, 2), map(1, 1))").first()
    assert tuple(r) == (4, 5.0, 1, 0.5)
    assert spark.sql("SELECT * FROM sliding_windows(array(1L, 2L, 3L), 2)").count() == 2
    assert sql_surface.epsilon_ladder(spark, 20, 100).count() == 4


def test_plans(spark, sf, walks):
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    lines = tables.read_table(spark, sf, "lineitem").where("l_suppkey = 3").select("l_suppkey", "l_extendedprice")
    assert "PushedFilters: [IsNotNull(l_suppkey), EqualTo(l_suppkey,3)]" in plan(lines) and "l_comment" not in plan(lines)
    queries = Q.pick_queries(walks, 2, 160)
    assert "BroadcastHashJoin" in plan(Q.probe_local(I.build_local(walks, SMALL, 4), Q.hash_queries(queries, SMALL), queries.select("query_id", F.size("q").alias("q_len")), SMALL))
    assert "CartesianProduct" not in plan(Q.knn(walks, I.build_local(walks, SMALL, 4), queries, SMALL, 3))


def test_streamed_chunks_equal_batch_chunks(spark, sf):
    from chordline.streaming import chunks as C

    got = {(r["series_id"], r["chunk_no"]): list(r["vals"]) for r in registry.queries()["stream_chunks"](spark, sf).collect()}
    batch = {(r["series_id"], r["chunk_no"]): list(r["vals"]) for r in I.chunk_disjoint(S.gather(S.walk_by_event(spark, sf)), 64).collect()}
    # a window whose last reading is the newest of all is still open to late ones
    assert all(batch[k] == v for k, v in got.items()) and len(batch) - len(got) <= 1
    assert C.run_to_table(C.dedup(C.with_event_time(C.read_events(spark, sf), "1 day"))).count() == 1000


def test_several_windows_in_one_pass(spark, walks, tmp_path):
    small = IndexParams(window=32, filter_len=8, step=2, gram=8, signature=32, bands=16)
    handles = H.build_multi(walks, [SMALL, small], f"file://{tmp_path}/many", 4)
    for h in handles:
        assert sorted(map(tuple, h.local.select("series_id", "chunk_no", "table_id", "bucket").collect())) == sorted(map(tuple, I.build_local(walks, h.params, 4).select("series_id", "chunk_no", "table_id", "bucket").collect()))
    assert H.pick_index(handles, 100).params.window == 32 and H.pick_index(handles, 200).params.window == 64


@pytest.mark.parametrize("name", ["polynomial", "xxhash64"])
def test_bin_hashes_agree_in_both_forms(spark, walks, name):
    p = IndexParams(window=64, filter_len=16, step=2, gram=8, signature=32, bands=4, normalize="center", bin_hash=name)
    a = I.keys_by_expressions(I.chunk_disjoint(walks, 64), p, "series_id", "chunk_no")
    b = I.build_local(walks, p, 4).select(*a.columns)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty() and not a.isEmpty()


def test_top_k_of_tasks_and_abandoning_change_nothing(spark, walks):
    queries = Q.pick_queries(walks, 3, 160, 200)
    cand = walks.where("n >= 160").crossJoin(queries.select("query_id")).select("query_id", "series_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 160)).alias("start"))
    want = sorted(map(tuple, Q.exact_knn(walks, queries, 7).collect()))
    for abandon in (False, True):
        assert sorted(map(tuple, Q.top_k(Q.verify(cand, walks, queries, 7, abandon), 7).collect())) == want
    assert sorted(map(tuple, Q.exact_knn(walks, queries, 7, "prefix").collect())) == want
    assert sorted(map(tuple, Q.bounded_scan(walks, queries, 7).collect())) == want


def test_search_by_names_that_are_no_numbers(spark, walks):
    named = walks.withColumn("series_id", F.concat(F.lit("a/"), "series_id"))
    queries = Q.pick_queries(named, 3, 160)
    assert Q.exact_knn(named, queries, 2).where("rank = 1 and dist = 0").count() == 3
    assert Q.knn(named, I.build_local(named, SMALL, 4), queries, SMALL, 2).where("rank = 1 and dist = 0").count() == 3


def test_pruned_parts_lose_no_candidate(spark, walks):
    queries = Q.pick_queries(walks, 4, 160, 200)
    local, keys = I.build_local(walks, SMALL, 8), Q.hash_queries(queries, SMALL)
    lengths = queries.select("query_id", F.size("q").alias("q_len"))
    parts = Q.prune_parts(keys, I.build_global(local), 6, SMALL.window)
    a = Q.probe_local(local, keys, lengths, SMALL, 6)
    b = Q.probe_local(local, keys, lengths, SMALL, 6, parts=parts)
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect())) and parts.count() <= 32


def test_search_from_sql(spark, walks, tmp_path):
    h = H.build_index(walks, SMALL, f"file://{tmp_path}/sql", 4)
    sql_surface.register_search(spark, h, walks)
    q = Q.pick_queries(walks, 1, 160, 200).first()["q"]
    got = spark.sql(f"SELECT rank, series_id, start, round(dist, 6) FROM knn_subsequences(array({', '.join(f'{x}L' for x in q)}), 5)").collect()
    want = h.search(walks, spark.createDataFrame([("q", q)], "query_id string, q array<long>"), 5).orderBy("rank").collect()
    assert sorted((r[0], round(r[3], 4)) for r in got) == [(r["rank"], round(r["dist"], 4)) for r in want]
    assert len(spark.sql(f"SELECT grams(sketch(array({', '.join(f'{x}L' for x in q[:64])})))").first()[0]) == SMALL.n_grams


def test_replicated_and_generated_walks(spark, monkeypatch):
    g = tables.generate_walk(spark, 3, 10)
    steps = {(r["series_id"], r["pos"]): r["x"] for r in g.collect()}
    monkeypatch.setattr(tables, "BLOCK", 3)
    assert {(r["series_id"], r["pos"]): r["x"] for r in tables.generate_walk(spark, 3, 10).collect()} == steps
    long = [r["x"] for r in tables.generate_walk(spark, 1, 2000).orderBy("pos").collect()]
    moves = [b - a for a, b in zip(long, long[1:], strict=False)]
    assert 800 < (sum(x * x for x in moves) / len(moves)) ** 0.5 < 1200
    assert g.count() == 30 and tables.replicate(g, 2, 5).select("series_id").distinct().count() == 6
