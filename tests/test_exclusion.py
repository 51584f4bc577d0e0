"""knn_exclusion: the zone holds over all verified starts before the cut to k."""

from chordline.operators import search as Q


def test_overlapping_runs_do_not_use_up_the_answers(spark):
    rows = [("q", "1", start, start) for start in range(100)] + [("q", "1", 500, 1000), ("q", "2", 7, 2000), ("q", "2", 8, 2001)]
    df = spark.createDataFrame(rows, "query_id string, series_id string, start long, dist2 long")
    got = Q.knn_exclusion(df, 4, 80).orderBy("rank").collect()
    assert [(r["series_id"], r["start"], r["rank"]) for r in got] == [("1", 0, 1), ("1", 80, 2), ("1", 500, 3), ("2", 7, 4)]
    # as before: the cut first
    assert Q.exclusion_filter(Q.top_k(df, 4), 80).count() == 1
