"""Every experiment runs on few rows and gives the figures that it promises."""

import pytest

from chordline.params import SHORT, SMALL, IndexParams
from chordline.plans import handle as H
from chordline.plans import workloads as L

FIGURES = {"queries", "query_len", "k", "seconds_index", "seconds_scan", "scan_over_index", "error_ratio", "recall", "candidate_share"}
FEW = {"n": 3}
CASES = {
    "accuracy_by_length": FEW | {"multiples": (2,), "names": ("walk_events",)},
    "accuracy_by_k": FEW | {"multiples": (2,), "ks": (5, 2000), "names": ("walk_events",)},
    "single_pass_against_sampling": FEW | {"multiples": (2,), "k": 5, "names": ("walk_events",)},
    "against_bounded_scan": FEW | {"multiples": (2,), "names": ("letters",)},
    "window_study": FEW | {"name": "walk_events", "settings": (SHORT, IndexParams(window=32, filter_len=8, step=1, gram=4, signature=8, bands=4, prime=101)), "length": 64},
    "tuning": FEW | {"name": "walk_events", "filters": (16,), "steps": (2,), "grams": (6,)},
    "ablation": FEW | {"name": "walk_events", "skips": (True,), "norms": ("center",), "primes": (7,), "hits": ()},
}


@pytest.mark.parametrize("name", CASES)
def test_searches_give_all_figures(spark, sf, name):
    rows = L.ALL[name](spark, sf, **CASES[name])
    assert rows
    for r in rows:
        assert r.keys() >= FIGURES and 0 <= r["recall"] <= 1 and 0 <= r["candidate_share"] <= 1
        assert r["error_ratio"] is None or r["error_ratio"] >= 1


def test_an_index_of_no_series(spark, tmp_path):
    none = spark.createDataFrame([], "series_id string, n long, values array<long>")
    asked = spark.createDataFrame([("q", [1] * 200)], "query_id string, q array<long>")
    made = H.build_index(none, SMALL, f"file://{tmp_path}/none", 4)
    assert made.search(none, asked, 3).count() == 0 and made.compact().local.count() == 0


def test_build_times_and_sizes(spark, sf, tmp_path):
    rows = L.build_cost(spark, sf, ("walk_events",), f"file://{tmp_path}")
    assert [r["method"] for r in rows] == ["single_pass", "sampling", "mean_keyed"]
    assert all(r["total_seconds"] == r["local_seconds"] + r["global_seconds"] and r["local_bytes"] > 0 for r in rows)
    two = L.build_two_sets(spark, sf, ("walk_events", "letters"), f"file://{tmp_path}/two")
    assert {r["dataset"] for r in two} == {"walk_events", "letters"}
    assert L.build_windows(spark, sf, "walk_events", f"file://{tmp_path}/w")[0]["one_pass_seconds"] > 0


def test_probe_pay_back_and_executors(spark, sf):
    assert {r["method"] for r in L.probe_cost(spark, sf, ("walk_events",), 3)} == {"signature", "mean_keyed"}
    assert L.pay_back(spark, sf, ("walk_short",), 3)[0]["build"] > 0
    assert L.scale_point(spark, sf, "walk_events", 3, 5)[0]["cores"] == spark.sparkContext.defaultParallelism


def test_languages_by_large_k(spark, sf):
    assert all(0 <= r["right"] <= 1 for r in L.classify(spark, sf, 3, (20, 500)))


def test_planted_passages(spark, sf):
    found = L.planted_search(spark, sf)[0]
    # a passage of 2w - 1 letters holds a whole window of the document, whose key is then the same
    assert found["found"] == found["places"] and found["same_start"] <= found["found"]


def test_hashing(spark, sf):
    assert L.hash_speed(spark, sf, 5)[0]["ratio"] > 1
    assert {r["dataset"] for r in L.sparsity_by_dataset(spark, sf)} == {"walk_long", "walk_short", "letters"}
