"""Sketch clusters against the exact join."""

import random

import numpy as np

from chordline.llm import near_clusters as N
from chordline.llm import ngram_join


def test_clusters_of_near_copies(spark):
    rng = random.Random(9)
    vocab = [f"w{i}" for i in range(3000)]
    texts = [" ".join(rng.choice(vocab) for _ in range(rng.randint(1, 200))) for _ in range(150)]
    for _ in range(12):
        body = [rng.choice(vocab) for _ in range(150)]
        for _ in range(8):
            copy = list(body)
            copy[rng.randrange(150)] = "changed"
            texts.append(" ".join(copy))
    texts += [None, "", "  ", "one", "one", "two words"]
    df = spark.createDataFrame(list(enumerate(texts)), "key long, text string")
    got = {r["key"]: r["cluster"] for r in N.near_clusters(df).collect()}
    exact = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in ngram_join.jaccard_components(df.withColumnRenamed("key", "doc_id")).collect()}
    assert set(got) == {k for k, (_, n) in exact.items() if n}
    pairs = lambda d: {(a, b) for a in d for b in d if a < b and d[a] == d[b]}
    want = pairs({k: c for k, (c, n) in exact.items() if n})
    assert want and pairs(got) == want


def test_agreement_estimates_similarity():
    rng = np.random.default_rng(1)
    for share in (0.3, 0.8, 0.95):
        a = rng.integers(0, 1 << 50, 4000, dtype=np.uint64)
        b = a.copy()
        moved = rng.random(4000) > 2 * share / (1 + share)
        b[moved] = rng.integers(0, 1 << 50, int(moved.sum()), dtype=np.uint64)
        x, y = np.unique(a), np.unique(b)
        got = N.sketches(np.concatenate([x, y]), np.array([0, len(x), len(x) + len(y)]))
        assert abs((got[0] == got[1]).mean() - share) < 0.12


def test_empty_and_repeated_rows(spark):
    df = spark.createDataFrame([(1, "a b c d e f g", 2), (1, "a b c d e f g", 3), (2, None, 4)], "key long, text string, node int")
    assert [r["key"] for r in N.near_clusters(df).collect()] == [1]
    assert N.near_clusters(df.where("false")).count() == 0
