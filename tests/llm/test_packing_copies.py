"""op10: near copies conflict, not only exact ones."""

from chordline.llm import best_fit_packing as B


def test_near_copies_never_share_a_bin(spark):
    words = [f"w{i}" for i in range(90)]
    texts = [" ".join([*words[:at], "changed", *words[at + 1 :]]) for at in range(0, 90, 45)] + [" ".join(words), " ".join(words) + "\nadded line", " ".join(words).upper()]
    rows = [(i, t, f"s{i}") for i, t in enumerate([*texts, None, None, "", "other words"])]
    df = spark.createDataFrame([*rows, (5, None, "s5")], "doc_id long, text string, source string")
    got = [(r["doc_id"], r["bin_id"]) for r in B.pack(df, capacity=2048).collect()]
    assert len(got) == len(rows) + 1
    assert len({b for d, b in got if d < 5}) == 5
    # empty texts and those without a copy conflict with nothing
    assert len({b for _, b in got}) == 5
