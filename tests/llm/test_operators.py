"""Operators of chordline.llm against brute force and on edge cases."""

import hashlib
import math
import random
import struct
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from chordline.llm import best_fit_packing as B
from chordline.llm import bpe_stream, chat_format, embedding_dedup, language_id, license_scan, lm_score, ngram_join, quality_mil, spot_signatures
from chordline.llm.components import connected

ODD_TEXTS = [None, "", "   ", "one", "MIT License", "a " * 3000, "é" * 40, "\x00\x1c\u0085 x", "the cat and the dog of a house " * 40]
SCHEMA = "doc_id long, text string, lang string, source string, extra string"


def words(t):
    return (t or "").encode().lower().split()


def corpus(spark, texts, langs=None):
    rows = [(i, t, (langs[i] if langs else "en"), f"s{i % 3}", "x") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(4)
    vocab = ["".join(rng.choice("abcdefghij") for _ in range(4)) for _ in range(400)]
    out = [" ".join(rng.choice(vocab) for _ in range(rng.randint(1, 90))) for _ in range(60)]
    for base in (0, 1):
        body = " ".join(rng.choice(vocab) for _ in range(120)).split()
        for _ in range(25):
            copy = list(body)
            for _ in range(rng.randint(0, 6)):
                copy[rng.randrange(len(copy))] = rng.choice(vocab)
            out.append(" ".join(copy))
    return out + out[:5] + ODD_TEXTS


def brute_components(texts, n=5, percent=80):
    sets = []
    for t in texts:
        w = words(t)
        sets.append({tuple(w[i : i + n]) for i in range(len(w) - n + 1)} or ({tuple(w)} if w else set()))
    label = list(range(len(texts)))

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for i in range(len(sets)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(i), find(j)
                label[max(a, b)] = min(a, b)
    return [len(s) for s in sets], [find(i) for i in range(len(sets))]


@pytest.mark.parametrize("hot,block", [(64, 256), (2, 4)])
def test_ngram_join_equals_brute_force(spark, texts, monkeypatch, hot, block):
    monkeypatch.setattr(ngram_join, "HOT", hot)
    monkeypatch.setattr(ngram_join, "BLOCK", block)
    got = {r["doc_id"]: r for r in ngram_join.jaccard_components(corpus(spark, texts)).collect()}
    sizes, labels = brute_components(texts)
    assert [got[i]["n_shingles"] for i in range(len(texts))] == sizes
    assert [got[i]["component_id"] for i in range(len(texts))] == labels


def test_ngram_join_edges(spark):
    assert ngram_join.jaccard_components(corpus(spark, ["x"]).where("false")).count() == 0
    df = spark.createDataFrame([(3, "a b c d e f", 1), (3, "a b c d e f", 1), (None, "a b c d e f", 2), (None, None, 3)], "doc_id long, text string, node int")
    got = sorted((tuple(r) for r in ngram_join.jaccard_components(df).collect()), key=str)
    assert got == sorted([(3, 2, 3), (3, 2, 3), (None, 2, 3), (None, 0, None)], key=str)


def test_components(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(30)] + [(50, 40), (50, 50), (None, 1)], "a long, b long")
    got = {r["node"]: r["component"] for r in connected(links).collect()}
    assert got == {i: 0 for i in range(31)} | {40: 40, 50: 40}
    assert connected(links.where("false")).count() == 0


def test_embedding_dedup_equals_brute_force(spark):
    rng = np.random.default_rng(0)
    base = rng.standard_normal((60, 16))
    vectors = [*base, *(base[0] + 0.05 * rng.standard_normal((40, 16))), *(base[1] * s for s in (1, 2, 3)), base[1]]
    rows = [(i, [float(x) for x in v], i % 2 if i < 60 else 0) for i, v in enumerate(vectors)]
    rows += [(900, None, 0), (901, [0.0] * 16, 0), (902, [float("nan")] * 16, 0), (903, [1.0, None], 0), (904, [1.0] * 16, None), (905, [], 0), (906, [1e200] * 16, 0), (907, [1e200] * 16, 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = {r["vec_id"]: r for r in embedding_dedup.near_duplicates(df).collect()}
    ok = [r for r in rows if r[2] is not None and r[1] and all(x is not None and math.isfinite(x) for x in r[1]) and any(r[1])]
    links = {r[0]: set() for r in rows}
    for a in ok:
        for b in ok:
            if a[0] != b[0] and a[2] == b[2]:
                x, y = np.array(a[1]) / max(a[1]), np.array(b[1]) / max(b[1])
                x, y = x / np.linalg.norm(x), y / np.linalg.norm(y)
                if x @ y * np.sign(max(a[1])) * np.sign(max(b[1])) >= 0.98:
                    links[a[0]].add(b[0])
    want = sum(map(len, links.values()))
    assert 0.99 * want <= sum(r["n_links"] for r in got.values()) <= want
    assert got[906]["component_id"] == got[907]["component_id"] == 906
    assert all(got[i]["n_links"] == 0 and got[i]["kept"] for i in (900, 901, 902, 903, 904, 905))
    assert len({got[i]["component_id"] for i in range(60, 100)}) == 1
    assert embedding_dedup.near_duplicates(df.where("false")).count() == 0


def test_license_scan_on_planted_lines(spark):
    t = [
        "Released under the MIT License.", "x mit license apache license y MIT-LICENSE", "GNU General Public License v3", "the general license", None, "",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this odd software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
    ]
    got = {r["doc_id"]: r for r in license_scan.scan_licenses(corpus(spark, t)).collect()}
    assert (got[0]["n_base"], got[0]["first_word"], got[0]["base_labels"], got[0]["labels"]) == (1, 3, "mit", "mit,mit-line")
    assert (got[1]["n_base"], got[1]["first_word"], got[1]["last_word"], got[1]["base_labels"]) == (3, 1, 6, "apache,mit")
    assert got[2]["base_labels"] == "gpl" and got[3]["n_base"] == 0 and got[4]["n_words"] == 0 and got[5]["labels"] == ""
    assert got[6]["labels"] == "mit-text" and got[6]["n_base"] == 0 and 0.6 <= got[6]["score"] < 1
    twice = corpus(spark, ["mit license"]).union(corpus(spark, ["mit license"]))
    assert [r["n_base"] for r in license_scan.scan_licenses(twice).collect()] == [1, 1]
    assert license_scan.scan_licenses(corpus(spark, ["x"]).where("false")).count() == 0


def test_language_gradients_by_differences():
    rng = np.random.default_rng(0)
    net = language_id.Network(["a", "b", "c"])
    for k in net.p:
        net.p[k] = net.p[k].astype(np.float64)
    grid = rng.integers(97, 110, (5, 8)).astype(np.int16)
    grid[0, 5:] = language_id._PAD
    label = np.array([0, 1, 2, 0, 1])
    _, g = net.gradient(grid, label)
    for k, v in net.p.items():
        i = np.unravel_index(np.abs(g[k]).argmax(), v.shape)
        old, e = v[i], 1e-3
        v[i] = old + e
        hi = net.gradient(grid, label)[0]
        v[i] = old - e
        lo = net.gradient(grid, label)[0]
        v[i] = old
        assert abs((hi - lo) / (2 * e) - g[k][i]) < 2e-2 * max(abs(g[k][i]), 1e-2)


def test_language_id_on_held_out_and_edges(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = language_id.predict_languages(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) >= 0.95 * len(got)
    odd = corpus(spark, ODD_TEXTS, [None] * len(ODD_TEXTS))
    assert {r["lang_pred"] for r in language_id.predict_languages(odd).collect()} == {"und"}
    mixed = odd.withColumn("doc_id", F.col("doc_id") + 10**6).unionByName(docs.select("doc_id", "text", "lang", "source", F.lit("y").alias("extra")))
    by = {r["doc_id"]: r for r in language_id.predict_languages(mixed).collect()}
    assert [by[10**6 + i]["lang_pred"] for i in (0, 1, 2)] == ["und"] * 3 and by[10**6 + 6]["lang_pred"] != "und"
    assert all(0 <= r["score"] <= 1 for r in by.values())
    assert language_id.predict_languages(odd.where("false")).count() == 0


def test_quality_on_held_out_and_edges(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = quality_mil.score_quality(docs, labels).join(labels, "doc_id").collect()
    assert sum(r["predicted"] == r["quality"] for r in got) >= 0.95 * len(got)
    odd = corpus(spark, ODD_TEXTS)
    r = quality_mil.score_quality(odd, labels.where("false")).collect()
    assert len(r) == len(ODD_TEXTS) and {x["score"] for x in r} == {0.5}
    assert quality_mil.score_quality(odd.where("false"), labels).count() == 0


def test_quality_gradients_by_differences():
    rng = np.random.default_rng(1)
    net, bounds = quality_mil.Scorer(), np.array([0, 2, 5, 6])
    x, y = rng.standard_normal((6, quality_mil.FEATURES)), np.array([0, 1, 1])

    def loss():
        s, _ = net.forward(x, bounds)
        return -(y * np.log(s) + (1 - y) * np.log(1 - s)).mean()

    for k, g in net.gradient(x, bounds, y).items():
        i = tuple(rng.integers(0, n) for n in g.shape)
        old = net.p[k][i]
        net.p[k][i] = old + 1e-5
        hi = loss()
        net.p[k][i] = old - 1e-5
        lo = loss()
        net.p[k][i] = old
        assert abs((hi - lo) / 2e-5 - g[i]) < 1e-6


def test_spot_signatures_against_brute_force(spark, texts):
    t = [*texts, "the quick fox and the lazy dog of a hill " * 5]
    rows = [(i * 7 - 20, x) for i, x in enumerate(t)]
    got = {r["doc_id"]: r for r in spot_signatures.fingerprint_edits(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, (d, x) in enumerate(rows):
        own, nxt = x or "", rows[(i + 1) % len(rows)][1] or ""
        m = len(own) // 4
        edited = own[: len(own) - m] + nxt[:m]
        r = got[d]
        assert r["n_chars"] == len(own) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        sets = [{f[j : j + 8] for j in range(0, len(f), 8)} for f in (r["fingerprint"], r["edited_fingerprint"], got[rows[(i + 1) % len(rows)][0]]["fingerprint"])]
        for value, other in ((r["near_edited"], sets[1]), (r["near_next"], sets[2])):
            union = len(sets[0] | other)
            assert value == pytest.approx(len(sets[0] & other) / union if union else 1.0)
    items = [(d, {got[d]["fingerprint"][j : j + 8] for j in range(0, len(got[d]["fingerprint"]), 8)}) for d, _ in rows]
    label = {d: d for d, _ in items}
    for i, (a, x) in enumerate(items):
        for b, y in items[:i]:
            if x and len(x & y) >= 0.8 * len(x | y) - 1e-9:
                old, new = max(label[a], label[b]), min(label[a], label[b])
                label = {k: new if v == old else v for k, v in label.items()}
    assert {d: got[d]["near_group"] for d, _ in items} == label and len(set(label.values())) < len(items)
    assert spot_signatures.fingerprint_edits(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_bpe_equals_the_library(spark, sf):
    from chordline._tokenizer_assets import path
    from tokenizers import Tokenizer

    file = path("word_bpe_49k.json")
    lib, own = Tokenizer.from_file(file), bpe_stream.load(file)
    rng = random.Random(2)
    t = [x for x in ODD_TEXTS if x is not None] + ["x<|endoftext|>y", "DON'T ΣΑΣ İ", "a" * 700, *("".join(rng.choice("abcdehin' .") for _ in range(600)) for _ in range(8))]
    t += [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    for x in t:
        want = lib.encode(x, add_special_tokens=False).ids
        assert own.encode(x) == want and bpe_stream.Decoder(own).feed(np.array(want, dtype=np.uint32)).decode() == lib.decode(want, skip_special_tokens=False)
    long = [own.letter[b] for b in ("ab" * 900 + "the" * 400).encode()]
    long[-1] += bpe_stream.END
    assert [own.ids[x] for x in own.stream(long)] == lib.encode("ab" * 900 + "the" * 400, add_special_tokens=False).ids
    assert bpe_stream.ReadableDecoder(own).feed(own.encode("été 日本 ok")) == "été 日本 ok"
    r = bpe_stream.round_trip_digests(corpus(spark, [None, "hello"]), file).orderBy("doc_id").collect()
    assert r[0]["n_tokens"] == 0 and r[1]["ids_sha256"] == hashlib.sha256(struct.pack("<I", *own.encode("hello"))).hexdigest()
    back = bpe_stream.decode_ids(bpe_stream.encode_texts(corpus(spark, ["hello world"]), file), file).first()
    assert back["text"] == "hello world"


def test_base_scores_equal_counts(spark, texts, monkeypatch):
    from chordline._tokenizer_assets import path

    monkeypatch.setattr(lm_score, "HOT_WORDS", 50)
    monkeypatch.setattr(lm_score, "STEPS", 5)
    got = {r["doc_id"]: r for r in lm_score.score_texts(corpus(spark, texts), path("byte_bpe_50k.tiktoken")).collect()}
    tokens = [[*words(t), None] for t in texts]
    c = Counter(x for i, w in enumerate(tokens) if zlib.crc32(str(i).encode()) % 10 for x in w)
    n = sum(c.values())
    for i, w in enumerate(tokens):
        want = sum(math.log10((c[x] + 0.1) / (n + 0.1 * (len(c) + 1))) for x in w)
        r = got[i]
        assert r["base_score"] == pytest.approx(want, abs=1e-6) and r["n_known"] == sum(c[x] > 0 for x in w)
        assert r["n_tokens"] == len(w) and r["train_tokens"] == n and r["score"] < 0 and r["held_out"] == (zlib.crc32(str(i).encode()) % 10 == 0)
    assert lm_score.score_texts(corpus(spark, ["x"]).where("false"), path("byte_bpe_50k.tiktoken")).count() == 0


def test_windows_score_each_token_once():
    rng = np.random.default_rng(3)
    sizes = [1, 5, 24, 25, 70]
    bounds = np.concatenate([[0], np.cumsum(sizes)])
    ids = rng.integers(0, 50, bounds[-1]).astype(np.int32)
    rec, row = lm_score._windows(ids, bounds)
    goal = rec[:, 1 + lm_score.LENGTH - lm_score.STRIDE :]
    assert goal[goal >= 0].tolist() == ids.tolist() and len(set(row)) == 5
    net = lm_score.Attention(6)
    c = rng.integers(0, 6, (2, lm_score.LENGTH))
    later = c.copy()
    later[:, -1] = (later[:, -1] + 1) % 6
    assert np.allclose(net.forward(c)[0][:, :-1], net.forward(later)[0][:, :-1], atol=1e-5)


def test_packing_equals_plain_best_fit():
    rng = random.Random(8)
    pieces = [(rng.randint(1, 60), rng.choice("aaab"), rng.choice([None, None, 1, 2, 3]), i) for i in range(400)]
    got = B.pack_group(pieces, 64, 2)
    bins = []
    for i in sorted(range(len(pieces)), key=lambda i: (-pieces[i][0], pieces[i][3])):
        n, s, c, _ = pieces[i]
        fit = [(b["left"], k) for k, b in enumerate(bins) if b["left"] >= n and b["s"][s] < 2 and (c is None or c not in b["c"])]
        k = min(fit)[1] if fit else len(bins)
        if not fit:
            bins.append({"left": 64, "s": Counter(), "c": set()})
        bins[k]["left"] -= n
        bins[k]["s"][s] += 1
        bins[k]["c"].add(c)
        assert got[i] == k
    assert all(b["left"] >= 0 for b in bins)


def test_packing_keeps_every_token(spark, texts):
    df = corpus(spark, [*texts, "w " * 5000])
    rows = B.pack(df, capacity=64, group=40).collect()
    tokens = Counter()
    for r in rows:
        tokens[r["doc_id"]] += r["n_tokens"]
    assert dict(tokens) == {i: len(words(t)) + 1 for i, t in enumerate([*texts, "w " * 5000])}
    fill = Counter()
    for r in rows:
        fill[r["bin_id"]] += r["n_tokens"]
    assert max(fill.values()) <= 64
    assert B.pack(df.where("false")).count() == 0


def test_chat_links_orders_and_validates(spark):
    call = '{"tool_calls":[{"id":"c1","name":"search","arguments":{"query":"x","limit":2}},{"id":"c2","name":"fetch","arguments":{"url":{"$result":"c1"}}}]}'
    rows = [
        (1, 0, "user", "hi"), (1, 1, "assistant", call), (1, 3, "tool", '{"tool_call_id":"c2","content":"B"}'), (1, 2, "tool", '{"content":"A","tool_call_id":"c1"}'),
        (1, 4, "tool", '{"tool_call_id":"zz","content":"?"}'), (2, 0, "assistant", '{"tool_calls":[{"id":"c1","name":"nope","arguments":{}}]}'),
        (3, 0, None, None), (None, 0, "user", "{broken"), (4, 0, "assistant", '{"tool_calls":[{"id":"p","name":"fetch","arguments":{"url":{"$result":"q"}}},{"id":"q","name":"fetch","arguments":{"url":{"$result":"p"}}}]}'),
        (4, 1, "tool", '{"tool_call_id":"p","content":1}'),
    ]
    got = {(r["conv_id"], r["turn"]): r for r in chat_format.format_chat(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert len(got) == len(rows)
    assert got[1, 1]["link"] == "answered" and got[1, 1]["n_bad_calls"] == 0 and got[1, 1]["n_calls"] == 2
    assert (got[1, 2]["link"], got[1, 2]["order_turn"], got[1, 2]["order_depth"]) == ("linked", 1, 1)
    assert (got[1, 3]["link"], got[1, 3]["order_depth"]) == ("linked", 2) and got[1, 4]["link"] == "orphan"
    assert got[2, 0]["n_bad_calls"] == 1 and got[2, 0]["link"] == "open"
    assert got[3, 0]["json"] == '{"content":"","role":null}' and got[None, 0]["json"] == '{"content":"{broken","role":"user"}'
    assert got[1, 2]["json"] == '{"content":"A","role":"tool","tool_call_id":"c1"}' and got[4, 1]["order_depth"] == 0
    assert chat_format.format_chat(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_pipeline_keeps_clean_documents(spark, sf):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, sf)
    kept = {r["doc_id"] for r in rows.select("doc_id").distinct().collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet").toPandas()
    labels = spark.read.parquet(f"{sf}/labels.parquet").toPandas()
    bad = set(labels[labels.quality == 0].doc_id)
    good = set(labels[labels.quality == 1].doc_id)
    _, comp = brute_components(list(docs.text))
    copies = {d for d, c in zip(docs.doc_id, comp, strict=True) if docs.doc_id[c] != d}
    assert len(kept & bad) <= 0.1 * len(bad) and len(kept & good) >= 0.95 * len(good - copies)
