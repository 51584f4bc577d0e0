"""op8: the score is the attention model's, over the whole corpus."""

from collections import Counter

import pytest
from chordline._tokenizer_assets import path

from chordline.llm import lm_score


def scores(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return {r["doc_id"]: r for r in lm_score.score_texts(df, path("byte_bpe_50k.tiktoken")).collect()}


def test_order_of_frequent_words_moves_the_score(spark):
    cycle = ["the", "house", "and", "garden", "of"]
    row = cycle * 6
    # the same words in another order
    other = sorted(row)
    rest = [(cycle * k)[r:] for k in range(3, 30) for r in range(5)]
    got = scores(spark, [" ".join(w) for w in [row, other, *rest]])
    assert got[0]["base_score"] == pytest.approx(got[1]["base_score"], abs=1e-6)
    assert (got[0]["score"] - got[1]["score"]) / got[0]["n_tokens"] > 0.3


def test_score_does_not_depend_on_the_size_of_the_broadcast_table(spark, monkeypatch):
    texts = [" ".join(f"w{(i * 7 + j * j) % 40}" for j in range(i % 9 + 5)) for i in range(60)]
    monkeypatch.setattr(lm_score, "STEPS", 5)
    whole = scores(spark, texts)
    monkeypatch.setattr(lm_score, "HOT_WORDS", 2)
    for i, r in scores(spark, texts).items():
        assert r["score"] == pytest.approx(whole[i]["score"], abs=1e-6)


def test_every_window_of_the_training_texts_is_learnt_from(spark):
    df = spark.createDataFrame([("one two three " * 400,)] * 300, "text string").repartition(3)
    sub = lm_score.load(path("byte_bpe_50k.tiktoken"))
    totals = lm_score.np.ones(sub.end + 1)
    model = lm_score.Model(sub.starts, totals, totals)
    before = model.net.flat()
    # 1,200 words of one subword and an end in each text
    assert lm_score.learn(df, path("byte_bpe_50k.tiktoken"), model, 300 * 1201) == 300 * -(-1201 // lm_score.STRIDE) > 8192
    assert not lm_score.np.array_equal(before, model.net.flat())


def test_every_training_text_trains_the_model(spark, monkeypatch):
    # as before: one text in eight once a corpus gives enough steps, here a few
    monkeypatch.setattr(lm_score, "STEPS", 1)
    monkeypatch.setattr(lm_score, "BATCH", 1)
    learn, met = lm_score.learn, []
    monkeypatch.setattr(lm_score, "learn", lambda *a: met.append(learn(*a)))
    got = scores(spark, ["one two three " * (20 + i) for i in range(64)])
    assert met == [sum(-(-r["n_tokens"] // lm_score.STRIDE) for r in got.values() if not r["held_out"])]


def windows_with_few_words(net, rng, n=40):
    """Windows of which some start a text, and targets at no, some or all places."""
    np = lm_score.np
    c = rng.integers(0, net.inputs, (n, lm_score.LENGTH))
    c[:6, : lm_score.LENGTH - lm_score.STRIDE], c[:6, lm_score.LENGTH - lm_score.STRIDE] = net.inputs + 1, net.inputs
    target = rng.integers(0, 30, (n, lm_score.STRIDE))
    target[rng.random(target.shape) > np.linspace(0, 1, n)[:, None]] = -1
    return c, target


def test_attention_is_made_only_where_a_word_starts(monkeypatch):
    np, made = lm_score.np, []
    net = lm_score.Attention(30, 90)
    c, target = windows_with_few_words(net, np.random.default_rng(5))
    tanh = np.tanh
    monkeypatch.setattr(np, "tanh", lambda x, **more: made.append(x.size // lm_score.INNER) or tanh(x, **more))
    net.gradient(c, target)
    # a few slots of each window may stand empty; before, every place was made
    assert (target >= 0).sum() <= sum(made) < (target >= 0).sum() + 4 * len(c) < target.size


def test_scores_equal_attention_written_out_place_by_place():
    np = lm_score.np
    net = lm_score.Attention(30, 90)
    p = {k: v.astype(float) for k, v in net.p.items()}
    c, target = windows_with_few_words(net, np.random.default_rng(6))
    want = []
    for ids, goals in zip(c, target, strict=True):
        x = p["e"][ids] + p["s"]
        for t, goal in zip(range(lm_score.LENGTH - lm_score.STRIDE, lm_score.LENGTH), goals, strict=True):
            if goal < 0:
                continue
            seen = [j for j in range(t + 1) if ids[j] != net.inputs + 1]
            a = np.exp([(x[t] @ p["q"]) @ (x[j] @ p["k"]) / lm_score.WIDTH**0.5 for j in seen])
            u = np.tanh((x[t] + (a / a.sum()) @ (x[seen] @ p["v"]) @ p["o"]) @ p["f"])
            group, member = divmod(goal, net.members)
            z, m = u @ p["g"] + p["b"], u @ p["m"][group] + p["w"][group]
            want.append(z[group] - np.log(np.exp(z).sum()) + m[member] - np.log(np.exp(m).sum()))
    assert np.allclose(net.log_of(c, target), want, atol=1e-5)


def test_attention_gradients_by_differences():
    np, rng = lm_score.np, np_rng(7)
    net = lm_score.Attention(30, 90)
    net.p = {k: v.astype(float) for k, v in net.p.items()}
    c, target = windows_with_few_words(net, rng)
    g = net.gradient(c, target)[1]
    rows, values = g["e"]
    g["e"] = np.zeros_like(net.p["e"])
    g["e"][rows] = values
    for k, v in net.p.items():
        turn = rng.normal(size=v.shape)
        if k == "w":
            turn.reshape(-1)[30:] = 0
        loss = []
        for step in (1e-5, -1e-5):
            net.p[k] = v + step * turn
            loss.append(-net.log_of(c, target).mean())
        net.p[k] = v
        assert (loss[0] - loss[1]) / 2e-5 == pytest.approx((g[k] * turn).sum(), rel=1e-3, abs=1e-6), k


def np_rng(seed):
    return lm_score.np.random.default_rng(seed)


def test_words_encoded_together_have_the_ids_they_have_alone():
    sub = lm_score.Subwords(path("byte_bpe_50k.tiktoken"))
    odd = [" ", "　", "　x", "x　", "\x85", "a\xa0b", "\x1c", "'s", "it's", "...", "12ab", "é", "中文", "x" * 300]
    rng = np_rng(8)
    texts = [" ".join(odd[i] for i in rng.integers(0, len(odd), 40)) for _ in range(50)]
    for at in range(0, 50, 10):
        _, _, data, offsets = next(lm_score.T.slices(lm_score.pa.array(texts[at : at + 10])))
        words = lm_score.T.Words(data, offsets)
        for k, a, b in zip(sub.slots(words), words.starts, words.ends, strict=True):
            assert sub.flat[sub.at[k] :][: sub.size[k]].tolist() == sub.encoding.encode_ordinary(" " + data[a:b].tobytes().decode())


def test_counts_outlast_the_words_kept(monkeypatch):
    monkeypatch.setattr(lm_score, "KEPT_WORDS", 50)
    texts = [" ".join(f"w{(7 * i + j) % 300}" for j in range(40)) for i in range(200)]
    lm_score.load.cache_clear()
    monkeypatch.setattr(lm_score.T, "slices", lambda column, size=2000, f=lm_score.T.slices: f(column, size))
    got = Counter()
    for b in lm_score._count(path("byte_bpe_50k.tiktoken"))([lm_score.pa.record_batch([lm_score.pa.array(texts)], names=["text"])]):
        for k, n in zip(b.column("key").to_pylist(), b.column("n").to_pylist(), strict=True):
            got[k] += n
    lm_score.load.cache_clear()
    assert sorted(got.values()) == sorted([*Counter(w for t in texts for w in t.split()).values(), len(texts)])
