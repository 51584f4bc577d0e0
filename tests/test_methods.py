"""Worked examples, laws and equalities of the methods, mostly without Spark."""

from collections import Counter

import numpy as np
import pytest

from chordline.functions import kernel as K
from chordline.operators.search import _abandon
from chordline.params import SMALL, TINY, IndexParams, band_threshold, choose_bands, collision_probability, lossless_params, max_window


def test_sketch_length_and_grams_of_the_worked_examples():
    p = IndexParams(window=20, filter_len=6, step=2, gram=3, signature=8, bands=4, prime=7)
    assert p.n_bits == 7 and p.n_grams == 5 and 1 << p.gram == 8
    codes = K.gram_codes(np.array([[1, 0, 1, 1, 0, 1, 1]], dtype=np.uint8), p)
    assert codes.tolist() == [[5, 3, 6, 5, 3]]


def test_band_choice_and_thresholds():
    assert choose_bands(8, 0.5) == (4, 2)
    assert band_threshold(4, 2) == 0.5
    assert round(band_threshold(32, 8), 3) == 0.648
    assert collision_probability(1.0, 32, 8) == 1.0


def test_bins_of_the_worked_example():
    # fixed values: 24 weights, 8 bins of 3, multiplier 1.62, offset 4.69, moduli 101 and 11
    weights = np.zeros(24)
    weights[[0, 5, 11, 20]] = [3, 1, 2, 4]
    assert (weights == 0).mean() == pytest.approx(20 / 24)
    fold = []
    for b in range(8):
        s = 0.0
        for w in weights[3 * b : 3 * b + 3]:
            s = (s + 1.62 * w + 4.69) % 101 % 11
        fold.append(s)
    closed = (1.62 * weights.reshape(8, 3).sum(axis=1) + 3 * 4.69) % 11
    assert np.allclose(fold, closed)


def test_fold_equals_closed_form_on_integers():
    rng, p = np.random.default_rng(0), TINY
    for _ in range(100):
        codes = rng.integers(0, 1 << p.gram, (1, p.n_grams))
        sig, _ = K.single_pass(codes, p)
        dense = np.bincount(codes[0], minlength=1 << p.gram)
        for b in range(p.signature):
            s = 0
            for w in dense[b * p.bin_width : b * p.bin_width + p.bin_positions(b)]:
                s = (s + p.a * int(w) + p.f) % p.p % p.z
            assert s == sig[0, b]


def test_parameters_are_checked():
    for bad in ({"gram": 31}, {"window": 70, "filter_len": 60}, {"bands": 33}, {"signature": 1 << 16, "bands": 32}, {"normalize": "x"}, {"p": 1000}):
        with pytest.raises(ValueError):
            IndexParams(**bad)
    assert IndexParams.from_json(SMALL.to_json()) == SMALL


def test_any_query_of_the_least_length_holds_a_whole_chunk():
    for least in range(1, 60):
        w = max_window(least)
        for start in range(3 * w):
            first = -(-start // w) * w
            assert first + w <= start + least or least < 2 * w - 1


def test_signs_agree_with_the_angle():
    rng = np.random.default_rng(1)
    a = rng.standard_normal(64)
    b = a + 0.6 * rng.standard_normal(64)
    filters = rng.standard_normal((4000, 64))
    agree = ((filters @ a >= 0) == (filters @ b >= 0)).mean()
    theta = np.arccos(a @ b / np.linalg.norm(a) / np.linalg.norm(b))
    assert abs(agree - (1 - theta / np.pi)) < 0.03


def test_flipped_bits_move_few_weights():
    rng, p = np.random.default_rng(2), SMALL
    for _ in range(200):
        bits = rng.integers(0, 2, (1, p.n_bits)).astype(np.uint8)
        h = int(rng.integers(1, 4))
        other = bits.copy()
        other[0, rng.choice(p.n_bits, h, replace=False)] ^= 1
        x, y = (np.bincount(K.gram_codes(b, p)[0], minlength=1 << p.gram) for b in (bits, other))
        assert (x != y).sum() <= 2 * p.gram * h


def test_lossless_setting_always_meets():
    rng = np.random.default_rng(3)
    p = lossless_params(8, 64, 16, 2)
    for _ in range(300):
        bits = rng.integers(0, 2, (1, p.n_bits)).astype(np.uint8)
        other = bits.copy()
        other[0, rng.integers(p.n_bits)] ^= 1
        a, b = K.keys_of_bits(bits, p)[0], K.keys_of_bits(other, p)[0]
        assert (a == b).any()


def test_shared_query_bits_equal_window_bits():
    rng = np.random.default_rng(4)
    for norm in ("none", "center"):
        p = IndexParams(window=64, filter_len=16, step=2, gram=8, signature=32, bands=16, normalize=norm)
        q = rng.integers(-1000, 1000, 200).cumsum()
        windows = np.lib.stride_tricks.sliding_window_view(q, 64)
        assert (K.query_bits(q, p) == K.window_bits(windows, p)).all()


def test_weighted_sampling_estimates_jaccard():
    a, b = Counter({1: 5, 2: 1, 3: 4}), Counter({1: 3, 3: 4, 4: 2})
    sig = [K.weighted_sampling(np.array(sorted(c)), np.array([c[k] for k in sorted(c)]), 3000, 9) for c in (a, b)]
    true = sum(min(a[k], b[k]) for k in a | b) / sum(max(a[k], b[k]) for k in a | b)
    assert abs((sig[0] == sig[1]).all(axis=1).mean() - true) < 0.05


def test_abandoned_scan_keeps_all_within_the_bound():
    rng = np.random.default_rng(5)
    x, q = rng.integers(-50, 50, 300), rng.integers(-50, 50, 40)
    view = np.lib.stride_tricks.sliding_window_view(x, 40)
    d2 = ((view - q) ** 2).sum(axis=1)
    bound = int(np.sort(d2)[20])
    starts, got = _abandon(view, np.arange(len(view)), q, bound)
    assert set(np.flatnonzero(d2 <= bound)) == set(starts.tolist()) and (d2[starts] == got).all()
