"""numpy kernel of the signature: windows -> bits -> grams -> bins -> (table, bucket) keys, in bulk."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from ..params import IndexParams

_U = np.uint64


def all_signs(x: np.ndarray, p: IndexParams, total: np.ndarray | None = None) -> np.ndarray:
    """Products of the filter at every place of a long array (int64, exact)."""
    return np.lib.stride_tricks.sliding_window_view(x, p.filter_len) @ np.array(p.filter, dtype=np.int64)


def window_bits(windows: np.ndarray, p: IndexParams) -> np.ndarray:
    """(windows x bits) signs of k windows."""
    if p.n_bits == 0 or not len(windows):
        return np.zeros((len(windows), p.n_bits), dtype=np.uint8)
    views = np.lib.stride_tricks.sliding_window_view(windows, p.filter_len, axis=1)[:, :: p.step][:, : p.n_bits]
    dots = views @ np.array(p.filter, dtype=windows.dtype)
    if p.normalize == "none":
        return (dots >= 0).astype(np.uint8)
    return (dots * float(p.window) >= windows.sum(axis=1, dtype=np.float64)[:, None] * sum(p.filter)).astype(np.uint8)


def query_bits(q: np.ndarray, p: IndexParams) -> np.ndarray:
    """Bits of every one-step window of a query: each product is computed once and shared by all windows."""
    count = len(q) - p.window + 1
    if count <= 0:
        return np.zeros((0, p.n_bits), dtype=np.uint8)
    dots = all_signs(q, p)
    at = np.arange(count)[:, None] + np.arange(p.n_bits)[None, :] * p.step
    if p.normalize == "none":
        return (dots >= 0).astype(np.uint8)[at]
    sums = np.concatenate([[0], np.cumsum(q)])
    totals = (sums[p.window :] - sums[: count])[:count].astype(np.float64)
    return (dots[at] * float(p.window) >= totals[:, None] * sum(p.filter)).astype(np.uint8)


def gram_codes(bits: np.ndarray, p: IndexParams) -> np.ndarray:
    codes = np.zeros((len(bits), p.n_grams), dtype=np.int64)
    for t in range(p.gram):
        codes = codes * 2 + bits[:, t : t + p.n_grams]
    return codes


def single_pass(codes: np.ndarray, p: IndexParams) -> tuple[np.ndarray, np.ndarray]:
    """(signature entries, bin loads): one pass over the grams of each window."""
    bins = np.minimum(codes // p.bin_width, p.signature - 1)
    k = len(codes)
    loads = np.bincount((np.arange(k)[:, None] * p.signature + bins).ravel(), minlength=k * p.signature).reshape(k, p.signature)
    widths = np.full(p.signature, p.bin_width, dtype=np.int64)
    widths[-1] = p.bin_positions(p.signature - 1)
    if p.bin_hash == "polynomial":
        added = np.array(p.powers, dtype=np.float64)[codes - bins * p.bin_width]
        entries = np.bincount((np.arange(k)[:, None] * p.signature + bins).ravel(), weights=added.ravel(), minlength=k * p.signature)
        return entries.astype(np.int64).reshape(k, p.signature) % p.z, loads
    if p.bin_hash == "xxhash64":
        return _hashed_bins(codes, bins, p), loads
    return (p.a * loads + p.f * widths) % p.z, loads


def _hashed_bins(codes: np.ndarray, bins: np.ndarray, p: IndexParams) -> np.ndarray:
    """Spark's xxhash64 of each bin's sorted grams: every gram's hash seeds the next one."""
    import struct

    import xxhash

    out = np.empty((len(codes), p.signature), dtype=np.int64)
    for i in range(len(codes)):
        seeds = [42] * p.signature
        for c, b in sorted(zip(codes[i].tolist(), bins[i].tolist(), strict=True)):
            seeds[b] = xxhash.xxh64_intdigest(struct.pack("<i", c), seed=seeds[b])
        out[i] = [((s - (1 << 64) if s >> 63 else s) % p.z) for s in seeds]
    return out


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _uniform(seed: int, draw: np.ndarray, gram: np.ndarray, salt: int) -> np.ndarray:
    key = _mix(draw.astype(_U) * _U(0x9E3779B97F4A7C15) + gram.astype(_U) * _U(0xC2B2AE3D27D4EB4F) + _U(seed * 1000003 + salt))
    return (key >> _U(11)).astype(np.float64) / float(1 << 53) + 2.0**-54


def weighted_sampling(grams: np.ndarray, weights: np.ndarray, size: int, seed: int) -> np.ndarray:
    """(size x 2) of (gram, level): consistent weighted samples of one weighted set."""
    score, level = _draws(grams, weights, np.arange(size)[:, None], seed)
    best = score.argmin(axis=1)
    rows = np.arange(size)
    return np.stack([grams[best], level[rows, best].astype(np.int64)], axis=1)


def sampling_signature(codes: np.ndarray, p: IndexParams) -> np.ndarray:
    """Signature of each window by repeated weighted sampling; entries hashed to integers below z.

    A gram's draws depend on the gram and its weight alone, so they are made once for each pair that a block of windows holds.
    """
    out = np.empty((len(codes), p.signature), dtype=np.int64)
    for lo in range(0, len(codes), 2048):
        row = np.sort(codes[lo : lo + 2048], axis=1)
        edge = np.ones((len(row), row.shape[1] + 1), dtype=bool)
        edge[:, 1:-1] = row[:, 1:] != row[:, :-1]
        first, last = edge[:, :-1].ravel(), edge[:, 1:].ravel()
        weight = np.flatnonzero(last) - np.flatnonzero(first) + 1
        owner, grams = np.flatnonzero(first) // row.shape[1], row.ravel()[first]
        pairs, at = np.unique(grams * (row.shape[1] + 1) + weight, return_inverse=True)
        score, key = _sampled(pairs // (row.shape[1] + 1), pairs % (row.shape[1] + 1), p)
        place = np.arange(len(owner)) - np.flatnonzero(np.diff(owner, prepend=-1))[owner]
        best, least = np.zeros((len(row), p.signature), dtype=np.int64), np.full((len(row), p.signature), np.inf)
        # the first of equal scores stays, grams ascending
        for i in range(int(place.max(initial=-1)) + 1):
            here = np.flatnonzero(place == i)
            mine, new = owner[here], score[at[here]]
            held = least[mine]
            better = new < held
            least[mine] = np.where(better, new, held)
            best[mine] = np.where(better, at[here][:, None], best[mine])
        out[lo : lo + len(row)] = key[best, np.arange(p.signature)[None, :]]
    return out


def _sampled(grams: np.ndarray, weights: np.ndarray, p: IndexParams) -> tuple[np.ndarray, np.ndarray]:
    """(score, hash of gram and level) of each pair and draw."""
    score, level = _draws(grams, weights, np.arange(p.signature)[:, None], p.seed)
    key = _mix(grams.astype(_U)[None, :] * _U(0x9E3779B97F4A7C15) + level.astype(np.int64).astype(_U))
    return np.ascontiguousarray(score.T), np.ascontiguousarray((key % _U(p.z)).astype(np.int64).T)


def _draws(grams: np.ndarray, weights: np.ndarray, draw: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    u = [_uniform(seed, draw, grams[None, :], k) for k in range(5)]
    rate, cost, shift = -np.log(u[0] * u[1]), -np.log(u[2] * u[3]), u[4]
    level = np.floor(np.log(weights)[None, :] / rate + shift)
    return np.log(cost) - rate * (level - shift) - rate, level


def keys_of_bits(bits: np.ndarray, p: IndexParams) -> tuple[np.ndarray, np.ndarray]:
    """(bucket per window and table, whether it is used)."""
    codes = gram_codes(bits, p)
    if p.hash == "sampling":
        signature = sampling_signature(codes, p)
        used = np.ones((len(bits), p.bands), dtype=bool)
    else:
        signature, loads = single_pass(codes, p)
        used = loads.reshape(len(bits), p.bands, p.rows).any(axis=2) if p.skip_empty else np.ones((len(bits), p.bands), dtype=bool)
    return signature.reshape(len(bits), p.bands, p.rows).sum(axis=2) % p.prime, used


def signature_udf(p: IndexParams):
    """Scalar Arrow function: values of one window -> its signature."""
    from pyspark.sql.functions import arrow_udf

    @arrow_udf("array<long>")
    def sign(vals: pa.Array) -> pa.Array:
        x = vals.values.to_numpy(zero_copy_only=False).reshape(len(vals), p.window) if len(vals) else np.empty((0, p.window), dtype=np.int64)
        codes = gram_codes(window_bits(x, p), p)
        entries = sampling_signature(codes, p) if p.hash == "sampling" else single_pass(codes, p)[0]
        return pa.array(list(entries), pa.list_(pa.int64()))

    return sign
