"""Vectorised text kernels shared by the Arrow-backed operators.

Everything works on one flat byte buffer for a slice of rows, so the cost per
word is a handful of numpy passes and no Python object is made per word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 19
_U = np.uint64
_ODD = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1

#: Bytes that separate words: space and 0x09-0x0D.
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
#: A-Z to a-z, every other byte unchanged.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over all 64 output bits."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTE_CODE = mix(np.arange(1, 257, dtype=_U) * _U(_ODD))
_BASE = 0xD6E8FEB86659FD93
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def _power_table(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, grown by doubling and kept."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length()) if n > 1 else 1 << 16
        out = np.empty(size, dtype=_U)
        out[0] = 1
        done, factor = 1, base & _MASK
        while done < size:
            take = min(done, size - done)
            out[done : done + take] = out[:take] * _U(factor)
            done += take
            factor = factor * factor & _MASK
        _powers[base] = have = out
    return have


class Words:
    """Words of a slice of texts: byte spans, owning row and 64-bit hashes."""

    __slots__ = ("data", "starts", "ends", "row", "first", "hashes")

    def __init__(self, data, offsets, hashed: bool = True):
        """data: lower-cased or raw bytes; offsets: n_rows + 1 row bounds into it."""
        self.data = data
        n_rows = len(offsets) - 1
        inside = ~SPACE[data]
        edge = np.empty(len(data) + 1, dtype=bool)
        edge[1:-1] = inside[1:] != inside[:-1] if len(data) else False
        edge[0] = bool(len(data)) and inside[0]
        edge[-1] = bool(len(data)) and inside[-1]
        # a row bound inside a run of word bytes ends one word and starts another
        cuts = offsets[1:-1]
        if len(data) and len(cuts):
            cuts = cuts[(cuts > 0) & (cuts < len(data))]
            cuts = np.unique(cuts[inside[cuts] & inside[cuts - 1]])
        else:
            cuts = cuts[:0]
        at = np.flatnonzero(edge)
        starts, ends = at[0::2], at[1::2]
        if len(cuts):
            starts = np.sort(np.concatenate([starts, cuts]))
            ends = np.sort(np.concatenate([ends, cuts]))
        self.starts, self.ends = starts, ends
        # first[r] .. first[r + 1] are the words of row r
        self.first = np.searchsorted(starts, offsets, side="left")
        self.row = np.repeat(np.arange(n_rows), np.diff(self.first))
        self.hashes = self._hash() if hashed else None

    def _hash(self) -> np.ndarray:
        n = len(self.data)
        if not len(self.starts):
            return np.empty(0, dtype=_U)
        total = np.zeros(n + 1, dtype=_U)
        np.cumsum(_BYTE_CODE[self.data] * _power_table(_BASE, n)[:n], out=total[1:])
        back = _power_table(_INVERSE, n)[self.starts]
        return mix((total[self.ends] - total[self.starts]) * back)


_STEP = [_U(pow(_ODD, k, 1 << 64)) for k in range(16)]


def windows(words: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of every run of k words; a row with 1 to k-1 words gives its whole sequence once."""
    h, first = words.hashes, words.first
    counts = np.diff(first)
    n = len(h)
    if n == 0:
        return np.empty(0, dtype=np.int64), np.empty(0, dtype=_U)
    rows, out = [np.empty(0, dtype=np.int64)], [np.empty(0, dtype=_U)]
    if n >= k:
        run = np.zeros(n - k + 1, dtype=_U)
        for j in range(k):
            run += h[j : n - k + 1 + j] * _STEP[j + 1]
        whole = words.row[: n - k + 1] == words.row[k - 1 :]
        rows.append(words.row[: n - k + 1][whole])
        out.append(mix(run[whole]))
    short = np.flatnonzero((counts > 0) & (counts < k))
    if len(short):
        last = np.zeros(len(short), dtype=_U)
        for j in range(k - 1):
            there = counts[short] > j
            last[there] += h[first[short[there]] + j] * _STEP[j + 1]
        rows.append(short)
        out.append(mix(last ^ (counts[short].astype(_U) * _U(_ODD))))
    return np.concatenate(rows), np.concatenate(out)


#: Shingle identities keep this many bits, so that a row number fits beside them in one sortable word.
ID_BITS = 50
MAX_ROWS = 1 << (64 - ID_BITS)


def sets_by_row(rows: np.ndarray, values: np.ndarray, n_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct ID_BITS-bit values of each row, ascending inside a row; n_rows + 1 bounds.

    One sort of (row, value) packed in a word; two of 500 shingles of a pair
    are taken for one with a chance under 1e-9.
    """
    packed = (rows.astype(_U) << _U(ID_BITS)) | (values >> _U(64 - ID_BITS))
    packed.sort()
    if len(packed):
        packed = packed[np.concatenate([[True], packed[1:] != packed[:-1]])]
    bounds = np.searchsorted(packed, np.arange(n_rows + 1, dtype=_U) << _U(ID_BITS)) if n_rows < MAX_ROWS else np.append(np.searchsorted(packed, np.arange(n_rows, dtype=_U) << _U(ID_BITS)), len(packed))
    return packed & _U((1 << ID_BITS) - 1), bounds


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column, nulls as empty texts."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.fill_null("") if column.null_count else column
    if pa.types.is_large_string(column.type):
        kind = np.int64
    else:
        column, kind = column.cast(pa.string()), np.int32
    _, off, raw = column.buffers()
    offsets = np.frombuffer(off, dtype=kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(raw, dtype=np.uint8) if raw is not None and raw.size else np.empty(0, dtype=np.uint8)
    return data[offsets[0] : offsets[-1]] if len(offsets) else data, offsets - offsets[0]


def slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(from row, to row, bytes, offsets) of runs of rows of about limit bytes; a longer row comes alone."""
    if not len(column):
        return
    data, offsets = buffers(column)
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1
        hi = min(max(hi, lo + 1), n, lo + MAX_ROWS)
        yield lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def signed(x: np.ndarray) -> np.ndarray:
    return x.astype(_U, copy=False).view(np.int64)


class Numbers:
    """Numbers 0, 1, ... of 64-bit hashes in order of arrival: open addressing, looked up in bulk."""

    def __init__(self, most: int):
        """most: hashes that may be held; the caller starts a new table before it is passed."""
        self.mask = _U((1 << max(4, int(2 * most).bit_length())) - 1)
        self.table = np.full(int(self.mask) + 1, -1, dtype=np.int32)
        self.keys, self.count = np.zeros(1024, dtype=_U), 0

    def find(self, h: np.ndarray) -> np.ndarray:
        """Number of each hash, -1 if it is not held."""
        place = h & self.mask
        out = self.table[place]
        wrong = np.flatnonzero((out >= 0) & (self.keys[out] != h))
        while len(wrong):
            place[wrong] = (place[wrong] + _U(1)) & self.mask
            out[wrong] = self.table[place[wrong]]
            wrong = wrong[(out[wrong] >= 0) & (self.keys[out[wrong]] != h[wrong])]
        return out

    def add(self, new: np.ndarray) -> None:
        """Number distinct hashes that are not held."""
        first, self.count = self.count, self.count + len(new)
        if self.count > len(self.keys):
            self.keys = np.concatenate([self.keys, np.zeros(max(self.count, 2 * len(self.keys)) - len(self.keys), dtype=_U)])
        self.keys[first : self.count] = new
        own = np.arange(first, self.count, dtype=np.int32)
        place = new & self.mask
        while len(own):
            free = self.table[place] < 0
            self.table[place[free]] = own[free]
            # of several that met in a place the last one stays
            left = self.table[place] != own
            own, place = own[left], (place[left] + _U(1)) & self.mask
