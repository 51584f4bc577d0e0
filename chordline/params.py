"""Index parameters and the choices that follow from them."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass
from functools import cached_property

import numpy as np


def max_window(min_query: int) -> int:
    """Longest data window that any query of min_query points is sure to contain whole and aligned."""
    return (min_query + 1) // 2


def band_threshold(bands: int, rows: int) -> float:
    """Similarity at which a pair is about as likely to meet in some band as not."""
    return (1.0 / bands) ** (1.0 / rows)


def choose_bands(length: int, similarity: float) -> tuple[int, int]:
    """(bands, rows) with bands * rows = length whose threshold is nearest to similarity."""
    pairs = [(length // r, r) for r in range(1, length + 1) if length % r == 0]
    return min(pairs, key=lambda p: (abs(band_threshold(*p) - similarity), p[1]))


def collision_probability(similarity: float, bands: int, rows: int) -> float:
    return 1 - (1 - similarity**rows) ** bands


@dataclass(frozen=True)
class IndexParams:
    """window, filter, step, gram and signature settings of one index; checked on creation."""

    window: int = 1000
    filter_len: int = 60
    step: int = 5
    gram: int = 15
    signature: int = 256
    bands: int = 32
    prime: int = 503
    a: int = 48271
    f: int = 12345
    p: int = 2147483647
    z: int = 1000003
    seed: int = 42
    normalize: str = "none"
    skip_empty: bool = True
    sketch_tail: bool = False
    hash: str = "single_pass"
    bin_hash: str = "linear"

    def __post_init__(self):
        if min(self.window, self.filter_len, self.step, self.gram, self.signature, self.bands) < 1:
            raise ValueError("lengths and counts must be positive")
        if self.gram > 30:
            raise ValueError("a gram of over 30 bits does not fit an INT code")
        if self.n_bits < self.gram:
            raise ValueError(f"a sketch of {self.n_bits} bits has no gram of {self.gram}")
        if self.signature % self.bands:
            raise ValueError("bands must divide the signature")
        if self.signature > 1 << self.gram:
            raise ValueError("more signature entries than grams")
        if self.normalize not in ("none", "center", "znorm"):
            raise ValueError("normalize: none, center or znorm")
        if self.hash not in ("single_pass", "sampling"):
            raise ValueError("hash: single_pass or sampling")
        if self.bin_hash not in ("linear", "polynomial", "xxhash64"):
            raise ValueError("bin_hash: linear, polynomial or xxhash64")
        if self.p <= self.z + self.a * self.n_grams + self.f:
            raise ValueError("p must exceed z + a * grams + f, else the closed form of the fold does not hold")

    @property
    def rows(self) -> int:
        return self.signature // self.bands

    @property
    def n_bits(self) -> int:
        return max(0, (self.window - self.filter_len) // self.step + bool(self.sketch_tail))

    @property
    def n_grams(self) -> int:
        return self.n_bits - self.gram + 1

    @property
    def bin_width(self) -> int:
        return (1 << self.gram) // self.signature

    @cached_property
    def filter(self) -> tuple[int, ...]:
        """Normal draws as integers (scale 1024): exact in every engine."""
        draws = np.random.Generator(np.random.Philox(self.seed)).standard_normal(self.filter_len)
        return tuple(int(x) for x in np.rint(draws * 1024))

    @cached_property
    def powers(self) -> tuple[int, ...]:
        """What one gram adds to its bin by its place there, under the polynomial bin hash."""
        return tuple(pow(self.a, i + 1, self.z) for i in range(self.bin_positions(self.signature - 1)))

    def bin_positions(self, b: int) -> int:
        return (1 << self.gram) - b * self.bin_width if b == self.signature - 1 else self.bin_width

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_json(text: str) -> IndexParams:
        return IndexParams(**json.loads(text))


def lossless_params(gram: int, window: int, filter_len: int, step: int, **more) -> IndexParams:
    """Setting in which two sketches that differ in one bit always share a bucket."""
    n = 2 * gram + 1
    return IndexParams(window=window, filter_len=filter_len, step=step, gram=gram, signature=n, bands=n, skip_empty=False, **more)


# Parameter sets of the experiments.
WALK_PARAMS = IndexParams()
LETTER_PARAMS = IndexParams(filter_len=50, step=3)
WINDOW_STUDY = tuple(IndexParams(window=w, filter_len=40, step=2) for w in (125, 250, 500))
SMALL = IndexParams(window=64, filter_len=16, step=2, gram=8, signature=32, bands=16)
TINY = IndexParams(window=16, filter_len=4, step=2, gram=3, signature=4, bands=2, prime=7)
#: Wide bands over order-sensitive bins of centred windows: buckets that single out a few per cent of all places.
SELECTIVE = IndexParams(window=64, filter_len=16, step=2, gram=8, signature=32, bands=2, prime=100003, normalize="center", bin_hash="polynomial")
SHORT = IndexParams(window=16, filter_len=8, step=1, gram=4, signature=8, bands=4, prime=101)
