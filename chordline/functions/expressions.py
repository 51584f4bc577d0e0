"""Column forms of the methods: interpretable, exact on integers, usable from SQL.

The Arrow kernel in kernel.py computes the same values in bulk.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..params import IndexParams


def hold(df: DataFrame, name: str, value: Column) -> DataFrame:
    """df with a column computed once; a plain projection would be inlined again wherever a lambda uses it."""
    return df.select("*", F.explode(F.array(value)).alias(name))


def ed2_expr(a: Column, b: Column) -> Column:
    """Squared Euclidean distance of two arrays of one length."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0).cast("long"), lambda s, d: s + d.cast("long"))


def ed_expr(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y).cast("double") * (x - y)), F.lit(0.0), lambda s, d: s + d))


def hamming_expr(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x.eqNullSafe(y), 0).otherwise(1)), F.lit(0), lambda s, d: s + d)


def signature_similarity_expr(a: Column, b: Column) -> Column:
    """Share of equal entries of two signatures: an estimate of weighted Jaccard for sampling signatures."""
    return (F.size(a) - hamming_expr(a, b)) / F.size(a)


def jaccard_map_expr(a: Column, b: Column) -> Column:
    """Weighted Jaccard of two gram -> weight maps; 0 for two empty ones."""
    both = F.map_values(F.map_zip_with(a, b, lambda _, x, y: F.struct(F.least(F.coalesce(x, F.lit(0)), F.coalesce(y, F.lit(0))).alias("lo"), F.greatest(F.coalesce(x, F.lit(0)), F.coalesce(y, F.lit(0))).alias("hi"))))
    lo = F.aggregate(both, F.lit(0).cast("long"), lambda s, p: s + p["lo"])
    hi = F.aggregate(both, F.lit(0).cast("long"), lambda s, p: s + p["hi"])
    return F.when(hi > 0, lo / hi).otherwise(0.0)


def sketch_expr(vals: Column, p: IndexParams) -> Column:
    """Signs of the sliding projections of a window; a zero product gives 1."""
    weights = F.array(*[F.lit(x).cast("long") for x in p.filter])
    dot = lambda z: F.aggregate(F.zip_with(F.slice(vals, z * p.step + 1, p.filter_len), weights, lambda x, y: x * y), F.lit(0).cast("long"), lambda s, d: s + d.cast("long"))
    if p.normalize == "none":
        bit = lambda z: F.when(dot(z) >= 0, 1).otherwise(0)
    else:
        # centring moves every product by mean * sum(filter); scaling by a deviation keeps the sign
        total = F.aggregate(vals, F.lit(0).cast("long"), lambda s, x: s + x.cast("long"))
        bit = lambda z: F.when(dot(z).cast("double") * p.window >= total.cast("double") * sum(p.filter), 1).otherwise(0)
    return F.transform(F.sequence(F.lit(0), F.lit(p.n_bits - 1)), bit)


def gram_codes_expr(bits: Column, p: IndexParams) -> Column:
    """Codes of all runs of gram bits, most significant bit first."""
    code = lambda j: F.aggregate(F.slice(bits, j + 1, p.gram), F.lit(0), lambda s, x: s * 2 + x)
    return F.transform(F.sequence(F.lit(0), F.lit(p.n_grams - 1)), code)


def gram_text_expr(code: Column, gram: int) -> Column:
    return F.lpad(F.bin(code.cast("long")), gram, "0")


def gram_code_expr(text: Column) -> Column:
    """Inverse of gram_text_expr."""
    return F.conv(text, 2, 10).cast("int")


def densify_expr(codes: Column, p: IndexParams) -> Column:
    """Weights of all 2^gram codes in order; for small grams."""
    return F.transform(F.sequence(F.lit(0), F.lit((1 << p.gram) - 1)), lambda i: F.size(F.filter(codes, lambda c: c == i)))


def _bin_of(code: Column, p: IndexParams) -> Column:
    return F.least(F.floor(code / p.bin_width), F.lit(p.signature - 1))


def bin_loads_expr(codes: Column, p: IndexParams) -> Column:
    """Total weight of each bin."""
    return F.transform(F.sequence(F.lit(0), F.lit(p.signature - 1)), lambda b: F.size(F.filter(codes, lambda c: _bin_of(c, p) == b)))


def sparse_signature_expr(loads: Column, p: IndexParams) -> Column:
    """Signature entries in closed form from the bins' total weights."""
    last = p.bin_positions(p.signature - 1)
    width = lambda i: F.when(i == p.signature - 1, F.lit(last)).otherwise(F.lit(p.bin_width))
    return F.transform(loads, lambda w, i: (F.lit(p.a).cast("long") * w + F.lit(p.f).cast("long") * width(i)) % F.lit(p.z).cast("long"))


def signature_expr(codes: Column, loads: Column, p: IndexParams) -> Column:
    """Signature entries under any bin hash: linear in the load, or sensitive to which grams a bin holds."""
    if p.bin_hash == "linear":
        return sparse_signature_expr(loads, p)
    own = lambda b: F.filter(codes, lambda c: _bin_of(c, p) == b)
    if p.bin_hash == "xxhash64":
        entry = lambda b: F.pmod(F.xxhash64(F.array_sort(own(b))), F.lit(p.z).cast("long"))
    else:
        powers = F.array(*[F.lit(x).cast("long") for x in p.powers])
        entry = lambda b: F.aggregate(own(b), F.lit(0).cast("long"), lambda s, c: s + F.element_at(powers, (c - b * p.bin_width + 1).cast("int"))) % F.lit(p.z).cast("long")
    return F.transform(F.sequence(F.lit(0), F.lit(p.signature - 1)), entry)


def fold_double_expr(dense: Column, size: int, a: float, f: float, p: float, z: float) -> Column:
    """The fold with real coefficients, over dense weights cut into size bins."""
    width = F.floor(F.size(dense) / size).cast("int")
    part = lambda b: F.slice(dense, b * width + 1, F.when(b == size - 1, F.size(dense) - b * width).otherwise(width))
    entry = lambda b: F.aggregate(part(b), F.lit(0.0), lambda s, w: (s + F.lit(a) * w + F.lit(f)) % F.lit(p) % F.lit(z))
    return F.transform(F.sequence(F.lit(0), F.lit(size - 1)), entry)


def fold_signature_expr(dense: Column, p: IndexParams) -> Column:
    """Signature entries by the position-by-position fold over the dense weights."""

    def entry(b: Column) -> Column:
        size = F.when(b == p.signature - 1, F.lit(p.bin_positions(p.signature - 1))).otherwise(F.lit(p.bin_width))
        part = F.slice(dense, (b * p.bin_width + 1).cast("int"), size)
        return F.aggregate(part, F.lit(0).cast("long"), lambda s, w: (s + F.lit(p.a).cast("long") * w + F.lit(p.f).cast("long")) % F.lit(p.p).cast("long") % F.lit(p.z).cast("long"))

    return F.transform(F.sequence(F.lit(0), F.lit(p.signature - 1)), entry)


def band_keys_expr(loads: Column, signature: Column, p: IndexParams) -> Column:
    """array<struct<table_id, bucket, full>> of the bands; without all-empty bands if the parameters say so."""
    sums = F.transform(
        F.sequence(F.lit(0), F.lit(p.bands - 1)),
        lambda j: F.struct(
            j.cast("int").alias("table_id"),
            (F.aggregate(F.slice(signature, j * p.rows + 1, p.rows), F.lit(0).cast("long"), lambda s, x: s + x) % F.lit(p.prime).cast("long")).alias("bucket"),
            F.exists(F.slice(loads, j * p.rows + 1, p.rows), lambda x: x > 0).alias("full"),
        ),
    )
    return F.filter(sums, lambda s: s["full"]) if p.skip_empty else sums
