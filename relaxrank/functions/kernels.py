"""Column expressions of the measures; all stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Rank distance over which the value of an answer halves.
HALF_LIFE_STEPS = 9.0


def gaussian(v: Column, q: Column | float, h: float) -> Column:
    """Unscaled Gaussian kernel; a bandwidth of zero leaves equality."""
    if not h:
        return (v == q).cast("double")
    d = (v - q) / F.lit(h)
    return F.exp(F.lit(-0.5) * d * d)


def nsim(v: Column, q: Column | float, h: float) -> Column:
    """Similarity of two numbers, one at equality and one half a bandwidth apart."""
    if not h:
        return (v == q).cast("double")
    d = (v - q) / F.lit(h)
    return F.lit(1.0) / (F.lit(1.0) + d * d)


def nsim_range(v: Column, lo: float | None, hi: float | None, h: float) -> Column:
    """Similarity to the nearest end of an interval, one inside it; null stays null."""
    gaps = ([F.lit(lo) - v] if lo is not None else []) + ([v - F.lit(hi)] if hi is not None else [])
    gap = F.greatest(F.lit(0.0), *(g.cast("double") for g in gaps))
    return F.when(v.isNotNull(), nsim(gap, F.lit(0.0), h))


def relative_similarity(v: Column, q: float) -> Column:
    """One less the relative difference, at least zero; equality where the wanted value is zero."""
    if q == 0:
        return (v == 0).cast("double")
    return F.greatest(F.lit(0.0), 1 - F.abs(F.lit(q) - v) / abs(q))


def half_life_gain(relevant: Column, rank: Column) -> Column:
    """Worth of an answer at a rank that counts from one."""
    return relevant / F.pow(F.lit(2.0), (rank - 1) / F.lit(HALF_LIFE_STEPS))


def cosine(a: Column, b: Column) -> Column:
    def dot(x, y):
        pairs = F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double"))
        return F.aggregate(pairs, F.lit(0.0), lambda s, p: s + p)

    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def euclidean(a: Column, b: Column) -> Column:
    pairs = F.zip_with(a, b, lambda p, q: (p - q).cast("double"))
    return F.sqrt(F.aggregate(pairs, F.lit(0.0), lambda s, d: s + d * d))
