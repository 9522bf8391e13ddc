"""Statistics of a relation: every one is a map-side combinable aggregate over pruned columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def av_pairs(df: DataFrame, attrs: list[str], keep: list[str] = ()) -> DataFrame:
    """One row per non-null attribute value of each row, as ``attr`` and ``value`` strings."""
    pairs = F.array(*(F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs))
    return df.select(*keep, F.explode(pairs).alias("av")).select(*keep, "av.*").where(F.col("value").isNotNull())


def value_frequencies(df: DataFrame, attrs: list[str]) -> DataFrame:
    return av_pairs(df, attrs).groupBy("attr", "value").agg(F.count("*").alias("cnt"))


def idf_table(df: DataFrame, attr: str) -> DataFrame:
    """Weight of every value of a categorical attribute; rows with null count towards the size of the relation."""
    n = df.count()
    return df.groupBy(F.col(attr).alias("value")).agg(F.count("*").alias("cnt")).where("value IS NOT NULL").select(
        "value", "cnt", F.log(F.lit(float(n)) / F.col("cnt")).alias("idf")
    )


def bandwidths(df: DataFrame, attrs: list[str]) -> dict[str, tuple[int, float]]:
    """Count of non-null values and kernel bandwidth of each numeric attribute, by one scan."""
    if not attrs:
        return {}
    aggs = [f(a).alias(f"{p}_{a}") for a in attrs for p, f in (("n", F.count), ("s", F.stddev_pop))]
    row = df.agg(*aggs).first()
    out = {}
    for a in attrs:
        n, s = row[f"n_{a}"], row[f"s_{a}"] or 0.0
        out[a] = (n, 1.06 * s * n**-0.2 if n else 0.0)
    return out


def bandwidth_frame(df: DataFrame, attr: str) -> DataFrame:
    n, s = F.count(attr), F.stddev_pop(attr)
    return df.agg(n.alias("n"), s.alias("sigma"), (F.lit(1.06) * s * F.pow(n.cast("double"), F.lit(-0.2))).alias("h"))


def equi_depth_cuts(df: DataFrame, attr: str, bins: int, accuracy: int = 10000) -> list[float]:
    """Inner bounds of bins of about equal counts."""
    marks = [i / bins for i in range(1, bins)]
    return list(df.agg(F.percentile_approx(attr, marks, accuracy).alias("cuts")).first()["cuts"] or [])


def equi_width_cuts(df: DataFrame, attr: str, bins: int) -> list[float]:
    """Inner bounds of bins of equal width between the least and the greatest value."""
    lo, hi = df.agg(F.min(attr).cast("double"), F.max(attr).cast("double")).first()
    return [] if lo is None else [lo + (hi - lo) * i / bins for i in range(1, bins)]


def binned(attr: str, cuts: list[float]) -> Column:
    """Number of the bin of a value, from 0; a bin holds its lower bound. Bounds may be equi-width, equi-depth or given."""
    return F.when(F.col(attr).isNotNull(), sum((F.when(F.col(attr) >= c, 1).otherwise(0) for c in cuts), F.lit(0)))


def av_select(df: DataFrame, attr: str, value) -> DataFrame:
    """The answer set of one attribute value."""
    return df.where(F.col(attr) == value)
