"""Joins that need more than an equality of keys, each kept to equi-joins and windows that Spark can split."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def band(left: DataFrame, right: DataFrame, key: str, value: str, width: float) -> DataFrame:
    """Pairs (aliases ``l`` and ``r``) of one key whose values differ by at most ``width``.

    Values are cut into cells of that width and the right side goes into three of them, so only neighbours meet.
    """
    cell = F.floor(F.col(value) / width)
    near = left.withColumn("__cell", cell).alias("l")
    far = right.withColumn("__cell", F.explode(F.array(cell - 1, cell, cell + 1))).alias("r")
    meets = (F.col(f"l.{key}") == F.col(f"r.{key}")) & (F.col("l.__cell") == F.col("r.__cell"))
    return near.join(far, meets & (F.abs(F.col(f"l.{value}") - F.col(f"r.{value}")) <= width))


def latest_before(df: DataFrame, key: str, order: list[str], kind: str, of: str, what: str, give: str) -> DataFrame:
    """Rows of kind ``of`` with ``latest``: column ``give`` of the last earlier row of kind ``what`` under the same key."""
    before = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    latest = F.last(F.when(F.col(kind) == what, F.col(give)), ignorenulls=True).over(before)
    return df.where(F.col(kind).isin(of, what)).withColumn("latest", latest).where(F.col(kind) == of)


def salted(left: DataFrame, right: DataFrame, key: str, salts: int, how: str = "inner") -> DataFrame:
    """Inner or left join on ``key`` with each key of the left side dealt to ``salts`` tasks; the right side is repeated."""
    if how not in ("inner", "left"):
        raise ValueError("the repeated side can't be the one that is kept whole")
    # by content, so that a task run again deals its rows alike
    spread: Column = F.pmod(F.xxhash64(*[F.col(f"`{c}`") for c in left.columns]), F.lit(salts)).cast("int")
    every = F.array(*[F.lit(i) for i in range(salts)])
    return left.withColumn("__salt", spread).join(right.withColumn("__salt", F.explode(every)), [key, "__salt"], how).drop("__salt")
