"""Projections, filters and predicates that the methods are put together from."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxrank.model import Query


def project(df: DataFrame, columns: dict[str, str | Column], casts: dict[str, str] | None = None) -> DataFrame:
    """Columns under new names, cast where ``casts`` says so; nothing else is read."""
    casts = casts or {}
    cols = {n: F.col(c) if isinstance(c, str) else c for n, c in columns.items()}
    return df.select(*[(c.cast(casts[n]) if n in casts else c).alias(n) for n, c in cols.items()])


def any_of(conditions: list[Column]) -> Column:
    return reduce(lambda a, b: a | b, conditions, F.lit(False))


def contexts_to_column(contexts: list[dict[str, str]]) -> Column:
    """Whether a row satisfies one of a representative's contexts, each a conjunction of equalities."""
    each = [reduce(lambda a, b: a & b, [F.col(k) == v for k, v in c.items()], F.lit(True)) for c in contexts]
    return F.coalesce(any_of(each), F.lit(False))


def nulls_filter(df: DataFrame, have: list[str] = (), lack: list[str] = ()) -> DataFrame:
    """Rows with values in all columns of ``have`` and none in those of ``lack``."""
    return df.where(reduce(lambda a, b: a & b, [F.col(c).isNotNull() for c in have] + [F.col(c).isNull() for c in lack], F.lit(True)))


def like_filter(df: DataFrame, column: str, pattern: str, kind: str = "like") -> DataFrame:
    a = F.col(column)
    return df.where({"like": a.like, "rlike": a.rlike, "contains": a.contains, "startswith": a.startswith}[kind](pattern))


def case_when(cases: list[tuple[Column, object]], default: object = None) -> Column:
    """The value of the first case that holds."""
    out = F.lit(default)
    for condition, value in reversed(cases):
        out = F.when(condition, value).otherwise(out)
    return out


def condition_mask(query: Query) -> Column:
    """One bit for each condition that a row satisfies, the first condition's lowest."""
    bits = [F.when(c.column(), F.lit(1 << i)).otherwise(F.lit(0)) for i, c in enumerate(query.conditions)]
    return reduce(lambda a, b: a + b, bits, F.lit(0))


def dedup(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.dropDuplicates(keys)


def explode_items(df: DataFrame, column: str, name: str = "item", place: str | None = None) -> DataFrame:
    """One row for each element, with its place where asked for; rows without elements go."""
    rest = [c for c in df.columns if c != column]
    return df.select(*rest, F.posexplode(column).alias(place, name) if place else F.explode(column).alias(name))


def sample(df: DataFrame, share: float, key: str, seed: int = 0) -> DataFrame:
    """Rows whose key hashes into a share of the range: the same rows on every run and in every partitioning."""
    return df.where(F.pmod(F.xxhash64(F.lit(seed), F.col(key).cast("string")), F.lit(1 << 20)) < int(share * (1 << 20)))


def run_sql(spark: SparkSession, text: str, frames: dict[str, DataFrame], **args) -> DataFrame:
    """A query text over named frames with named parameters, which are passed as values and never as text."""
    return spark.sql(text, args=args, **frames)
