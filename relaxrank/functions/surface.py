"""The measures as SQL functions, and Python functions beside them where a check wants a second way."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Name, parameters, result and body of each function; the bodies are inlined and compiled with the query.
SQL_FUNCTIONS = [
    ("idf", "n DOUBLE, f DOUBLE", "DOUBLE", "ln(n / greatest(f, 1.0D))"),
    ("nsim", "v DOUBLE, q DOUBLE, h DOUBLE", "DOUBLE", "CASE WHEN h = 0 THEN IF(v = q, 1.0D, 0.0D) ELSE 1 / (1 + pow((v - q) / h, 2)) END"),
    ("relax_lo", "q DOUBLE, h DOUBLE, psi DOUBLE", "DOUBLE", "q - h * sqrt((1 - psi) / psi)"),
    ("relax_hi", "q DOUBLE, h DOUBLE, psi DOUBLE", "DOUBLE", "q + h * sqrt((1 - psi) / psi)"),
    ("half_life_gain", "place INT, relevant INT", "DOUBLE", "relevant / pow(2.0D, (place - 1) / 9.0D)"),
    ("set_jaccard", "a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "try_divide(size(array_intersect(a, b)), size(array_union(a, b)))"),
    ("bag_jaccard", "a MAP<STRING, BIGINT>, b MAP<STRING, BIGINT>", "DOUBLE",
     "aggregate(map_values(map_zip_with(a, b, (k, x, y) -> CAST(least(coalesce(x, 0L), coalesce(y, 0L)) AS DOUBLE))), 0.0D, (s, x) -> s + x)"
     " / aggregate(map_values(map_zip_with(a, b, (k, x, y) -> CAST(greatest(coalesce(x, 0L), coalesce(y, 0L)) AS DOUBLE))), 0.0D, (s, x) -> s + x)"),
    ("cosine", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE",
     "aggregate(zip_with(a, b, (x, y) -> x * y), 0.0D, (s, x) -> s + x)"
     " / sqrt(aggregate(a, 0.0D, (s, x) -> s + x * x) * aggregate(b, 0.0D, (s, x) -> s + x * x))"),
]


def register(spark: SparkSession) -> list[str]:
    """Make all SQL functions known to the session."""
    for name, parameters, result, body in SQL_FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {result} RETURN {body}")
    return [f[0] for f in SQL_FUNCTIONS]


def cosine_pd():
    """Scalar pandas UDF: cosine of two vectors."""

    @F.pandas_udf("double")
    def of(a: pd.Series, b: pd.Series) -> pd.Series:
        x, y = np.stack(a.to_numpy()).astype(float), np.stack(b.to_numpy()).astype(float)
        return pd.Series((x * y).sum(axis=1) / np.sqrt((x * x).sum(axis=1) * (y * y).sum(axis=1)))

    return of


def kernel_mass(q: float, h: float):
    """Grouped pandas UDF: kernel mass at ``q`` of a group's values."""

    @F.pandas_udf("double")
    def of(v: pd.Series) -> float:
        d = (v.dropna().to_numpy(float) - q) / h
        return float(np.exp(-0.5 * d * d).sum())

    return of


_STATED = re.compile(r"\s*(\w+)=([^>]+?)\s*>\s*\1=([^,]+?)\s*,\s*([\d.]+)\s*\|\s*(.+?)\s*$")


@F.udtf(returnType="context_id string, attr string, winner string, loser string, degree double")
class ParsePreferences:
    """Table function: the preferences that a text states, one a line; lines that state none give no row."""

    def eval(self, text: str) -> Iterator[tuple]:
        for line in (text or "").splitlines():
            m = _STATED.match(line)
            if m:
                yield "&".join(sorted(p.strip() for p in m[5].split("&"))), m[1], m[2], m[3], float(m[4])


@F.udtf(returnType="attr string, weight double, psi double, low double, high double")
class RelaxedConditions:
    """Table function: sub-threshold and interval of each numeric condition ``attr weight value h``, separated by ``;``."""

    def eval(self, conditions: str, threshold: float) -> Iterator[tuple]:
        from relaxrank.operators.relax import half_width, sub_thresholds

        parsed = [c.split() for c in conditions.split(";") if c.strip()]
        psi = sub_thresholds([float(w) for _, w, _, _ in parsed], float(threshold))
        for (attr, w, q, h), p in zip(parsed, psi):
            width = half_width(float(h), p)
            yield attr, float(w), p, float(q) - width, float(q) + width


def compare_orders(left: DataFrame, right: DataFrame, by: str) -> DataFrame:
    """Share of items at the same place in two orders (``by``, key, pos), for each value of ``by`` side by side."""

    def compare(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        name = (a if len(a) else b)[by].iloc[0]
        both = a.merge(b, on="key", suffixes=("_a", "_b"))
        return pd.DataFrame({by: [name], "accuracy": [float((both["pos_a"] == both["pos_b"]).sum()) / max(len(a), len(b))]})

    kind = left.schema[by].dataType.simpleString()
    return left.groupBy(by).cogroup(right.groupBy(by)).applyInPandas(compare, f"{by} {kind}, accuracy double")
