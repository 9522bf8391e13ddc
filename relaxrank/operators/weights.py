"""Importance of the attributes that a query names, from how rare their wanted values are."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relaxrank.functions.kernels import gaussian
from relaxrank.model import Condition, Query
from relaxrank.operators.stats import bandwidths

#: Kernels further away than this many bandwidths weigh under 1.3e-14 and are left out.
KERNEL_REACH = 8
TINY = 1e-300


def _in_range(c: Condition):
    lo, hi = c.bounds
    a = F.col(c.attr)
    inside = a.isNotNull()
    if lo is not None:
        inside &= (a > lo) if c.op == ">" else (a >= lo)
    if hi is not None:
        inside &= (a < hi) if c.op == "<" else (a <= hi)
    return inside


def range_idf(df: DataFrame, c: Condition, h: float, n: int, cell: float | None = None) -> DataFrame:
    """Largest kernel weight of a value inside a range, as one row ``idf``.

    Values are grouped first and joined on cells as wide as the kernel reaches, so neighbours meet by equality.
    ``cell`` rounds values to a histogram, which bounds the groups where values are continuous.
    """
    a = F.col(c.attr)
    grid = F.round(a / cell) * cell if cell else a.cast("double")
    # Whether a value lies in the range is settled before rounding.
    inside = c.column() if c.op in ("=", "!=", "in") else _in_range(c)
    values = df.where(a.isNotNull()).groupBy(grid.alias("v")).agg(F.count("*").alias("w"), F.max(inside).alias("inside"))
    if not h:
        return values.where("inside").agg(F.max(F.log(F.lit(float(n)) / F.col("w"))).alias("idf"))
    block = F.floor(F.col("v") / F.lit(KERNEL_REACH * h))
    left = values.where("inside").select(F.col("v").alias("q"), F.explode(F.array(block - 1, block, block + 1)).alias("b"))
    right = values.select("v", "w", block.alias("b"))
    mass = left.join(right, "b").groupBy("q").agg(F.sum(F.col("w") * gaussian(F.col("v"), F.col("q"), h)).alias("m"))
    return mass.agg(F.max(F.log(F.lit(float(n)) / F.col("m"))).alias("idf"))


def condition_idf(
    df: DataFrame, query: Query, range_weight: str = "max_value", method: str = "exact"
) -> tuple[list[float], dict[str, tuple[int, float]]]:
    """Weight of each condition before normalising, and the bandwidths used.

    All points and sets share one scan; each range takes one more. ``selectivity`` weighs a range by how few rows
    satisfy it instead of by its rarest value; ``histogram`` rounds values in ranges to an eighth of the bandwidth.
    """
    return condition_idfs(df, [query], range_weight, method)[0]


def condition_idfs(
    df: DataFrame, queries: list[Query], range_weight: str = "max_value", method: str = "exact"
) -> list[tuple[list[float], dict[str, tuple[int, float]]]]:
    """``condition_idf`` of several queries, whose points and sets share one scan."""
    if range_weight not in ("max_value", "selectivity") or method not in ("exact", "histogram"):
        raise ValueError((range_weight, method))
    every = [c for q in queries for c in q.conditions]
    if not every:
        return [([], {}) for _ in queries]
    known = bandwidths(df, sorted({c.attr for c in every if c.numeric}))
    ranged, aggs = {}, [F.count("*").alias("n")]
    for i, c in enumerate(every):
        a = F.col(c.attr)
        if c.op in ("=", "in"):
            for j, v in enumerate(c.members):
                mass = F.sum(gaussian(a, F.lit(v), known[c.attr][1])) if c.numeric else F.count_if(a == v)
                aggs.append(mass.cast("double").alias(f"m{i}_{j}"))
        elif range_weight == "selectivity" or not c.numeric:
            aggs.append(F.count_if(c.column()).cast("double").alias(f"m{i}_0"))
        else:
            ranged[i] = c
    row, idfs = df.agg(*aggs).first(), []
    for i, c in enumerate(every):
        if i in ranged:
            n, h = known[c.attr]
            idfs.append(range_idf(df, c, h, n, h / 8 if method == "histogram" else None).first()["idf"] or 0.0)
            continue
        point = c.numeric and c.op in ("=", "in")
        n, floor = (known[c.attr][0], TINY) if point else (row["n"], 1.0)
        masses = [row[f"m{i}_{j}"] or 0.0 for j in range(len(c.members) if c.op in ("=", "in") else 1)]
        idfs.append(max((math.log(n / max(m, floor)) if n else 0.0 for m in masses), default=0.0))
    out, at = [], 0
    for q in queries:
        own = [max(0.0, x) for x in idfs[at : at + len(q.conditions)]]
        out.append((own, {c.attr: known[c.attr] for c in q.conditions if c.numeric}))
        at += len(q.conditions)
    return out


def normalise(idfs: list[float]) -> list[float]:
    """Weights that sum to one; equal where no condition weighs anything."""
    total = sum(idfs)
    return [x / total for x in idfs] if total > 0 else [1.0 / len(idfs)] * len(idfs)


def attribute_weights(df: DataFrame, query: Query, **options) -> DataFrame:
    idfs, _ = condition_idf(df, query, **options)
    rows = [(c.attr, i, w) for c, i, w in zip(query.conditions, idfs, normalise(idfs))]
    return df.sparkSession.createDataFrame(rows, "attr string, idf double, weight double")


def grouped_idf(df: DataFrame, attr: str, q: float, h: float) -> DataFrame:
    """Weight of a point from the distinct values and their counts: the exact kernel sum at the price of the domain."""
    values = df.where(F.col(attr).isNotNull()).groupBy(F.col(attr).cast("double").alias("v")).agg(F.count("*").alias("w"))
    mass = F.sum(F.col("w") * gaussian(F.col("v"), q, h))
    return values.agg(F.log(F.sum("w") / F.greatest(mass, F.lit(TINY))).alias("idf"))


def batch_weights(df: DataFrame, queries: dict[int, Query]) -> DataFrame:
    """Weights of the conditions of many queries from one scan: ``query_id, attr, idf, weight``.

    Every equality or set of every query is one aggregate of the same scan; the rows of the result are the conditions, and
    a window over each query makes its weights sum to one. Ranges need a scan of their own each and aren't taken here.
    """
    flat = [(i, c) for i, q in queries.items() for c in q.conditions]
    if any(c.op not in ("=", "in") for _, c in flat):
        raise ValueError("a batch takes equalities and sets")
    bands = bandwidths(df, sorted({c.attr for _, c in flat if c.numeric}))
    cells, aggs = [], [F.count("*").cast("double").alias("n")]
    for k, (i, c) in enumerate(flat):
        n, h = bands[c.attr] if c.numeric else (None, 0.0)
        masses = [F.sum(gaussian(F.col(c.attr), F.lit(v), h)) if c.numeric else F.count_if(F.col(c.attr) == v).cast("double") for v in c.members]
        aggs += [m.alias(f"m{k}_{j}") for j, m in enumerate(masses)]
        least = F.lit(TINY) if c.numeric else F.lit(1.0)
        size = F.lit(float(n)) if c.numeric else F.col("n")
        idfs = [F.log(size / F.greatest(F.coalesce(F.col(f"m{k}_{j}"), F.lit(0.0)), least)) for j in range(len(masses))]
        cells.append(F.struct(F.lit(i).alias("query_id"), F.lit(k).alias("at"), F.lit(c.attr).alias("attr"), F.greatest(F.lit(0.0), *idfs).alias("idf")))
    rows = df.agg(*aggs).select(F.explode(F.array(*cells)).alias("c")).select("c.*")
    of = Window.partitionBy("query_id")
    share = F.when(F.sum("idf").over(of) > 0, F.col("idf") / F.sum("idf").over(of)).otherwise(1 / F.count("*").over(of))
    return rows.withColumn("weight", share).drop("at")
