"""Sub-thresholds, rewriting and answering of over-selective queries."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relaxrank.model import Condition, Query
from relaxrank.operators.similarity import tuple_similarity, vsim_to
from relaxrank.operators.weights import condition_idf, normalise

#: Most values of one attribute that a rewritten condition lists.
MAX_LISTED_VALUES = 10000


def sub_thresholds(weights: list[float], threshold: float, overflow: str = "waterfill") -> list[float]:
    """Thresholds in proportion to the weights whose weighted sum is the threshold of the query.

    Proportion can ask for more than one. ``waterfill`` sets such to one and solves the rest again, so the sum holds;
    ``clamp`` only sets them to one; ``error`` raises.
    """
    if overflow not in ("waterfill", "clamp", "error"):
        raise ValueError(overflow)
    pinned: set[int] = set()
    while True:
        free = [i for i in range(len(weights)) if i not in pinned]
        square = sum(weights[i] ** 2 for i in free)
        rest = threshold - sum(weights[i] for i in pinned)
        psi = [1.0 if i in pinned else (rest * w / square if square else 0.0) for i, w in enumerate(weights)]
        over = {i for i in free if psi[i] > 1.0 + 1e-12}
        if not over:
            return [min(1.0, p) for p in psi]
        if overflow == "error":
            raise ValueError(f"a sub-threshold exceeds one: {psi}")
        if overflow == "clamp":
            return [min(1.0, p) for p in psi]
        pinned |= over


def half_width(h: float, psi: float) -> float:
    """Distance at which the similarity of numbers falls to a sub-threshold."""
    return math.inf if psi <= 0 else h * math.sqrt((1 - psi) / psi)


@dataclass
class Relaxation:
    """A rewritten query and what it was made from."""

    original: Query
    relaxed: Query
    weights: list[float]
    psi: list[float]
    bands: dict[str, tuple[int, float]]
    known: dict[str, dict[str, float]] = field(default_factory=dict)

    def similarity(self):
        return tuple_similarity(self.original, self.weights, self.bands, self.known)


def _relaxed_numeric(c: Condition, width: float, ne: str) -> list[Condition]:
    if c.op == "!=":
        return [c] if ne == "keep" else []
    if math.isinf(width):
        return []
    if c.op == "in":
        return [c] if width == 0 else [Condition(c.attr, "between", (v - width, v + width), True) for v in c.members]
    lo, hi = c.bounds
    if lo is None:
        return [Condition(c.attr, "<=" if width else c.op, hi + width, True)]
    if hi is None:
        return [Condition(c.attr, ">=" if width else c.op, lo - width, True)]
    return [Condition(c.attr, "between", (lo - width, hi + width), True)]


@dataclass(frozen=True)
class AnyOf(Condition):
    """One of several conditions on an attribute; ``value`` holds them."""

    def column(self):
        out = F.lit(False)
        for c in self.value:
            out |= c.column()
        return out

    def to_sql(self) -> str:
        return "(" + " OR ".join(c.to_sql() for c in self.value) + ")"


def rewrite(
    df: DataFrame,
    query: Query,
    threshold: float,
    others: list[str],
    coefficient: str = "bag",
    normalize: str = "mean",
    overflow: str = "waterfill",
    range_weight: str = "max_value",
    weights: list[float] | None = None,
    psi: list[float] | None = None,
    ne: str = "keep",
    measured: tuple[list[float], dict[str, tuple[int, float]]] | None = None,
    cells: DataFrame | None = None,
) -> Relaxation:
    """Widen each condition by similarity down to its sub-threshold.

    ``others`` are the attributes that describe categorical values. The wanted values always stay. The result holds
    only comparisons, sets and intervals, which reach the Parquet scan. ``weights`` and ``psi`` replace the method's
    own. A condition of weight zero goes. ``measured`` is what ``condition_idf`` gives where it's known, and ``cells``
    counts the rows of ``df`` by its categorical attributes (``cnt``): value similarities then need no scan of ``df``.
    """
    idfs, bands = measured or condition_idf(df, query, range_weight)
    weights = normalise(idfs) if weights is None and idfs else weights or []
    psi = sub_thresholds(weights, threshold, overflow) if psi is None else psi
    relaxed, known = [], {}
    for c, p in zip(query.conditions, psi):
        if c.numeric:
            parts = _relaxed_numeric(c, half_width(bands[c.attr][1], p), ne)
            relaxed += parts if len(parts) < 2 else [AnyOf(c.attr, "in", tuple(parts), True)]
        elif c.op in ("=", "in"):
            describing = [a for a in others if a != c.attr]
            rows = (
                vsim_to(df if cells is None else cells, c.attr, list(c.members), describing, None if cells is None else "cnt", coefficient=coefficient, normalize=normalize)
                .limit(MAX_LISTED_VALUES + 1)
                .collect()
            )
            if len(rows) > MAX_LISTED_VALUES:
                raise ValueError(f"{c.attr} has over {MAX_LISTED_VALUES} values; bin it first")
            known[c.attr] = {r["value"]: r["vsim"] for r in rows}
            near = sorted(v for v, s in known[c.attr].items() if s > p and v not in map(str, c.members))
            if p > 0:
                relaxed.append(Condition(c.attr, "in", tuple(c.members) + tuple(near)))
        elif ne == "keep" or c.op != "!=":
            relaxed.append(c)
    return Relaxation(query, Query(tuple(relaxed)), weights, psi, bands, known)


def answer(df: DataFrame, r: Relaxation) -> DataFrame:
    """Rows of the rewritten query with their similarity to the original one."""
    return df.where(r.relaxed.column()).withColumn("similarity", r.similarity())


def exact_threshold(df: DataFrame, r: Relaxation, threshold: float) -> DataFrame:
    """All rows whose similarity exceeds the threshold; holds every row of ``answer`` above it."""
    return df.withColumn("similarity", r.similarity()).where(F.col("similarity") > threshold)


def plan(r: Relaxation) -> list[tuple]:
    """Per condition: attribute, weight, sub-threshold and turn, the least important first."""
    turn = sorted(range(len(r.weights)), key=lambda i: (r.weights[i], r.original.conditions[i].attr))
    return [(r.original.conditions[i].attr, r.weights[i], r.psi[i], k + 1) for k, i in enumerate(turn)]


def progressive(df: DataFrame, r: Relaxation, min_answers: int | None = None) -> list[tuple[int, int]]:
    """Answers after relaxing the 0, 1, 2, ... least important conditions, all counted in one scan; with ``min_answers``
    up to the first step that has as many."""
    by_attr = {}
    for c in r.relaxed.conditions:
        by_attr[c.attr] = by_attr[c.attr] & c.column() if c.attr in by_attr else c.column()
    turn = [attr for attr, *_ in plan(r)]
    aggs = []
    for step in range(len(turn) + 1):
        wide = set(turn[:step])
        hold = F.lit(True)
        for c in r.original.conditions:
            hold &= by_attr.get(c.attr, F.lit(True)) if c.attr in wide else c.column()
        aggs.append(F.count_if(hold).alias(f"s{step}"))
    row = df.agg(*aggs).first()
    steps = [(step, row[f"s{step}"]) for step in range(len(turn) + 1)]
    enough = next((i for i, (_, n) in enumerate(steps) if min_answers is not None and n >= min_answers), len(turn))
    return steps[: enough + 1]


def diagnose(df: DataFrame, query: Query, few: int, many: int) -> str:
    """``empty``, ``few``, ``fine`` or ``many``; reads no further than ``many`` answers."""
    n = df.where(query.column()).limit(many + 1).count()
    return "empty" if not n else "few" if n < few else "many" if n > many else "fine"
