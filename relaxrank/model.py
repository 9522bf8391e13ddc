"""Conditions and conjunctive queries."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from typing import Any

from pyspark.sql import Column
from pyspark.sql import functions as F

OPS = ("=", "!=", "<", "<=", ">", ">=", "between", "in")


@dataclass(frozen=True)
class Condition:
    """``attr op value``; ``between`` takes a pair and ``in`` a tuple. Null satisfies no condition."""

    attr: str
    op: str
    value: Any
    numeric: bool = False

    def __post_init__(self):
        if self.op not in OPS:
            raise ValueError(f"unknown operator {self.op!r}")

    @property
    def members(self) -> tuple:
        """The values of an equality or an IN set."""
        return tuple(self.value) if self.op == "in" else (self.value,)

    @property
    def bounds(self) -> tuple:
        """Closed ends of the interval that the condition asks for; None is open."""
        if self.op == "between":
            return tuple(self.value)
        if self.op in ("<", "<="):
            return None, self.value
        if self.op in (">", ">="):
            return self.value, None
        return self.value, self.value

    def column(self) -> Column:
        a = F.col(self.attr)
        if self.op == "in":
            return a.isin(list(self.value))
        if self.op == "between":
            return a.between(*self.value)
        return {
            "=": a == self.value,
            "!=": a != self.value,
            "<": a < self.value,
            "<=": a <= self.value,
            ">": a > self.value,
            ">=": a >= self.value,
        }[self.op]

    def to_sql(self) -> str:
        def lit(v):
            return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else repr(v)

        if self.op == "in":
            return f"{self.attr} IN ({', '.join(map(lit, self.value))})"
        if self.op == "between":
            return f"{self.attr} BETWEEN {lit(self.value[0])} AND {lit(self.value[1])}"
        return f"{self.attr} {self.op} {lit(self.value)}"


@dataclass(frozen=True)
class Query:
    """A conjunction; without conditions it holds for every row."""

    conditions: tuple[Condition, ...]

    def column(self) -> Column:
        return reduce(lambda x, y: x & y, (c.column() for c in self.conditions), F.lit(True))

    def to_sql(self) -> str:
        return " AND ".join(c.to_sql() for c in self.conditions) or "TRUE"


def where(*conditions: Condition) -> Query:
    return Query(tuple(conditions))


def cat(attr: str, value: Any, op: str = "=") -> Condition:
    return Condition(attr, op, value)


def num(attr: str, op: str, value: Any) -> Condition:
    return Condition(attr, op, value, numeric=True)
