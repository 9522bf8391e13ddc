"""Query name -> builder and, where SQL can express it, the oracle's SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_ORACLES: dict[str, str] = {}


def register(name: str, oracle: str | None = None):
    def wrap(f):
        if name in _QUERIES:
            raise ValueError(f"{name} is registered twice")
        _QUERIES[name] = f
        if oracle is not None:
            _ORACLES[name] = oracle
        return f

    return wrap


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: relax a query without answers and rank what comes back."""
    return queries()["ask"](spark, sf_dir)


def _load() -> None:
    import relaxrank.plans.catalogue  # noqa: F401  (fills the registry)
    import relaxrank.plans.chain  # noqa: F401
    import relaxrank.plans.relational  # noqa: F401
    import relaxrank.plans.surface  # noqa: F401


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    _load()
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    _load()
    return dict(_ORACLES)
