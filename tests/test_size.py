"""Queries against their SQL on keys and counts of larger tables."""

import hashlib

import duckdb
import numpy as np
import pytest
from pyspark.errors import AnalysisException

from relaxrank import registry
from relaxrank.model import cat, num, where
from relaxrank.operators import baselines, relax, weights
from relaxrank.plans import study


def rows_of_sql(sql, folder, *names):
    con = duckdb.connect()
    for n in names:
        con.execute(f"CREATE VIEW {n} AS SELECT * FROM '{folder}/{n}.parquet/*.parquet'")
    return sorted(con.execute(sql).fetchall())


def test_keys_that_weigh_more_than_prices(spark, tmp_path):
    parts = [(1, 900.1, "a"), (250_000, 900.2, "a"), (700_000, 900.0, "a"), (3, 901.0, "b"), (900_000, 901.1, "b"), (5, None, "b"), (7, None, "c")]
    spark.createDataFrame(parts, "p_partkey long, p_retailprice double, p_brand string").coalesce(1).write.parquet(str(tmp_path / "part.parquet"))
    got = sorted(tuple(r) for r in registry.queries()["agg_arg"](spark, str(tmp_path)).collect())
    assert got == rows_of_sql(registry.oracle_sql()["agg_arg"], tmp_path, "part")
    assert got[0] == ("a", 1, 1)


def test_study_shortcuts_equal_the_long_way(spark):
    rng = np.random.default_rng(5)
    rows = [(f"k{i}", f"a{rng.integers(3)}", f"b{rng.integers(4)}" if i % 7 else None, float(rng.integers(900))) for i in range(3000)]
    df = spark.createDataFrame(rows, "key string, a string, b string, x double")
    for size in (3, 2000):  # with a bound on the hashes, and without
        got = {(r["query_id"], r["key"]): r["n"] for r in study.least_marked(df, "key", 4, size).collect()}
        want = {(q, k): n for q in range(4) for n, k in enumerate(sorted((r[0] for r in rows), key=lambda k: (hashlib.md5(f"{q}|{k}".encode()).hexdigest(), k))[:size], 1)}
        assert got == want
    fds, keys = baselines.dependency_errors(df, ["a", "b", "x"])
    assert fds == pytest.approx({(r["lhs"], r["rhs"]): r["error"] for r in baselines.approx_fds(df, ["a", "b", "x"]).collect()})
    assert {",".join(k): e for k, e in keys.items()} == pytest.approx({r["attrs"]: r["error"] for r in baselines.approx_keys(df, ["a", "b", "x"]).collect()})
    queries = [where(cat("a", "a1"), num("x", "=", 40.0)), where(num("x", "<", 90.0)), where(cat("b", "b2"))]
    cells = df.groupBy("a", "b").count().withColumnRenamed("count", "cnt")
    for q, m in zip(queries, weights.condition_idfs(df, queries)):
        one, other = relax.rewrite(df, q, 0.7, ["a", "b"]), relax.rewrite(df, q, 0.7, ["a", "b"], measured=m, cells=cells)
        assert other.weights == pytest.approx(one.weights) and other.known == one.known and other.relaxed == one.relaxed


@pytest.mark.parametrize("name", ["order_accuracy", "sub_thresholds_overflow", "udtf_parse_preferences", "udtf_relaxed_conditions"])
def test_queries_read_their_tables(spark, tmp_path, name):
    with pytest.raises(AnalysisException):
        registry.queries()[name](spark, str(tmp_path)).collect()
