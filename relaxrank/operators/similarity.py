"""Similarity of categorical values by what they occur with, and of rows to a query."""

from __future__ import annotations

from functools import reduce

from pyspark.ml.linalg import Vectors, VectorUDT
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relaxrank.functions.kernels import nsim_range
from relaxrank.model import Condition, Query
from relaxrank.operators.stats import av_pairs


def supertuples(df: DataFrame, attr: str, others: list[str], counted: str | None = None) -> DataFrame:
    """Bag of keywords per value and other attribute: ``value, other_attr, keyword, cnt``. ``counted`` names the column that
    says how many rows a row stands for."""
    times = (F.col(counted) if counted else F.lit(1)).cast("long").alias("times")
    owned = df.where(F.col(attr).isNotNull()).select(F.col(attr).cast("string").alias("owner"), times, *others)
    pairs = av_pairs(owned, others, ["owner", "times"])
    return pairs.groupBy(
        F.col("owner").alias("value"), F.col("attr").alias("other_attr"), F.col("value").alias("keyword")
    ).agg(F.sum("times").alias("cnt"))


def render_supertuple(bags: DataFrame, value: str) -> DataFrame:
    """Two columns: the other attribute and its keywords with counts, most frequent first."""
    entry = F.struct((-F.col("cnt")).alias("o"), "keyword", "cnt")
    listed = F.transform(F.sort_array(F.collect_list(entry)), lambda e: F.concat_ws(": ", e["keyword"], e["cnt"]))
    return bags.where(F.col("value") == value).groupBy("other_attr").agg(F.array_join(listed, ", ").alias("keywords"))


def vsim_pairs(
    left: DataFrame, right: DataFrame, n_others: int, coefficient: str = "bag", normalize: str = "mean"
) -> DataFrame:
    """Similarity of the values of two sets of supertuples that share a keyword: ``value1, value2, vsim``.

    Pairs without a common keyword have similarity zero and don't appear.
    """
    if coefficient not in ("bag", "set") or normalize not in ("mean", "sum"):
        raise ValueError((coefficient, normalize))
    size = F.sum("c") if coefficient == "bag" else F.count("*")
    count = F.col("cnt") if coefficient == "bag" else F.lit(1)

    def side(df, i):
        return df.select(F.col("value").alias(f"value{i}"), "other_attr", "keyword", count.alias(f"c{i}"))

    def total(df, i):
        return df.withColumn("c", count).groupBy(F.col("value").alias(f"value{i}"), "other_attr").agg(size.alias(f"t{i}"))

    common = (
        side(left, 1)
        .join(side(right, 2), ["other_attr", "keyword"])
        .groupBy("value1", "value2", "other_attr")
        .agg(F.sum(F.least("c1", "c2")).alias("inter"))
    )
    parts = common.join(total(left, 1), ["value1", "other_attr"]).join(total(right, 2), ["value2", "other_attr"])
    jaccard = F.col("inter") / (F.col("t1") + F.col("t2") - F.col("inter"))
    vsim = F.sum(jaccard) / (n_others if normalize == "mean" else 1)
    return parts.groupBy("value1", "value2").agg(vsim.alias("vsim"))


def vsim_matrix(df: DataFrame, attr: str, others: list[str], **options) -> DataFrame:
    bags = supertuples(df, attr, others)
    return vsim_pairs(bags, bags, len(others), **options)


def vsim_minhash(bags: DataFrame, tables: int = 64, least: float = 0.1, seed: int = 42) -> DataFrame:
    """Pairs of values whose keyword sets (of all other attributes together) are alike, by MinHash: ``value1, value2, sim``.

    For domains too large for all pairs: values meet under equal minima only. ``sim`` is exact for pairs that meet.
    """
    from pyspark.ml.feature import MinHashLSH
    keyword = F.pmod(F.xxhash64("other_attr", "keyword"), F.lit(1 << 20)).cast("int")
    sets = bags.groupBy("value").agg(F.sort_array(F.collect_set(keyword)).alias("k"))
    sparse = F.udf(_sparse, VectorUDT())
    rows = sets.select("value", sparse("k").alias("features"))
    model = MinHashLSH(inputCol="features", outputCol="hashes", numHashTables=tables, seed=seed).fit(rows)
    near = model.approxSimilarityJoin(rows, rows, 1 - least, "far").where("datasetA.value < datasetB.value")
    return near.select(F.col("datasetA.value").alias("value1"), F.col("datasetB.value").alias("value2"), (1 - F.col("far")).alias("sim"))


def _sparse(places):
    return Vectors.sparse(1 << 20, list(places), [1.0] * len(places))


def vsim_to(df: DataFrame, attr: str, values: list[str], others: list[str], counted: str | None = None, **options) -> DataFrame:
    """Similarity of every value to the most similar of the wanted ones: ``value, vsim``."""
    bags = supertuples(df, attr, others, counted)
    wanted = bags.where(F.col("value").isin([str(v) for v in values]))
    pairs = vsim_pairs(wanted, bags, len(others), **options)
    return pairs.groupBy(F.col("value2").alias("value")).agg(F.max("vsim").alias("vsim"))


def condition_similarity(c: Condition, h: float, known: dict[str, float]) -> Column:
    """Similarity of a row's value to a condition: one where it holds, zero for null."""
    a = F.col(c.attr)
    if c.numeric and c.op == "in":
        sim = F.greatest(*(nsim_range(a, v, v, h) for v in c.members), F.lit(0.0))
    elif c.numeric and c.op != "!=":
        sim = nsim_range(a, *c.bounds, h)
    elif known:
        lookup = F.create_map(*(F.lit(x) for kv in known.items() for x in kv))
        sim = F.try_element_at(lookup, a.cast("string"))
    else:
        sim = F.lit(0.0)
    return F.when(c.column(), F.lit(1.0)).otherwise(F.coalesce(sim, F.lit(0.0)))


def tuple_similarity(query: Query, weights: list[float], bands: dict, known: dict[str, dict[str, float]]) -> Column:
    """Weighted sum of the similarities to all conditions."""
    terms = [
        F.lit(w) * condition_similarity(c, bands[c.attr][1] if c.numeric else 0.0, known.get(c.attr, {}))
        for c, w in zip(query.conditions, weights)
    ]
    return reduce(lambda x, y: x + y, terms, F.lit(0.0))
