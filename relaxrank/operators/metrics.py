"""Accuracy measures of answers, rankings and orders."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relaxrank.functions.kernels import half_life_gain


def recall(answers: DataFrame, judgments: DataFrame, on: list[str]) -> DataFrame:
    """Per query: relevant rows found among all relevant ones, and relevant rows among those found in the pool."""
    found = answers.select(*on).distinct().withColumn("found", F.lit(1))
    hit = judgments.join(found, on, "left").groupBy("query_id").agg(
        F.sum("relevant").alias("relevant"),
        F.sum(F.col("relevant") * F.coalesce("found", F.lit(0))).alias("hits"),
        F.sum(F.coalesce("found", F.lit(0))).alias("retrieved"),
    )
    return hit.select(
        "query_id",
        F.try_divide("hits", "relevant").alias("recall"),
        F.try_divide("hits", "retrieved").alias("precision"),
    )


def half_life(ranked: DataFrame) -> DataFrame:
    """Half-life utility per query of ``query_id, rank, relevant``, raw and as a share of the best arrangement."""
    ideal = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("relevant"), "rank"))
    both = ranked.withColumn("ideal", ideal).groupBy("query_id").agg(
        F.sum(half_life_gain(F.col("relevant"), F.col("rank"))).alias("raw"),
        F.sum(half_life_gain(F.col("relevant"), F.col("ideal"))).alias("best"),
    )
    return both.select("query_id", "raw", F.coalesce(F.try_divide("raw", "best"), F.lit(0.0)).alias("normalised"))


def half_life_of(ranked: DataFrame, relevant: DataFrame) -> DataFrame:
    """Half-life utility of lists that show a part of what is relevant: ``query_id`` is ``query|method``, ``relevant`` has the
    number of relevant rows of each query, and the best arrangement shows as many of them as the list is long."""
    gain = ranked.groupBy("query_id").agg(F.sum(half_life_gain(F.col("relevant"), F.col("rank"))).alias("raw"), F.max("rank").alias("shown"))
    own = relevant.select(F.col("query_id").cast("string").alias("q"), "n")
    best = F.aggregate(F.sequence(F.lit(1), F.greatest(F.least("shown", "n"), F.lit(1)).cast("int")), F.lit(0.0), lambda s, i: s + half_life_gain(F.lit(1), i))
    joined = gain.join(own, F.substring_index("query_id", "|", 1) == F.col("q"))
    return joined.select("query_id", "raw", (F.col("raw") / best).alias("normalised"))


def order_accuracy(order: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of items of ``key, pos`` at the same position in both orders."""
    same = truth.join(order.select("key", F.col("pos").alias("got")), "key", "left")
    return same.agg((F.count_if(F.col("pos") == F.col("got")) / F.count("*")).alias("accuracy"))


def growth(df: DataFrame, before, after) -> DataFrame:
    """Sizes of the answers before and after relaxing, and whether the first lie within the second; one scan."""
    return df.agg(
        F.count_if(before).alias("n_before"),
        F.count_if(after).alias("n_after"),
        F.count_if(before & ~F.coalesce(after, F.lit(False))).alias("n_lost"),
    )


def top_overlap(ranked: DataFrame, judgments: DataFrame, on: str, k: int = 10) -> DataFrame:
    """Per query and method: share of the rows that a subject prefers most among the first ``k`` of a ranking.

    ``ranked``: method, query_id, ``on``, rank. ``judgments``: query_id, ``on``, preferred (0 or 1).
    """
    first = ranked.where(F.col("rank") <= k).select("method", "query_id", on, F.lit(1).alias("shown"))
    every = judgments.where("preferred = 1").join(ranked.select("method", "query_id").distinct(), "query_id")
    hit = every.join(first, ["method", "query_id", on], "left")
    return hit.groupBy("method", "query_id").agg((F.count("shown") / F.count("*")).alias("overlap"))


def means(values: DataFrame, by: list[str], what: str) -> DataFrame:
    """Mean of a measure with the number of queries behind it."""
    return values.groupBy(*by).agg(F.avg(what).alias("mean"), F.count("*").alias("queries"))


def plan_bytes(df: DataFrame) -> dict[str, int]:
    """What the optimiser expects to read and give: bytes of the leaves and of the result, for extrapolation to other sizes."""
    plan = df._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    read = sum(int(leaves.apply(i).stats().sizeInBytes().toString()) for i in range(leaves.size()))
    return {"read": read, "result": int(plan.stats().sizeInBytes().toString())}
