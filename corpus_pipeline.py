"""A corpus pipeline over the operators of ``relaxrank.llm``: each stage works on all that the one before kept.

Documents that score as toxic go; one document of each group of near copies stays; documents that hold benchmark
windows go; sources are mixed to target weights, in whole copies; and every document gets a shard.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxrank.llm import decontaminate, mixing, shard, simhash, toxicity
from relaxrank.llm.common import fresh, keep_only, made, staged, table

#: Size that a shard of the result is split towards.
SHARD_BYTES = 16 << 20


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is under one half."""
    model = toxicity.learn(toxicity.labelled(docs, table(spark, sf_dir, "labels")))
    mark = fresh(docs, "toxicity")
    return docs.withColumn(mark, toxicity.scorer(model)(F.col("text"))).where(F.col(mark) < 0.5).drop(mark)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose five-word shingles are similar to 0.8 or more."""
    return simhash.drop_near_copies(docs, words=5, similarity=0.8)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark window."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"), mode="documents")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in as many copies as the mix of sources takes."""
    return mixing.take_mix(docs)


def assign_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with a shard of near equal bytes."""
    return shard.shard_documents(docs, SHARD_BYTES)


STAGES = [
    ("toxicity", reject_toxic),
    ("near_copies", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
    ("sharding", assign_shards),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over ``documents``, each written and read again; what a stage wrote for itself goes with it."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        before = made()
        docs = keep_only(staged(stage(spark, docs, sf_dir)), before)
    return STAGES[-1][1](spark, docs, sf_dir)
