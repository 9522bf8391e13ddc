"""Tables written between steps, in the folder that all executors share."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder. Where none is set, a local one in local mode and an error on a cluster, whose
    executors would each write to their own disk."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("relaxrank.local.dir", None)
    if not where:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = tempfile.mkdtemp(prefix="relaxrank-")
        spark.conf.set("relaxrank.local.dir", where)
    return where.rstrip("/")


def save_model(df: DataFrame, path: str | None = None) -> DataFrame:
    """Write a table and read it back: lineage ends there and a lost executor costs nothing."""
    spark, schema = df.sparkSession, df.schema
    path = path or f"{shared_dir(spark)}/relaxrank-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(schema).parquet(path)
