"""What the corpus operators share: reading a table, tables written between steps, unused column names."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: The words of a text, where a contract splits it at ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"

_STAGED: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, from spark.checkpoint.dir. Where that is unset: a local one in local mode, an
    error on a cluster, whose executors would each write to their own disk."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("relaxrank.local.dir", None)
    if not where:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = tempfile.mkdtemp(prefix="relaxrank-")
        spark.conf.set("relaxrank.local.dir", where)
    return where.rstrip("/")


def staged(df: DataFrame, *drop: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends there and survives a lost executor.

    ``drop``: staged tables that nothing reads any more; their files go once ``df`` is written.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/relaxrank-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.parquet(path)
    _STAGED.append(path)
    for old in drop:
        release(spark, getattr(old, "_staged_at", None))
    out = spark.read.schema(schema).parquet(path)
    out._staged_at = path
    gc.collect()
    spark.sparkContext._jvm.System.gc()  # lets the cleaner delete shuffle files of finished steps
    return out


def made() -> set[str]:
    """The staged tables that there are."""
    return set(_STAGED)


def keep_only(df: DataFrame, before: set[str]) -> DataFrame:
    """Delete the tables staged since ``before`` but that of ``df``, itself staged and all that is still read."""
    for path in [p for p in _STAGED if p not in before and p != df._staged_at]:
        release(df.sparkSession, path)
    return df


def release(spark: SparkSession, path: str | None = None) -> None:
    """Delete one staged table, or all of them; call it when the results that read them are written."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for p in [x for x in _STAGED if path is None or x == path]:
        at = jvm.org.apache.hadoop.fs.Path(p)
        at.getFileSystem(conf).delete(at, True)
        _STAGED.remove(p)


def fresh(df: DataFrame, name: str) -> str:
    """A column name that ``df`` does not have in any case."""
    have = {c.lower() for c in df.columns}
    while name.lower() in have:
        name = f"_{name}"
    return name
