"""Other formats than Parquet, samples of a source, and sinks laid out for later reads."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

from relaxrank.operators.select import sample
from relaxrank.sources.staging import shared_dir

#: Options under which each format gives back what was written, and a broken line comes out as nulls with its text kept.
OPTIONS = {
    "csv": {"header": "true", "mode": "PERMISSIVE", "escape": '"', "columnNameOfCorruptRecord": "_corrupt_record"},
    "json": {"mode": "PERMISSIVE", "columnNameOfCorruptRecord": "_corrupt_record"},
    "orc": {},
    "parquet": {},
    "text": {},
}


def read(spark: SparkSession, path: str, form: str, schema: StructType | str | None = None) -> DataFrame:
    reader = spark.read.format(form).options(**OPTIONS[form])
    return (reader.schema(schema) if schema is not None else reader).load(path)


def round_trip(df: DataFrame, form: str) -> DataFrame:
    """``df`` written in a format to the shared folder and read with its own schema."""
    path = f"{shared_dir(df.sparkSession)}/relaxrank-{form}-{uuid.uuid4().hex}"
    options = {"header": "true", "escape": '"'} if form == "csv" else {}
    df.write.format(form).options(**options).save(path)
    return read(df.sparkSession, path, form, df.schema)


def jdbc(spark: SparkSession, url: str, table: str, predicates: list[str], properties: dict[str, str]) -> DataFrame:
    """A remote table, one task for each predicate; the predicates must part the table."""
    return spark.read.jdbc(url, table, predicates=predicates, properties=properties)


def probe_sample(df: DataFrame, share: float, key: str, seed: int = 0) -> DataFrame:
    """What a source gives away in part: a repeatable share of its rows, of which statistics are estimated."""
    return sample(df, share, key, seed)


def stratified(df: DataFrame, column: str, shares: dict, seed: int = 0) -> DataFrame:
    """A sample with a share of its own for each value; others give none."""
    return df.sampleBy(column, shares, seed)


def save_partitioned(df: DataFrame, path: str, by: list[str], sort: list[str] = ()) -> DataFrame:
    """Parquet in folders by value, rows sorted inside files; only the partitions that ``df`` holds are replaced."""
    spark = df.sparkSession
    laid = df.repartition(*by).sortWithinPartitions(*by, *sort)
    laid.write.option("partitionOverwriteMode", "dynamic").mode("overwrite").partitionBy(*by).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def save_bucketed(df: DataFrame, name: str, buckets: int, by: list[str]) -> DataFrame:
    """A table in buckets of its join key, so that joins with a table bucketed alike need no shuffle."""
    path = f"{shared_dir(df.sparkSession)}/relaxrank-{name}"
    df.write.mode("overwrite").option("path", path).bucketBy(buckets, *by).sortBy(*by).saveAsTable(name)
    return df.sparkSession.table(name)
