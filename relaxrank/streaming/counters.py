"""Statistics kept up to date over a stream of events; a finite run gives what a batch would."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxrank.sources.staging import shared_dir


def source(spark: SparkSession, sf_dir: str, delay: str = "10 minutes") -> DataFrame:
    """Events as a stream with a watermark on their time."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def run(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Run over all that is there and give the last result; restarts from its checkpoint after a failure."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{base}/out")

    query = (
        stream.writeStream.outputMode(mode)
        .option("checkpointLocation", f"{base}/checkpoint")
        .trigger(availableNow=True)
        .foreachBatch(keep)
        .start()
    )
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def tumbling(spark: SparkSession, sf_dir: str, width: str = "1 hour") -> DataFrame:
    """Counts per kind of event and window."""
    counted = source(spark, sf_dir).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("cnt"))
    start = F.date_format(F.col("window.start"), "yyyy-MM-dd HH:mm:ss").alias("start")
    return run(counted.select("event_type", start, "cnt"))


def av_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Value counts with sums, from which frequencies and bandwidths follow without another scan."""
    stream = source(spark, sf_dir)
    return run(stream.groupBy(F.col("event_type").alias("value")).agg(F.count("*").alias("cnt"), F.round(F.sum("value"), 4).alias("s1")))


def sliding(spark: SparkSession, sf_dir: str, width: str = "2 hours", step: str = "1 hour") -> DataFrame:
    """Counts per kind of event and window that overlaps its neighbours."""
    counted = source(spark, sf_dir).groupBy(F.window("ts", width, step), "event_type").agg(F.count("*").alias("cnt"))
    start = F.date_format(F.col("window.start"), "yyyy-MM-dd HH:mm:ss").alias("start")
    return run(counted.select("event_type", start, "cnt"))


def sessions(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    """Events per user and session, which ends where nothing follows within ``gap``."""
    counted = source(spark, sf_dir).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("cnt"))
    start = F.date_format(F.col("session_window.start"), "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("start")
    return run(counted.select("user_id", start, "cnt"))


def dedup(spark: SparkSession, sf_dir: str, key: str = "event_id") -> DataFrame:
    """Events once per key, as far apart as the watermark lets them be."""
    return run(source(spark, sf_dir).dropDuplicatesWithinWatermark([key]).select("event_id", "event_type"), "append")


def moments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Count, sum and sum of squares per kind of event; sums of two parts of a stream add up."""
    stream = source(spark, sf_dir).groupBy(F.col("event_type").alias("value"))
    return run(stream.agg(F.count("value").alias("n"), F.sum("value").alias("s1"), F.sum(F.col("value") * F.col("value")).alias("s2")))
