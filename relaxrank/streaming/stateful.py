"""Streams that keep more than window counts: preference counters, late rows, joins of two streams, refreshes."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxrank.sources.staging import shared_dir
from relaxrank.streaming.counters import run, source


def file_stream(spark: SparkSession, path: str, schema, files_a_batch: int = 1) -> DataFrame:
    """Parquet files of a folder as they come, oldest first."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(path)


def dealt(parts: list[DataFrame]) -> str:
    """A folder to which each of ``parts`` was added as one file, in turn."""
    spark = parts[0].sparkSession
    path = f"{shared_dir(spark)}/arrivals-{uuid.uuid4().hex}"
    for part in parts:
        part.coalesce(1).write.mode("append").parquet(path)
    return path


def preference_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often each item occurs with each other item of the same event, from which supports and confidences follow.

    Kept by the stream, so that new events cost their own pairs only; a pair of an item with itself counts the item.
    """
    kind, k = F.concat(F.lit("event_type="), F.col("event_type")), F.get_json_object("props", "$.k")
    items = F.array_compact(F.array(kind, F.concat(F.lit("k_band="), F.floor(k.cast("int") / 10).cast("string")), F.concat(F.lit("size="), (F.col("value") >= 50).cast("string"))))
    pairs = source(spark, sf_dir).select(F.explode(items).alias("context_id"), items.alias("items")).select("context_id", F.explode("items").alias("item"))
    return run(pairs.groupBy("context_id", "item").agg(F.count("*").alias("support")))


def late_report(spark: SparkSession, sf_dir: str, width: str = "1 hour", delay: str = "10 minutes") -> DataFrame:
    """Rows that come after their windows are closed, of all rows: ``total, dropped``.

    Events arrive in three parts by id. A batch leaves out what lies before the watermark that the batch before it began
    with, so the first part's times close windows to the third.
    """
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    path = dealt([events.where(F.col("event_id") % 3 == i) for i in range(3)])
    stream = file_stream(spark, path, events.schema).withWatermark("ts", delay)
    kept = run(stream.groupBy(F.window("ts", width)).agg(F.count("*").alias("cnt")).select("window", "cnt"), "append")
    mark = events.where("event_id % 3 = 0").agg(F.max("ts")).first()[0]
    closed = F.col("window.end") <= F.lit(mark) - F.expr(f"INTERVAL {delay}")
    taken = kept.where(closed).agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("taken"))
    came = events.withColumn("window", F.window("ts", width)).agg(F.count("*").alias("total"), F.count_if(closed).alias("came"))
    return came.crossJoin(taken).select("total", (F.col("came") - F.col("taken")).alias("dropped"))


def score(stream: DataFrame, scores: DataFrame, on: list[str]) -> DataFrame:
    """Rows of a stream with the score of their group; the table of groups is bounded and goes to every task."""
    return stream.join(F.broadcast(scores), on)


def view_to_purchase(spark: SparkSession, sf_dir: str, first: str = "view", then: str = "purchase", within: str = "1 hour") -> DataFrame:
    """Pairs of events of one user where the second follows the first in time; both sides forget what is too old."""
    a = source(spark, sf_dir).where(F.col("event_type") == first).select(F.col("user_id").alias("user_id"), F.col("event_id").alias("first_id"), F.col("ts").alias("first_ts"))
    b = source(spark, sf_dir).where(F.col("event_type") == then).select(F.col("user_id").alias("of"), F.col("event_id").alias("then_id"), F.col("ts").alias("then_ts"))
    near = (F.col("user_id") == F.col("of")) & (F.col("then_ts") >= F.col("first_ts")) & (F.col("then_ts") <= F.col("first_ts") + F.expr(f"INTERVAL {within}"))
    return run(a.join(b, near).select("user_id", "first_id", "then_id"), "append")


def moved(before: DataFrame | None, now: DataFrame, key: str, count: str, eps: float) -> DataFrame:
    """Counters that moved by more than ``eps`` of what they were at the last refresh."""
    if before is None:
        return now
    old = before.select(F.col(key).alias("__key"), F.col(count).alias("__old"))
    far = F.col("__old").isNull() | (F.abs(F.col(count) - F.col("__old")) > eps * F.col("__old"))
    return now.join(old, F.col(key) == F.col("__key"), "left").where(far).drop("__key", "__old")


def refresh(spark: SparkSession, sf_dir: str, eps: float = 0.5, steps: int = 4) -> DataFrame:
    """``step, value, cnt`` of the classes that are worked out again as events arrive in ``steps`` parts: only those whose
    counter has moved by more than ``eps`` since they last were."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = dealt([events.where(F.col("event_id") % steps == i) for i in range(steps)])
    base = f"{shared_dir(spark)}/refresh-{uuid.uuid4().hex}"
    counted = file_stream(spark, path, events.schema).groupBy(F.col("event_type").alias("value")).agg(F.count("*").alias("cnt"))
    done: list[str] = []

    def again(now: DataFrame, step: int) -> None:
        before = spark.read.parquet(done[-1]) if done else None
        changed = moved(before, now, "value", "cnt", eps)
        changed.withColumn("step", F.lit(int(step) + 1)).write.mode("overwrite").parquet(f"{base}/changed/{step}")
        fresh = spark.read.parquet(f"{base}/changed/{step}").select("value", "cnt")
        kept = fresh if before is None else fresh.unionByName(before.join(fresh, "value", "left_anti"))
        kept.write.mode("overwrite").parquet(f"{base}/kept/{step}")
        done.append(f"{base}/kept/{step}")

    query = counted.writeStream.outputMode("complete").option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).foreachBatch(again).start()
    query.awaitTermination()
    return spark.read.option("recursiveFileLookup", "true").parquet(f"{base}/changed").select("step", "value", "cnt")
