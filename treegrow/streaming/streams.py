"""Structured Streaming around a tree: scoring, windowed counts, incremental histograms, joins.

Each function takes a streaming (or batch) frame and returns one; run() drains a file stream into a table.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.session import shared_dir

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
VERDICT = "CASE WHEN value < 100 THEN 'low' WHEN event_type IN ('error', 'click') THEN 'alert' ELSE 'normal' END"


def source(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a stream: its files if it is a folder, else the one file in its folder."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    folder = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()
    reader = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(f"{sf_dir}/events.parquet") if folder else reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Process what is there and return the result, written through foreachBatch to the shared folder.

    append keeps every batch's rows; complete and update keep the last batch's.
    """
    spark = stream.sparkSession
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"

    def sink(batch: DataFrame, epoch: int) -> None:
        if mode == "append":
            batch.write.mode("overwrite").parquet(f"{at}/out/epoch={epoch}")
        else:
            batch.write.mode("overwrite").parquet(f"{at}/out/epoch=0")

    q = stream.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    try:
        return spark.read.schema(stream.schema).parquet(f"{at}/out").select(stream.columns)
    except Exception as e:  # no batch came
        if "PATH_NOT_FOUND" in str(e):
            return spark.createDataFrame([], stream.schema)
        raise


def score(events: DataFrame, case_sql: str = VERDICT) -> DataFrame:
    return events.select("event_id", F.expr(case_sql).alias("verdict"))


def tumbling(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    e = events.withWatermark("ts", delay).withColumn("verdict", F.expr(VERDICT))
    return e.groupBy(F.window("ts", "1 day").alias("w"), "verdict").agg(F.count("*").alias("n")).select(F.unix_seconds("w.start").alias("start"), "verdict", "n")


def sliding(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    e = events.withWatermark("ts", delay)
    return e.groupBy(F.window("ts", "1 day", "12 hours").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_seconds("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    e = events.withWatermark("ts", "1 hour")
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_micros("w.start").alias("start"), "n")


def histogram(events: DataFrame) -> DataFrame:
    """Class counts of each value of an attribute, kept incrementally: the counters of split search."""
    return events.groupBy("event_type", F.floor("value").cast("long").alias("bin")).agg(F.count("*").alias("n"))


def dedup(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream-static join: features from a table that fits the build side as the planner sees it."""
    return events.join(customers, events.user_id == customers.c_custkey).select("event_id", "c_mktsegment", F.round("c_acctbal", 2).alias("c_acctbal"))


def purchases_after_click(events: DataFrame) -> DataFrame:
    """Stream-stream join within an hour, per user."""
    c = events.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), F.col("event_id").alias("click_id")).withWatermark("t1", "2 hours")
    p = events.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase_id")).withWatermark("ts", "2 hours")
    return c.join(p, F.expr("u = user_id AND ts >= t1 AND ts <= t1 + interval 1 hour")).select("click_id", "purchase_id")


def prequential(spark: SparkSession, stream: DataFrame, case_sql: str, truth: str, sink: Callable[[int, int, int], None]) -> None:
    """Accuracy of a fixed tree on each micro-batch, handed to ``sink(epoch, n, correct)``."""

    def batch(df: DataFrame, epoch: int) -> None:
        r = df.select(F.expr(f"({case_sql}) = ({truth})").alias("ok")).agg(F.count("*"), F.count_if("ok")).first()
        sink(epoch, r[0], r[1])

    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(batch).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
