"""Reading the given tables, in whatever store Spark can read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def views(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = NAMES) -> None:
    """Register the tables as temporary views, so that SQL text can name them."""
    for n in names:
        load(spark, sf_dir, n).createOrReplaceTempView(n)
