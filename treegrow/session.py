"""Session helpers: lineage cuts in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="treegrow-"))
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and go on from there: a lost executor costs a re-read."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame, parts: int = 1) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, for frames of many columns that are read by some of them."""
    path = f"{shared_dir(df.sparkSession)}/frame-{uuid.uuid4().hex}"
    df.repartition(parts * df.sparkSession.sparkContext.defaultParallelism).write.parquet(path)  # a small table has one task otherwise
    return df.sparkSession.read.parquet(path)
