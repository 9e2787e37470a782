"""Shared plumbing of the training-data operators: table access, lineage cuts, Arrow helpers."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DOC_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Read one of the given Parquet tables through Spark's own readers, whatever the file system.

    Arrow batches are bounded by bytes too, so that a few very long texts do not make one huge batch.
    """
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "16m")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share; a temporary one only where the session names none (tests)."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="treegrow-ckpt-"))
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared folder and forget its lineage.

    A lost executor then costs a re-read of its part, not a recomputation.  The files go when the
    driver drops its last reference (spark.cleaner.referenceTracking.cleanCheckpoints).  Shuffle files go
    when the driver collects the plans that made them, so those of earlier steps are collected before more
    are written.
    """
    shared_dir(df.sparkSession)
    gc.collect()
    df.sparkSession._jvm.System.gc()
    return df.checkpoint(eager=True)


def stage_path(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: wide rows that are read again by a few of their columns."""
    path = stage_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


def width(spark: SparkSession) -> int:
    """Shuffle width of the session, read at call time."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def hot_bucket(n: int, *cols: str):
    """A salt in [0, n) that spreads the rows of one hot key; a pure function of ``cols``."""
    return F.pmod(F.xxhash64(*[F.col(c) for c in cols], F.lit(71)), F.lit(n)).cast("int")
