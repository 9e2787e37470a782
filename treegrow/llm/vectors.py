"""Vectors as matrices: which rows take part, blocks of queries, merging of per-task results."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

QUERY_BLOCK = 20_000  # queries sent to the executors at once: at most this many times the dimension times 8 bytes


def usable(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", zero: bool = True) -> DataFrame:
    """vec_id, vec of the rows that take part.

    Left out: a null id, a null or empty vector, one with a null or non-finite component, one whose length
    is not the table's most common length (the smallest on ties), and, with ``zero=False``, the zero vector.
    """
    finite = F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    v = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("vec"))
    v = v.where(F.col("vec_id").isNotNull() & (F.size("vec") > 0) & finite)
    if not zero:
        v = v.where(F.exists("vec", lambda x: x != 0))
    dims = v.groupBy(F.size("vec").alias("d")).count().orderBy(F.desc("count"), "d").limit(1).collect()
    return v.where(F.size("vec") == (dims[0]["d"] if dims else 0))


def matrix(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as a float64 matrix."""
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(n, -1) if n else np.zeros((0, 1))


def query_blocks(vectors: DataFrame, every: int, limit: int = QUERY_BLOCK) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The rows whose id is divisible by ``every``, in blocks that fit the driver whatever their number."""
    chosen = vectors.where(F.col("vec_id") % every == 0)
    parts = -(-max(chosen.count(), 1) // limit)
    for k in range(parts):
        own = chosen if parts == 1 else chosen.where(F.pmod(F.xxhash64("vec_id"), F.lit(parts)) == k)
        t = own.toArrow().combine_chunks()
        if t.num_rows:
            ids, first = np.unique(t["vec_id"].to_numpy(), return_index=True)
            yield ids, matrix(t["vec"].combine_chunks())[first]


def best(found: DataFrame, k: int, score_type: str) -> DataFrame:
    """The k best of each query over all tasks: largest score, ties to the smaller vec_id."""
    one = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return one.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", F.col("score").cast(score_type).alias("score"))
