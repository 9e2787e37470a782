"""Quality selection by importance resampling.

Two bag-of-n-gram generative models over hashed words and word pairs: one of the target text (documents
labelled good; at most TARGET_ROWS of them), one of the raw text (all documents).  A document's log
importance weight is the mean over its n-grams of the log ratio of the two, times SHARPNESS, so that
length alone does not decide; Gumbel noise is added and the k largest sums are kept, which draws k
documents without replacement in proportion to their weights.

Defined results: null and empty texts have log weight 0; equal sums go to the smaller doc_id; an empty
table gives no rows; without target labels all weights are 0 and the draw is uniform.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treegrow.llm import textkernel as K
from treegrow.llm.common import cut

BUCKETS = 1 << 14
TARGET_ROWS = 20_000
SHARPNESS = 64.0
KEEP = 0.85
BINS = 1 << 14


def counts(docs: DataFrame, buckets: int = BUCKETS) -> np.ndarray:
    """N-grams in each hash bucket, summed over all documents: ``buckets`` rows reach the driver, whatever the corpus."""

    def run(batches):
        total = np.zeros(buckets, np.int64)
        for b in batches:
            for _, part in K.slices(b.column(0)):
                h, _ = K.ngram_hashes(part)
                total += np.bincount((h % np.uint64(buckets)).astype(np.int64), minlength=buckets)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(total[at], pa.int64())], ["bucket", "n"])

    out = np.zeros(buckets)
    for r in docs.select("text").mapInArrow(run, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        out[r["bucket"]] = r["n"]
    return out


def log_ratio(target: np.ndarray, raw: np.ndarray) -> np.ndarray:
    if not target.sum():
        return np.zeros(len(raw))
    smooth = lambda n: np.log((n + 1) / (n.sum() + len(n)))
    return smooth(target) - smooth(raw)


def weigh(docs: DataFrame, ratio: np.ndarray, sharpness: float = SHARPNESS) -> DataFrame:
    def run(batches):
        for b in batches:
            out = np.zeros(b.num_rows)
            for at, part in K.slices(b.column(1)):
                h, owner = K.ngram_hashes(part)
                total = np.bincount(owner, ratio[(h % np.uint64(len(ratio))).astype(np.int64)], len(part))
                out[at : at + len(part)] = sharpness * total / np.maximum(1, np.bincount(owner, minlength=len(part)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out)], ["doc_id", "log_weight"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, log_weight double")


def gumbel(seed: int):
    """Gumbel noise that is a function of the document's id."""
    u = (F.shiftrightunsigned(F.xxhash64(F.col("doc_id"), F.lit(seed)), 11) + F.lit(0.5)) / F.lit(float(1 << 53))
    return -F.log(-F.log(u))


def top_k(scored: DataFrame, k: int, key: str = "gumbel_key") -> DataFrame:
    """Mark the k largest keys.  A histogram finds the bin that holds the k-th; only that bin is ranked."""
    lo, hi = scored.agg(F.min(key), F.max(key)).first()
    if lo is None:
        return scored.withColumn("selected", F.lit(False))
    step = (hi - lo) / BINS or 1.0
    binned = scored.withColumn("_bin", F.least(F.floor((F.col(key) - F.lit(lo)) / F.lit(step)), F.lit(BINS - 1)))
    above, edge = 0, -1
    for r in binned.groupBy("_bin").count().orderBy(F.desc("_bin")).collect():  # BINS rows at most
        if above + r["count"] > k:
            edge = r["_bin"]
            break
        above += r["count"]
    near = Window.partitionBy("_bin").orderBy(F.desc(key), "doc_id")
    ranked = binned.where(F.col("_bin") == edge).withColumn("selected", F.row_number().over(near) <= k - above)
    return binned.where(F.col("_bin") != edge).withColumn("selected", F.col("_bin") > edge).unionByName(ranked).drop("_bin")


def resample(docs: DataFrame, labels: DataFrame, keep: float = KEEP, seed: int = 1) -> DataFrame:
    """doc_id, log_weight, gumbel_key, selected of every document."""
    good = labels.where((F.col("quality") == 1) & F.col("doc_id").isNotNull()).select("doc_id").distinct()
    share = min(1.0, TARGET_ROWS / max(good.count(), 1))
    good = good.where(F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(1_000_000)) < int(share * 1_000_000))
    target = docs.join(F.broadcast(good), "doc_id", "left_semi")  # about TARGET_ROWS ids at most
    scored = cut(weigh(docs, log_ratio(counts(target), counts(docs))).withColumn("gumbel_key", F.col("log_weight") + F.coalesce(gumbel(seed), F.lit(0.0))))
    return top_k(scored, round(keep * scored.count()))
