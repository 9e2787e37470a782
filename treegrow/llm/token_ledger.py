"""Token totals kept up to date by deltas.

A batch of changes holds inserts, deletes and revised counts of documents; each becomes signed rows
(an insert +, a delete -, a revision the old count - and the new count +) that are summed by source,
language and tokenizer version before anything is written.  A batch is committed by writing its sums
under its own id and then a marker; a batch whose marker exists is not applied again, and one that was
left half written is overwritten, so a commit can be repeated after any loss.  Totals are the sum over
committed batches.

Defined results: null source or language is a group of its own; null text has no tokens; groups whose
documents are all gone are left out; an empty batch changes nothing.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.llm import textkernel as K
from treegrow.llm.bpe import codec

KEYS = ("source", "lang", "tokenizer")


def token_counts(docs: DataFrame, tokenizers: dict[str, str | None]) -> DataFrame:
    """doc_id, source, lang, tokenizer, n_tokens: one row per document and tokenizer version.

    A version whose file is None counts words between ASCII white space.
    """

    def run(batches):
        for b in batches:
            text = b.column(3)
            for name, path in tokenizers.items():
                if path is None:
                    n = []
                    for _, part in K.slices(text):
                        n += (lambda f: (f[1:] - f[:-1]).tolist())(K.spans(*K.raw(part))[2])
                else:
                    n = codec(path, texts=False).counts(text)
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array([name] * b.num_rows), pa.array(n, pa.int64())], ["doc_id", "source", "lang", "tokenizer", "n_tokens"])

    return docs.select("doc_id", "source", "lang", "text").mapInArrow(run, "doc_id long, source string, lang string, tokenizer string, n_tokens long")


def inserts(counts: DataFrame) -> DataFrame:
    return counts.select(*KEYS, F.lit(1).alias("sign"), "n_tokens", F.lit(1).alias("docs"))


def deletes(counts: DataFrame) -> DataFrame:
    return counts.select(*KEYS, F.lit(-1).alias("sign"), "n_tokens", F.lit(1).alias("docs"))


def revisions(counts: DataFrame, new: str) -> DataFrame:
    """Replace n_tokens by the column ``new``: the document stays, its count moves."""
    return counts.select(*KEYS, F.lit(-1).alias("sign"), "n_tokens", F.lit(1).alias("docs")).unionAll(counts.select(*KEYS, F.lit(1).alias("sign"), F.col(new).alias("n_tokens"), F.lit(1).alias("docs")))


class Ledger:
    """Committed batches of signed sums below one path, on any file system Spark can write."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        hadoop = spark._jvm.org.apache.hadoop.fs
        self._path = hadoop.Path
        self._fs = hadoop.Path(path).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def committed(self, batch: str) -> bool:
        return self._fs.exists(self._path(f"{self.path}/done/{batch}"))

    def commit(self, batch: str, changes: DataFrame) -> bool:
        """Apply a batch once; False if it was applied before."""
        if self.committed(batch):
            return False
        sums = changes.groupBy(*KEYS).agg(F.sum(F.col("sign") * F.col("docs")).cast("long").alias("documents"), F.sum(F.col("sign") * F.col("n_tokens")).cast("long").alias("tokens"))
        sums.write.mode("overwrite").parquet(f"{self.path}/batch/{batch}")
        self._fs.create(self._path(f"{self.path}/done/{batch}"), True).close()
        return True

    def batches(self) -> list[str]:
        done = self._path(f"{self.path}/done")
        return sorted(s.getPath().getName() for s in self._fs.listStatus(done)) if self._fs.exists(done) else []

    def totals(self) -> DataFrame:
        """source, lang, tokenizer, documents, tokens over the committed batches."""
        paths = [f"{self.path}/batch/{b}" for b in self.batches()]
        schema = "source string, lang string, tokenizer string, documents long, tokens long"
        rows = self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        return rows.groupBy(*KEYS).agg(F.sum("documents").alias("documents"), F.sum("tokens").alias("tokens")).where((F.col("documents") != 0) | (F.col("tokens") != 0))
