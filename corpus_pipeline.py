"""The corpus pipeline: five stages over `documents`, each written as Parquet and read again by the next.

Toxic documents go; repeated lines go, and with them documents that lose all their words; of each group
of near-duplicate documents the one of least doc_id stays; owner-specific secrets are masked; what is
left is packed into sequences.  The last stage returns one row per piece; the others return documents.
"""

from __future__ import annotations

from treegrow import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.llm import jaccard, lines, packing, secrets, toxicity
from treegrow.llm.common import stage_path, table

DOCUMENT_COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.keep_clean(docs.select(DOCUMENT_COLUMNS), toxicity.fit(docs, table(spark, sf_dir, "labels")))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return lines.drop_repeated_lines(docs.select(DOCUMENT_COLUMNS))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows are told apart by doc_id and text; of a group the row of least doc_id (null first) stays, once."""
    own = docs.select(*DOCUMENT_COLUMNS, F.xxhash64("doc_id", "text").alias("row"))
    groups = jaccard.near_duplicates(own.select(F.col("row").alias("doc_id"), "text")).select(F.col("doc_id").alias("row"), "component_id").distinct()
    first = own.select("doc_id", "row").join(groups, "row").groupBy("component_id").agg(F.min(F.struct("doc_id", "row")).alias("kept"))
    return own.join(first.select("kept.row"), "row", "left_semi").dropDuplicates(["row"]).select(DOCUMENT_COLUMNS)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs.select(DOCUMENT_COLUMNS))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_lines),
    ("n-gram Jaccard join", drop_near_duplicates),
    ("secret scans", mask_secrets),
    ("best-fit packing", pack_sequences),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to `documents`; each result is written to the shared folder and reread."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        path = stage_path(spark, "pipeline-" + name.replace(" ", "-"))
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    path = stage_path(spark, "pipeline-last")
    STAGES[-1][1](spark, docs, sf_dir).write.parquet(path)
    return spark.read.parquet(path)
