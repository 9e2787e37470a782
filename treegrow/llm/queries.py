"""The registered queries of the training-data operators, and their SQL where there is any."""

from __future__ import annotations

from treegrow import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.llm import anisotropic, bpe, jaccard, lines, packing, pivots, resampling, secrets, token_ledger, toxicity
from treegrow.llm.common import cut, stage_path, table

TOKENIZER = _tokenizer_assets.path("word_bpe_49k.json")


def op1_importance_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return resampling.resample(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_bin_slack_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), TOKENIZER)


def op3_fuzzy_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.line_groups(table(spark, sf_dir, "documents"), short=True)


def op4_anisotropic_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return anisotropic.search(table(spark, sf_dir, "embeddings"), every=50, k=5)


def op9_pivot_top_products(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pivots.top_products(table(spark, sf_dir, "embeddings"), every=100, k=10)


def op5_secret_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(table(spark, sf_dir, "documents"))


def op6_token_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three batches over all documents, one of them sent twice: inserts of two tokenizer versions, the
    removal of exact copies (texts that a smaller doc_id has too), and revised counts of the rest that
    add each document's end token."""
    docs = table(spark, sf_dir, "documents")
    counts = cut(token_ledger.token_counts(docs, {"words-1": None, "word-bpe-49k-1": TOKENIZER}))
    marks = docs.select("doc_id", F.xxhash64("text").alias("h"))
    first = marks.groupBy("h").agg(F.min("doc_id").alias("first"))
    copies = cut(marks.join(first, "h").where("doc_id > first").select("doc_id").distinct())
    gone, stays = counts.join(copies, "doc_id", "left_semi"), counts.join(copies, "doc_id", "left_anti")
    ledger = token_ledger.Ledger(spark, stage_path(spark, "token-ledger"))
    ledger.commit("0-insert", token_ledger.inserts(counts))
    ledger.commit("1-delete", token_ledger.deletes(gone))
    ledger.commit("0-insert", token_ledger.inserts(counts))
    ledger.commit("2-revise", token_ledger.revisions(stays.withColumn("new", F.col("n_tokens") + 1), "new"))
    return ledger.totals()


def op7_speculative_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digest_documents(table(spark, sf_dir, "documents"), TOKENIZER)


def op8_jaccard_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.near_duplicates(table(spark, sf_dir, "documents"))


def op10_toxicity_grammar(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def queries():
    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {"op5_secret_ownership": secrets.oracle()}
