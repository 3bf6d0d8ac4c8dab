"""A corpus pipeline: each stage reads what the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from grainwise.llm import bpe, line_dedup, mixing, near_copies, quality
from grainwise.llm.common import Scratch, table


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Batches for Python of at most ``rows`` texts, here and when the stage's result is written: workers and buffers stay small."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(name))
    spark.conf.set(name, str(rows if now <= 0 else min(now, rows)))


def keep_good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, taught by ``labels``, scores at its threshold or above."""
    small_batches(spark)
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def drop_shared_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the lines that a smaller doc_id holds; ``n_chars`` follows the text where there is one."""
    return line_dedup.with_lengths(line_dedup.dedup_lines(docs).select(*docs.columns))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the smallest doc_id, of each group of near copies: runs of five words, Jaccard similarity 0.8 or more."""
    small_batches(spark)
    return near_copies.drop_near_copies(docs, spark)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's target asks for."""
    return mixing.mix_documents(docs, spark)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids, ids_sha256, decoded_sha256)."""
    small_batches(spark)
    return bpe.encode_rows(docs, bpe.public_path())


STAGES = [
    ("quality classifier", keep_good_documents),
    ("line dedup", drop_shared_lines),
    ("SimHash near-dedup", drop_near_copies),
    ("mixing sources", mix_sources),
    ("BPE encoding", encode),
]
#: A trained model and a tokenizer are beyond SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each stage's result is written as Parquet, and what is read back is the next one's docs."""
    docs, scratch, before = table(spark, sf_dir, "documents"), Scratch(spark), None
    for k, (_, stage) in enumerate(STAGES):
        docs = scratch.keep(stage(spark, docs, sf_dir), f"stage{k}")
        if before:
            scratch.drop(before)
        before = f"stage{k}"
    return docs
