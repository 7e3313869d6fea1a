"""Corpus pipeline: five stages over documents, each written and read again as the next one's input."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubegauge.llm.byte_bpe import encode_texts, public_vocabulary
from cubegauge.llm.common import read_table, staged
from cubegauge.llm.decontamination import remove_contaminated
from cubegauge.llm.language_id import drop_rejected
from cubegauge.llm.near_duplicates import keep_one_per_group
from cubegauge.llm.secrets import redact_secrets


def tell_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents whose language cannot be told."""
    return drop_rejected(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the document of the smallest doc_id of each group of near copies."""
    return keep_one_per_group(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold ten consecutive words of a benchmark item, or a shorter item whole."""
    return remove_contaminated(docs, read_table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace secrets by a mark; every document stays."""
    return redact_secrets(docs)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Encode whole texts; ids, their count, and hashes of ids and of the decoded bytes.

    The table of frequent words is smaller than alone, since the driver still holds what earlier stages left.
    """
    path, pattern = public_vocabulary()
    coded = encode_texts(docs, path, pattern, with_ids=True, keep="doc_id", frequent_bytes=16 << 20)
    return coded.select(F.col("row").alias("doc_id"), "n_tokens", "ids", "ids_sha256", "decoded_sha256")


STAGES = [
    ("language_id", tell_language),
    ("near_duplicates", drop_near_copies),
    ("decontamination", decontaminate),
    ("secret_scan", mask_secrets),
    ("byte_bpe", tokenize),
]

#: Language prediction, shingle components and merges are beyond SQL; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
