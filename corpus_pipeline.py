"""The documents' way through five operators, each stage written and read again.

Every stage judges rows, not ids: ids may be null or repeated, texts null, empty
or of any length. Null and empty texts are scored like others, are near copies of
each other, hold no secrets, count no tokens and have no ids. Other columns,
whatever their names, go through all stages but the last. Empty tables stay empty.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coldom.llm import bpe, mixing, quality, queries, secret_scan, simhash
from coldom.plans.durable import shared_dir


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts (score of 0.3 or more)."""
    return quality.accepted(docs, queries.table(spark, sf_dir, "labels"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies, the one with the smallest id (five-word shingles, similarity of 0.8)."""
    return simhash.one_of_each(docs, words=5, similarity=0.8)


def secret_redaction(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, secrets replaced by a mark."""
    return secret_scan.without_secrets(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents thinned to the domain weights; nothing is repeated after deduplication, so the scarcest domain is kept whole and the others follow it."""
    labelled = queries.domain_labels(queries.table(spark, sf_dir, "labels"), docs)
    return mixing.resampled(docs, labelled, queries.TARGETS, low=0.0, high=1.0)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id, ids, n_tokens, decoded_sha256``: the documents as token ids, and what these decode to."""
    encoded = bpe.encode_documents(docs, queries.tokenizer_path())
    return encoded.select("doc_id", "ids", F.size("ids").alias("n_tokens"), F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("quality classifier", quality_filter),
    ("SimHash near-dedup", near_dedup),
    ("secret scans", secret_redaction),
    ("mixing sources to target weights", source_mix),
    ("BPE encoding and decoding", token_ids),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is written below the shared folder and read by the next."""
    docs = queries.table(spark, sf_dir, "documents")
    root = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{root}/{k}")
        docs = spark.read.parquet(f"{root}/{k}")
    return docs
