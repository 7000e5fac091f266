"""The registered queries of the operators, each over its whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coldom.llm import bpe, media, mixing, multi_index, prefix_tokens, quality, secret_scan, simhash, suffix_dedup, toxicity

TOKENIZER = "word_bpe_49k.json"


def tokenizer_path() -> str:
    from coldom import _tokenizer_assets

    return _tokenizer_assets.path(TOKENIZER)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


#: Domains: the language of documents labelled good, and the rest. Weights of a balanced mix, and the least rate of a document in a mix that only leans towards them.
TARGETS = {"en": 0.4, "de": 0.2, "fr": 0.2, "es": 0.2, "poor": 0.0}
PIPELINE_LOW = 0.9


def domain_labels(labels: DataFrame, docs: DataFrame) -> DataFrame:
    """``doc_id, domain`` of the labelled documents."""
    domain = F.when(F.col("quality") == 1, F.col("lang")).when(F.col("quality") == 0, F.lit("poor"))
    own = labels.select("doc_id", "quality").where("quality is not null")
    return own.join(docs.select("doc_id", "lang"), "doc_id").select("doc_id", domain.alias("domain")).where(F.col("domain").isNotNull())


def op2_soft_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return mixing.mixed(docs, domain_labels(table(spark, sf_dir, "labels"), docs), TARGETS)


def op3_prefix_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefix_tokens.token_counts(table(spark, sf_dir, "documents"), tokenizer_path())


def op4_suffix_family_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"), with_text=True)
    return found.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", (F.col("n_removed") > 0).alias("repeats"), "kept_text")


def op5_noisy_channel_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_covering_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op7_inverted_multi_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return multi_index.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op8_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encoded_digests(table(spark, sf_dir, "documents"), tokenizer_path())


def op9_secret_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan_report(table(spark, sf_dir, "documents"))


def op10_media_tar_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.media_columns(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_quality_trees, op2_soft_mixing, op3_prefix_token_counts, op4_suffix_family_dedup, op5_noisy_channel_toxicity, op6_covering_simhash, op7_inverted_multi_index, op8_bpe_round_trip, op9_secret_forest, op10_media_tar_shards)}
ORACLES: dict[str, str] = {}
