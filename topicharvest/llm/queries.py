"""The registered queries of the training-data operators, and their SQL where it can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import pseudonym_key, table
from .encoding import encode
from .packing import pack
from .pii import mask
from . import fingerprints, jaccard, lm, quality_model, quality_rules, sharding
from .token_counts import count_tokens


def op4_speculative_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"), "word_bpe_49k.json", digests=True)


def op6_heap_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"), "byte_bpe_50k.json", 512)


def op8_lexical_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"), "byte_bpe_50k.json", 2048, 1)


def op1_closed_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprints(table(spark, sf_dir, "documents"))


#: Bytes of text that a shard holds at most.
SHARD_LIMIT = 1 << 20


def op2_extendible_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign(table(spark, sf_dir, "documents"), SHARD_LIMIT)


def op3_vertical_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.join(table(spark, sf_dir, "documents"), 4, 85)


def op5_positive_unlabelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_model.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_log_bilinear(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(table(spark, sf_dir, "documents"))


def op7_feistel_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mask(table(spark, sf_dir, "documents"), pseudonym_key(spark)).select("doc_id", "text", F.col("_n_values").alias("n_values"))


def op9_adaptive_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_closed_syncmers, op2_extendible_sharding, op3_vertical_jaccard, op4_speculative_bpe, op5_positive_unlabelled, op6_heap_token_counts, op7_feistel_pseudonyms, op8_lexical_packing, op9_adaptive_rules, op10_log_bilinear, pipeline)}


def oracle_sql() -> dict[str, str]:
    return {"op2_extendible_sharding": sharding.oracle(SHARD_LIMIT), "op9_adaptive_rules": quality_rules.oracle()}
