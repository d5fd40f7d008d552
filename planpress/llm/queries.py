"""One query for each operator, over its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planpress.llm import decontaminate, digests, mixing, oracles, pii, quality, sharding, simhash, substrings, tokens, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.kept(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")).select(
        "doc_id", F.lit(True).alias("kept"), "log_weight", "n_features", "key"
    )


def op2_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.detect(_table(spark, sf_dir, "documents")).select(
        "doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"
    )


def op3_virtual_slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.place(_table(spark, sf_dir, "documents"), 40)


def op4_seekable_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(_table(spark, sf_dir, "pages"))


def op5_simhash_pigeonring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.components(_table(spark, sf_dir, "documents"))


def op6_quartile_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests.compare_with_next(_table(spark, sf_dir, "documents"))


def op7_systematic_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_table(spark, sf_dir, "documents"))


def op8_interval_expansion(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.removed(_table(spark, sf_dir, "documents"))


def op9_item_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.scan(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op10_context_range_coder(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planpress import _tokenizer_assets

    return tokens.round_trip(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def queries() -> dict:
    own = (
        op1_quality_resampling,
        op2_personal_data,
        op3_virtual_slots,
        op4_seekable_warc,
        op5_simhash_pigeonring,
        op6_quartile_digest,
        op7_systematic_mix,
        op8_interval_expansion,
        op9_item_automaton,
        op10_context_range_coder,
    )
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return oracles.oracle_sql()
