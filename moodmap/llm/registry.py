"""The queries of this subpackage, each over its whole tables, and their SQL."""

from __future__ import annotations

import secrets
from collections.abc import Callable

from moodmap import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_bpe, chat_format, dart_minhash, exact_dedup, packing, pii_feistel, quality_rules, secret_scan, token_counts, toxicity
from .common import table

_keys: dict[str, str] = {}


def op1_pii_feistel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The key comes from the session. Without one, a random key holds for this application alone, so nothing can be linked to it later."""
    own = _keys.setdefault(spark.sparkContext.applicationId, f"pii-key-{secrets.token_hex(16)}")
    key = spark.conf.get("spark.moodmap.pii.key", own)
    return pii_feistel.pseudonymised(table(spark, sf_dir, "documents").select("doc_id", "text"), key)


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    ok = "</s>[INST] ok [/INST]"
    added = spark.createDataFrame([(-7, 0, "user", ok), (-7, 1, "assistant", ok)], turns.schema)
    parts = turns.unionByName(added).select("conv_id", "turn", "role", chat_format.text_part(F.col("text")).alias("parts"))
    return chat_format.read_back(chat_format.chat_format(parts))


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op4_dart_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dart_minhash.near_classes(table(spark, sf_dir, "documents")).drop("text_id")


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.secret_report(table(spark, sf_dir, "documents"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(table(spark, sf_dir, "documents")).drop("text_id")


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


QUERIES = (op1_pii_feistel, op2_chat_format, op3_byte_bpe, op4_dart_minhash, op5_quality_rules, op6_packing, op7_secret_scan, op8_toxicity, op9_exact_dedup, op10_token_counts)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {q.__name__: q for q in QUERIES}


def oracle_sql() -> dict[str, str]:
    """Only what SQL can express; the tests hold the others against brute force or the libraries."""
    return {"op2_chat_format": chat_format.SQL, "op5_quality_rules": quality_rules.sql(), "op9_exact_dedup": exact_dedup.SQL}
