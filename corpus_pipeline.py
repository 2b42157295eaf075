"""A training corpus from ``documents``: quality rules, exact dedup, near-dedup, secret scans, packing.

Each stage gets what its predecessor wrote. Quality rules drop documents; exact and
near-dedup keep one row of each group; secret scans replace secrets in texts by a
mark; packing returns the pieces of the sequences.
"""

from __future__ import annotations

from moodmap import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from moodmap.llm import dart_minhash, exact_dedup, packing, quality_rules, secret_scan
from moodmap.llm.common import staged, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.filtered(docs, table(spark, sf_dir, "labels"))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.deduplicated(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return dart_minhash.one_of_each(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secret_scan.redacted(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.packed(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("quality rules", quality), ("exact dedup", exact), ("near dedup", near), ("secret scans", secrets), ("packing", pack)]

#: SQL cannot express near-dedup by hashes, the tokenizer and the packing; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
