"""The registered queries of the training-data operators, and their SQL where there is any."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import bpe, decontamination, pii, quality_rules, secrets, substring_dedup, toxicity, weak_quality
from .common import read_table
from .near_dedup import near_duplicates
from .oracle_sql import ORACLE_SQL
from .sharding import shard_documents


def vocabulary_path() -> str:
    from sharedclust import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_secrets(spark, sf_dir):
    return secrets.secrets_digest(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels")).withColumnRenamed("id", "doc_id")


def op2_toxicity(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents")
    model = toxicity.train(docs, read_table(spark, sf_dir, "labels"))
    return toxicity.toxicity(docs, model).withColumnRenamed("id", "doc_id")


def op3_quality_rules(spark, sf_dir):
    judged = quality_rules.quality_verdicts(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))
    return judged.select(
        F.col("id").alias("doc_id"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rule"
    )


def op4_weak_quality(spark, sf_dir):
    return weak_quality.weak_quality(read_table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def op5_personal_data(spark, sf_dir):
    return pii.personal_data_digest(read_table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def op6_forced_boundary_bpe(spark, sf_dir):
    return bpe.encode_digest(read_table(spark, sf_dir, "documents"), vocabulary_path()).withColumnRenamed("id", "doc_id")


def op7_near_duplicates(spark, sf_dir):
    found = near_duplicates(read_table(spark, sf_dir, "documents"), shingle=2, percent=80)
    return found.select(
        F.col("id").alias("doc_id"),
        "n_shingles",
        F.col("component").alias("component_id"),
        F.coalesce(F.col("id") == F.col("component"), F.lit(True)).alias("kept"),
    )


def op8_repeated_substrings(spark, sf_dir):
    return substring_dedup.remove_repeats(read_table(spark, sf_dir, "documents"), window=200).withColumnRenamed("id", "doc_id")


def op9_kd_shards(spark, sf_dir):
    placed = shard_documents(read_table(spark, sf_dir, "documents"), shards=24)
    return placed.select(
        F.col("id").alias("doc_id"),
        "size",
        "text_crc32",
        F.lit("bytes").alias("law"),
        F.col("shard").cast("int").alias("shard"),
        F.col("slot").cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )


def op10_decontamination(spark, sf_dir):
    judged = decontamination.contaminated_documents(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))
    return judged.withColumnRenamed("id", "doc_id")


def base_secrets(spark, sf_dir):
    """The base counts of op1, which SQL can check."""
    return op1_secrets(spark, sf_dir).select("doc_id", "n_assign", "n_access", "n_hex")


def base_quality(spark, sf_dir):
    """The base statistics of op3, which SQL can check."""
    return op3_quality_rules(spark, sf_dir).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def base_personal_data(spark, sf_dir):
    """The base counts of op5, which SQL can check."""
    return op5_personal_data(spark, sf_dir).select("doc_id", "n_email", "n_ip", "n_card", "n_phone")


QUERIES = {
    "op1_secrets": op1_secrets,
    "op2_toxicity": op2_toxicity,
    "op3_quality_rules": op3_quality_rules,
    "op4_weak_quality": op4_weak_quality,
    "op5_personal_data": op5_personal_data,
    "op6_forced_boundary_bpe": op6_forced_boundary_bpe,
    "op7_near_duplicates": op7_near_duplicates,
    "op8_repeated_substrings": op8_repeated_substrings,
    "op9_kd_shards": op9_kd_shards,
    "op10_decontamination": op10_decontamination,
    "base_secrets": base_secrets,
    "base_quality": base_quality,
    "base_personal_data": base_personal_data,
}

__all__ = ["ORACLE_SQL", "QUERIES", "vocabulary_path"]
