"""The corpus pipeline: each stage works on all that the one before it kept.

run(spark, sf_dir) applies STAGES to `documents`, writing each stage's rows as Parquet in
the shared folder and reading them again. ORACLE_SQL is None: the first stage's learned
rules, and the encoding, are beyond SQL; tests compare the stages with brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sharedclust.llm import bpe, decontamination, near_dedup, pii, quality_rules
from sharedclust.llm.common import Scratch, read_table
from sharedclust.llm.queries import vocabulary_path

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _numbered(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """`docs`, written with a number of its own for each row, so that rows are told apart whatever their ids."""
    return Scratch(spark, "numbered").save(docs.select(*COLUMNS, F.monotonically_increasing_id().alias("row")), "rows")


def _without(rows: DataFrame, numbers: DataFrame) -> DataFrame:
    return rows.join(numbers, "row", "left_anti").select(*COLUMNS)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule or a learned rule rejects go; each row is judged by its own text."""
    judged = quality_rules.quality_verdicts(docs, read_table(spark, sf_dir, "labels"), keep=COLUMNS)
    return judged.where("kept").select("kept_row.*")


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies (five-word shingles, 0.8) stays: the one with the smallest id, null last.

    Texts without words have no copies, and all stay.
    """
    rows = _numbered(spark, docs)
    found = near_dedup.near_duplicates(rows, id_col="row", shingle=5, percent=80).select(F.col("id").alias("row"), "component")
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "row")
    grouped = found.join(rows.select("row", "doc_id"), "row").select("component", "row", order.alias("place"))
    scratch = Scratch(spark, "copies")
    first = grouped.groupBy("component").agg(F.min("place").alias("first"), F.count("*").alias("members")).where("members > 1")
    # Written before it is joined, so that a group of very many copies meets it in a plain shuffle, which adaptive execution splits.
    first = scratch.save(first.select("component", F.col("first.row").alias("stays")), "first")
    copies = scratch.save(grouped.join(first, "component").where("row <> stays").select("row"), "copies")
    return _without(rows, copies)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go; each row is judged by its own text."""
    rows = _numbered(spark, docs)
    held = decontamination.contamination(rows, read_table(spark, sf_dir, "benchmark"), id_col="row")
    return _without(rows, Scratch(spark, "held").save(held.select(F.col("id").alias("row")).distinct(), "held"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data in the texts is replaced by its kind in brackets."""
    return pii.redacted_rows(docs.select(*COLUMNS)).withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast("long"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The ids of each text, and whether decoding them gives the text back."""
    found = bpe.encode_rows(docs.select(*COLUMNS), vocabulary_path())
    return found.select("doc_id", "lang", "source", "n_chars", F.size("ids").cast("long").alias("n_tokens"), "ids", "restored")


STAGES = [
    ("quality_rules", quality),
    ("near_duplicates", near_copies),
    ("decontamination", decontaminate),
    ("personal_data", personal_data),
    ("encoding", encode),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs, before = read_table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        known = len(Scratch.opened)
        docs = scratch.save(stage(spark, docs, sf_dir), name)
        for used in Scratch.opened[known:]:
            used.clear()
        if before is not None:
            scratch.drop(before)
        before = docs
    return docs
