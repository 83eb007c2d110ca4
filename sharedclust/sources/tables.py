"""Readers and writers. Projections and filters that follow reach the scan."""

from __future__ import annotations

import json
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, folder: str, name: str, columns: Sequence[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, path: str, form: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """parquet, orc, csv, json or text files."""
    reader = spark.read.format(form).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def stream(spark: SparkSession, path: str, schema: str, form: str = "parquet", files: int = 1) -> DataFrame:
    """A folder of files as a stream, some files a batch."""
    return spark.readStream.format(form).schema(schema).option("maxFilesPerTrigger", files).load(path)


def rate(spark: SparkSession, rows: int = 100) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows).load()


def write_models(clusters: DataFrame, path: str) -> None:
    """Centroids by task, as the driver loop leaves them."""
    clusters.write.mode("overwrite").partitionBy("task").parquet(path)


def read_models(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def models_to_json(models: dict[str, Sequence[Sequence[float]]]) -> str:
    return json.dumps({name: [list(map(float, row)) for row in rows] for name, rows in models.items()}, sort_keys=True)


def models_from_json(text: str) -> dict[str, list[list[float]]]:
    return json.loads(text)


def event_log(spark: SparkSession, path: str) -> DataFrame:
    """Task metrics of an application's event log: stage, shuffle and input bytes, spill and run time of each task."""
    lines = spark.read.text(path).where(F.col("value").contains('"SparkListenerTaskEnd"'))
    at = lambda p: F.get_json_object("value", p)
    m = "$['Task Metrics']"
    return lines.select(
        at("$['Stage ID']").cast("int").alias("stage"),
        at(f"{m}['Executor Run Time']").cast("long").alias("run_ms"),
        at(f"{m}['Input Metrics']['Bytes Read']").cast("long").alias("bytes_read"),
        at(f"{m}['Shuffle Write Metrics']['Shuffle Bytes Written']").cast("long").alias("shuffle_written"),
        at(f"{m}['Shuffle Write Metrics']['Shuffle Records Written']").cast("long").alias("records_written"),
        (at(f"{m}['Shuffle Read Metrics']['Remote Bytes Read']").cast("long") + at(f"{m}['Shuffle Read Metrics']['Local Bytes Read']").cast("long")).alias("shuffle_read"),
        at(f"{m}['Disk Bytes Spilled']").cast("long").alias("spilled"),
    )


def job_groups(spark: SparkSession, path: str) -> DataFrame:
    """(stage, group) of an application's event log: the job group that each stage was submitted for."""
    lines = spark.read.text(path).where(F.col("value").contains('"SparkListenerJobStart"'))
    job = F.from_json("value", "`Stage IDs` array<int>, Properties map<string, string>")
    jobs = lines.select(job.alias("job")).select(F.explode("job.`Stage IDs`").alias("stage"), F.element_at("job.Properties", F.lit("spark.jobGroup.id")).alias("group"))
    return jobs.where("group is not null").groupBy("stage").agg(F.min("group").alias("group"))


def measured_bytes(spark: SparkSession, path: str) -> DataFrame:
    """Bytes scanned and shuffled, records shuffled, and the balance of the reducers, by job group of an event log."""
    tasks = event_log(spark, path).join(job_groups(spark, path), "stage")
    reading = F.when(F.col("shuffle_read") > 0, F.col("shuffle_read"))
    sums = [F.sum(c).alias(c) for c in ("bytes_read", "records_written", "shuffle_written", "shuffle_read", "spilled")]
    return tasks.groupBy("group").agg(*sums, (F.max(reading) / F.avg(reading)).alias("balance"))


def reducer_balance(tasks: DataFrame) -> DataFrame:
    """Largest over mean shuffle input of each stage that reads a shuffle."""
    reading = tasks.where("shuffle_read > 0").groupBy("stage").agg(F.max("shuffle_read").alias("largest"), F.avg("shuffle_read").alias("mean"))
    return reading.withColumn("balance", F.col("largest") / F.col("mean"))
