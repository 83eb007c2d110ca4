"""Shared helpers: table access, lineage cuts in the shared folder, connected groups."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="sharedclust-"))
    return context.getCheckpointDir()


#: Rows and bytes of an Arrow batch, of which a worker holds a few copies, and rows of a column batch, which holds whole texts.
BATCH = {
    "spark.sql.execution.arrow.maxRecordsPerBatch": 500,
    "spark.sql.execution.arrow.maxBytesPerBatch": 4 << 20,
    "spark.sql.parquet.columnarReaderBatchSize": 512,
}


def small_batches(spark: SparkSession) -> None:
    """Sets the session's batch limits to BATCH, to bound the memory of executors and workers."""
    for name, most in BATCH.items():
        spark.conf.set(name, str(most))


class Scratch:
    """Written intermediate tables: each `save` cuts the lineage and survives lost executors.

    Tables live under the shared folder and go when dropped, or at the end of the
    session for those that a lazy result still reads. `opened` lists all of a session, so that
    whoever has written a result can clear what it was read from.
    """

    opened: list[Scratch] = []

    def __init__(self, spark: SparkSession, purpose: str):
        self.spark = spark
        self.base = f"{shared_folder(spark).rstrip('/')}/{purpose}-{uuid.uuid4().hex}"
        self.used = 0
        Scratch.opened.append(self)
        atexit.register(self.clear)

    def save(self, frame: DataFrame, name: str = "t") -> DataFrame:
        self.used += 1
        path = f"{self.base}/{name}-{self.used}"
        frame.write.option("compression", "zstd").parquet(path)
        saved = self.spark.read.schema(frame.schema).parquet(path)
        saved.scratch_path = path
        return saved

    def drop(self, saved: DataFrame) -> None:
        self._delete(saved.scratch_path)

    def clear(self) -> None:
        try:
            self._delete(self.base)
        except Exception:  # the session, and with it the file system client, may be gone
            pass

    def _delete(self, path: str) -> None:
        jvm = self.spark.sparkContext._jvm
        place = jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def connected(links: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, component) with the smallest node reachable over (a, b) links.

    Alternates hanging larger neighbours below the smallest neighbour and
    contracting towards it. Every step is a minimum with partial aggregation and
    a join that adaptive execution may split, so a hub with very many links
    never sits in one task; only an edge count and a checksum reach the driver.
    """

    def smallest(edges: DataFrame) -> DataFrame:
        return edges.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))

    def digest(edges: DataFrame):
        return edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()

    edges = scratch.save(
        links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "links"
    )
    before = digest(edges)
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = (
            both.join(smallest(both), "u")
            .where("v > u")
            .select(F.col("v").alias("u"), F.col("m").alias("v"))
            .where("u <> v")
            .distinct()
        )
        grown = scratch.save(large, "large")
        lowest = smallest(grown)
        small = (
            grown.join(lowest, "u")
            .where("v <> m")
            .select(F.col("v").alias("u"), F.col("m").alias("v"))
            .unionByName(lowest.select("u", F.col("m").alias("v")))
            .where("u <> v")
            .distinct()
        )
        next_edges = scratch.save(small, "small")
        scratch.drop(grown)
        scratch.drop(edges)
        edges, after = next_edges, digest(next_edges)
        if after == before:
            break
        before = after
    member = edges.groupBy("u").agg(F.min("v").alias("component")).withColumnRenamed("u", "node")
    return scratch.save(
        member.unionByName(member.select(F.col("component").alias("node"), "component").distinct()), "components"
    )
