"""SQL entry points: scripts that cluster a table or view, and a table function that lists the nearest centroids of a row.

Clustering is no table function: one would get the whole table in a single worker.
"""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..plans import lloyd
from ..plans.statement import parse


@udtf(returnType="cluster int, distance double")
class NearestK:
    """nearest_k(point array<double>, centroids JSON, k): the k nearest centroids of a point."""

    def eval(self, point: list, centroids: str, k: int):
        places = json.loads(centroids)
        far = sorted((sum((a - b) ** 2 for a, b in zip(point, c, strict=True)), i) for i, c in enumerate(places))
        for d, i in far[:k]:
            yield i, d**0.5


def register(spark: SparkSession) -> None:
    spark.udtf.register("nearest_k", NearestK)


def execute(spark: SparkSession, script: str, mode: str = "auto"):
    """Runs a script of clustering statements on a table or view of the session."""
    name, group = parse(script)
    return lloyd.run(spark.table(name), group, mode)
