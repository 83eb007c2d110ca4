"""Cost measures of a run, counted where the work is done."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import costmodel
from ..plans.tasks import TaskGroup
from .modes import Joint, make_spec


def sizes(group: TaskGroup) -> list[int]:
    anchor, followers = group.roles()
    return [anchor.k, *[t.k for t in followers]]


def distances(partials: DataFrame) -> int:
    """Distances computed in the iteration, from counter columns, which a retried task does not count twice."""
    return int(partials.agg(F.sum("examined")).first()[0] or 0)


def discard_factor(points: DataFrame, group: TaskGroup, models: dict[str, np.ndarray], guided: str = "nearest") -> dict[str, float]:
    """Distances a point with and without guiding, the share discarded and the saving in percent."""
    ks = sizes(group)
    partials = Joint(layout="nested", guided=guided).partials(points, group, models).persist()
    anchor, followers = group.roles()
    n = int(partials.where(F.col("task") == group.number(followers[0].name)).agg(F.sum("n")).first()[0] or 0)
    examined = distances(partials) - n * ks[0]
    partials.unpersist()
    alpha = costmodel.alpha(examined, n, ks)
    return {"n": n, "anchor": ks[0], "followers": sum(ks[1:]), "alpha": alpha, "guided": costmodel.distances(ks, alpha), "unguided": costmodel.distances(ks), "saving": costmodel.saving_percent(alpha, ks)}


def occupied_cells(labelled: DataFrame, anchor: str, followers: list[str]) -> DataFrame:
    """Distinct (anchor cluster, follower cluster) a follower."""
    rows = labelled.select(F.col(anchor).alias("anchor"), F.inline(F.array(*[F.struct(F.lit(f).alias("follower"), F.col(f).alias("cluster")) for f in followers])))
    return rows.distinct().groupBy("follower").agg(F.count("*").alias("cells"))


def keys_per_partition(labelled: DataFrame, columns: list[str]) -> DataFrame:
    """Combined keys of each partition of the shared modes."""
    part = labelled.withColumn("part", F.spark_partition_id())
    return part.groupBy("part").agg(*[F.count_distinct(c).alias(c) for c in columns])


def spec_of(group: TaskGroup, models, guided: str | None = None):
    return make_spec(group, models, guided)
