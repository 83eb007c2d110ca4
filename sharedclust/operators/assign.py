"""Cluster assignment as Spark expressions, exhaustive or guided."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import guide as G
from ..functions.metrics import METRICS


def exhaustive(attributes: Sequence[str], centroids: np.ndarray, metric: str = "euclidean") -> Column:
    """struct<d, c>: the least rank value and, of equal ones, the lowest cluster."""
    x = [F.col(a).cast("double") for a in attributes]
    form = METRICS[metric].column
    options = [F.struct(form(x, row).alias("d"), F.lit(i).alias("c")) for i, row in enumerate(centroids)]
    return F.least(*options) if len(options) > 1 else options[0]


def label(attributes: Sequence[str], centroids: np.ndarray, metric: str = "euclidean") -> Column:
    return exhaustive(attributes, centroids, metric)["c"]


def second_nearest(attributes: Sequence[str], centroids: np.ndarray, metric: str = "euclidean") -> Column:
    """struct<d, c> of the runner-up."""
    x = [F.col(a).cast("double") for a in attributes]
    options = F.array_sort(F.array(*[F.struct(METRICS[metric].column(x, row).alias("d"), F.lit(i).alias("c")) for i, row in enumerate(centroids)]))
    return F.get(options, 1)


def guide_rows(spark, table: G.GuideTable, followers: np.ndarray) -> DataFrame:
    """The guide as a table, one row an anchor centroid: its order of the followers, their gaps and positions."""
    rows = [(i, [int(s) for s in table.order[i]], [float(x) for x in table.gap[i]], [[float(v) for v in followers[s]] for s in table.order[i]]) for i in range(len(table.gap))]
    return spark.createDataFrame(rows, "anchor int, ordered array<int>, gaps array<double>, places array<array<double>>")


def guided_sql(points: DataFrame, anchors: np.ndarray, followers: np.ndarray, attributes: Sequence[str], metric: str = "euclidean") -> DataFrame:
    """`points` with anchor, cluster and examined: the follower is sought among the survivors only.

    The guide has one row an anchor centroid, so it is broadcast, and the survivors are a slice.
    """
    form = METRICS[metric]
    if metric != "euclidean":
        G.require_metric(metric)
    table = G.build(anchors, followers, metric)
    found = points.withColumn("found", exhaustive(attributes, anchors, metric))
    radius = F.sqrt("found.d") if metric == "euclidean" else F.acos(-F.col("found.d")) if metric == "angular" else F.col("found.d")
    found = found.withColumns({"anchor": F.col("found.c"), "limit": 2 * radius * (1 + G.SLACK) + G.SLACK}).drop("found")
    guide = F.broadcast(guide_rows(points.sparkSession, table, followers))
    joined = found.join(guide, "anchor").withColumn("examined", F.size(F.filter("gaps", lambda y: y <= F.col("limit"))).cast("long"))
    x = [F.col(a).cast("double") for a in attributes]

    def rank(at: Column) -> Column:
        place = F.get("places", at)
        if metric in ("euclidean", "manhattan", "chebyshev"):
            parts = [v - F.get(place, j) for j, v in enumerate(x)]
            parts = [p * p if metric == "euclidean" else F.abs(p) for p in parts]
            out = parts[0]
            for p in parts[1:]:
                out = F.greatest(out, p) if metric == "chebyshev" else out + p
            return out
        raise ValueError(f"no array form of {metric}: {form}")

    options = F.transform(F.sequence(F.lit(0), F.col("examined").cast("int") - 1), lambda at: F.struct(rank(at).alias("d"), F.get("ordered", at).alias("c")))
    return joined.withColumn("cluster", F.array_min(options)["c"]).drop("ordered", "gaps", "places", "limit")


def joint_columns(points: DataFrame, group, models: dict[str, np.ndarray]) -> DataFrame:
    """`points` with one column a{number} a task and `examined`, the distances over all tasks."""
    columns = {f"a{i}": label(t.attributes, models[t.name], t.metric) for i, t in enumerate(group.tasks)}
    return points.withColumns(columns | {"examined": F.lit(sum(len(models[t.name]) for t in group.tasks)).cast("long")})


def survivors(points: DataFrame, anchors: np.ndarray, followers: np.ndarray, attributes: Sequence[str]) -> DataFrame:
    """One row a point and surviving follower centroid, as a range join on gap <= limit in its array form."""
    guided = guided_sql(points, anchors, followers, attributes)
    table = G.build(anchors, followers)
    lists = F.broadcast(guide_rows(points.sparkSession, table, followers).select("anchor", "ordered"))
    return guided.join(lists, "anchor").withColumn("survivor", F.explode(F.slice("ordered", F.lit(1), F.col("examined").cast("int")))).drop("ordered")
