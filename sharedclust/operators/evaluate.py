"""Measures of results: sizes, density, agreement with labels, equality of models."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def describe(labelled: DataFrame, cluster: str, distance: str) -> DataFrame:
    """(cluster, n, mean_dist, radius, density): density is the count over the mean distance."""
    return labelled.groupBy(cluster).agg(
        F.count("*").alias("n"), F.avg(distance).alias("mean_dist"), F.max(distance).alias("radius"), (F.count("*") / F.avg(distance)).alias("density")
    )


def contingency(labelled: DataFrame, one: str, two: str) -> DataFrame:
    return labelled.groupBy(one, two).agg(F.count("*").alias("n"))


def agreement(labelled: DataFrame, one: str, two: str) -> DataFrame:
    """(adjusted_rand, purity) of two labellings, from the contingency table."""
    pairs = lambda c: F.col(c) * (F.col(c) - 1) / 2.0
    table = contingency(labelled, one, two)
    rows = table.groupBy(one).agg(F.sum("n").alias("t"), F.max("n").alias("top"))
    both = table.agg(F.sum(pairs("n")).alias("same"), F.sum("n").alias("all"))
    r = rows.agg(F.sum(pairs("t")).alias("r"), F.sum("top").alias("top"))
    c = table.groupBy(two).agg(F.sum("n").alias("t")).agg(F.sum(pairs("t")).alias("c"))
    one_row = both.join(F.broadcast(r)).join(F.broadcast(c))
    chance = F.col("r") * F.col("c") / (F.col("all") * (F.col("all") - 1) / 2.0)
    return one_row.select(
        ((F.col("same") - chance) / F.nullif((F.col("r") + F.col("c")) / 2.0 - chance, F.lit(0.0))).alias("adjusted_rand"), (F.col("top") / F.col("all")).alias("purity")
    )


def best(found, by: str = "rss") -> str:
    """The task whose last entry has the least value; of equal ones the first."""
    last = {h["task"]: h for h in found.history}
    return min(last.values(), key=lambda h: h[by])["task"]


def same_models(a, b) -> float:
    """The largest difference of a coordinate between two model sets; 0 for equal bits."""
    return max((float(np.abs(a.models[n] - b.models[n]).max()) for n in a.models if len(a.models[n])), default=0.0)
