"""Centroids from partial sums. Merges of a partition's sums go through decimals, so 10**13 rows do not overflow.

The modes that sum by expressions add up longs: a sum of one cluster beyond 2**63 (8.8 * 10**12 points at the
grid's end) is an error there, not a wrong result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.tasks import TaskGroup
from .modes import LIMB


def _merged(partials: DataFrame, *keys: str) -> DataFrame:
    values = [c for c in partials.columns if c not in ("anchor", "task", "cluster")]
    return partials.groupBy(*keys).agg(*[F.sum(F.col(v).cast("decimal(28,0)")).alias(v) for v in values])


def finish(partials: DataFrame) -> DataFrame:
    """Totals by task and cluster, for modes without an anchor."""
    return _merged(partials, "task", "cluster")


def merge_partials(partials: DataFrame) -> DataFrame:
    """Totals of the followers over all anchor clusters: sums and counts add up, means would not."""
    return _merged(partials, "task", "cluster")


def joint(partials: DataFrame, group: TaskGroup, total_from: str | None = None) -> DataFrame:
    """Totals of all tasks from a joint mode: the followers' over the anchor's clusters, and the anchor's
    from one follower alone, the carrier, as each point is in exactly one cluster of it."""
    anchor, followers = group.roles()
    if not followers:
        return finish(partials)
    source = group.number(total_from or followers[0].name)
    of_anchor = _merged(partials.where(F.col("task") == source), "anchor").select(
        F.lit(group.number(anchor.name)).alias("task"), F.col("anchor").alias("cluster"), *[c for c in partials.columns if c not in ("anchor", "task", "cluster")]
    )
    return merge_partials(partials).unionByName(of_anchor.withColumn("examined", F.lit(0).cast("decimal(38,0)")))


def joint_rows(partials: DataFrame, group: TaskGroup) -> list[dict]:
    """As `joint`, for few cells: one row an anchor cluster and follower cluster comes to the driver and is merged here."""
    anchor, followers = group.roles()
    first, source = group.number(anchor.name), group.number(followers[0].name)
    values = [c for c in partials.columns if c not in ("anchor", "task", "cluster")]
    out: dict[tuple[int, int], dict] = {}
    for r in _merged(partials, "anchor", "task", "cluster").toArrow().to_pylist():
        for key, counts in (((r["task"], r["cluster"]), True), ((first, r["anchor"]), False)):
            if key[0] == first and r["task"] != source:
                continue
            row = out.setdefault(key, {"task": key[0], "cluster": key[1]} | dict.fromkeys(values, 0))
            for v in values:
                row[v] += int(r[v]) if counts or v != "examined" else 0
    return list(out.values())


def totals(partials: DataFrame, group: TaskGroup) -> DataFrame:
    return joint(partials, group) if len(group.tasks) > 1 and partials.where("anchor is not null").limit(1).count() else finish(partials)


def centroids(total: DataFrame, group: TaskGroup) -> DataFrame:
    """(task, cluster, n, c0..): means over the union attributes in 0..1, null where a task lacks one."""
    union = group.union_attributes()
    held = {j: [i for i, t in enumerate(group.tasks) if a in t.attributes] for j, a in enumerate(union)}
    mean = lambda j: F.when(F.col("task").isin(held[j]), F.col(f"s{j}").cast("double") / F.col("n").cast("double") / F.lit(1048576.0))
    return total.select("task", "cluster", F.col("n").cast("long").alias("n"), *[mean(j).alias(f"c{j}") for j in range(len(union))])


def update(rows, group: TaskGroup, models: dict[str, np.ndarray], empty: str = "keep") -> tuple[dict[str, np.ndarray], dict[str, np.ndarray]]:
    """(new centroids, counts) from collected totals. empty: an unused centroid stays (keep) or goes (drop)."""
    union = group.union_attributes()
    out, counts = {}, {}
    found = {(r["task"], r["cluster"]): r for r in rows}
    for i, t in enumerate(group.tasks):
        places = t.places(union)
        new, n = np.array(models[t.name], float), np.zeros(len(models[t.name]), np.int64)
        for c in range(len(new)):
            r = found.get((i, c))
            if r is not None and r["n"] > 0:
                n[c] = int(r["n"])
                new[c] = [float(int(r[f"s{j}"])) / float(n[c]) for j in places]
        if empty == "drop":
            new, n = new[n > 0], n[n > 0]
        elif empty not in ("keep", "reseed_farthest"):
            raise ValueError(f"unknown policy {empty}")
        out[t.name], counts[t.name] = new, n
    return out, counts


def residuals(rows, group: TaskGroup, models: dict[str, np.ndarray]) -> dict[str, float]:
    """Sum of squared lengths of each task's points to the given centroids, in 0..1 units, from exact sums."""
    union, out = group.union_attributes(), {t.name: 0.0 for t in group.tasks}
    for r in rows:
        t = group.tasks[r["task"]]
        q = (int(r["q_hi"]) << LIMB) + int(r["q_lo"]) if r["q_hi"] is not None else 0
        c, n = models[t.name][r["cluster"]], int(r["n"])
        cross = sum(float(v) * float(int(r[f"s{j}"])) for v, j in zip(c, t.places(union), strict=True))
        out[t.name] += (float(q) - 2 * cross + n * float((c * c).sum())) / 2**40
    return out
