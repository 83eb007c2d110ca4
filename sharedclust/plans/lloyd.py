"""The iteration loop. Each iteration is a plan from the source; only centroids pass from one to the next."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame

from ..operators import recalc, seeding
from ..operators.modes import Hybrid, Isolated, Joint, ScanMerged
from ..operators.relational import mixed_partials
from . import planner
from .tasks import TaskGroup, validate

MODES = {
    "isolated": Isolated(),
    "isolated_raw": Isolated(combine=False),
    "isolated_cached": Isolated(cache=True),
    "isolated_concurrent": Isolated(concurrent=True),
    "isolated_arrow": Isolated(kernel="arrow"),
    "scan_merged": ScanMerged(),
    "scan_merged_raw": ScanMerged(combine=False),
    "scan_merged_arrow": ScanMerged(kernel="arrow"),
    "joint_cells": Joint(),
    "joint_raw": Joint(combine=False),
    "joint_nested": Joint(layout="nested"),
    "joint_guided": Joint(layout="nested", guided="nearest"),
    "joint_auto": Joint(layout="nested", guided="auto"),
    "joint_dense": Joint(layout="dense"),
    "hybrid": Hybrid(),
    "hybrid_auto": Hybrid(guided="auto"),
    "hybrid_unguided": Hybrid(guided=None),
}


#: Cells (k of the anchor times the ks of the followers) that are merged in the driver; beyond, by a second grouping.
DRIVER_CELLS = 100_000


@dataclass
class ClusterModelSet:
    """models: centroids of each task in grid units; counts: points of each cluster; history: one entry an iteration and task;
    aggregates: the rows of the group's relational grouping, if it has one."""

    group: TaskGroup
    models: dict[str, np.ndarray]
    counts: dict[str, np.ndarray] = field(default_factory=dict)
    iterations: dict[str, int] = field(default_factory=dict)
    history: list[dict] = field(default_factory=list)
    seconds: float = 0.0
    aggregates: DataFrame | None = None

    def rows(self) -> list[tuple]:
        """(task, cluster, n, c0..) over the union attributes, in 0..1."""
        union, out = self.group.union_attributes(), []
        for i, t in enumerate(self.group.tasks):
            for c, row in enumerate(self.models[t.name]):
                value = dict(zip(t.attributes, row / 2**20, strict=True))
                n = self.counts.get(t.name)
                out.append((i, c, int(n[c]) if n is not None else 0, *[float(value[a]) if a in value else None for a in union]))
        return out

    def clusters(self, spark) -> DataFrame:
        width = len(self.group.union_attributes())
        return spark.createDataFrame(self.rows(), "task int, cluster int, n long, " + ", ".join(f"c{j} double" for j in range(width)))

    def shift(self, name: str) -> list[float]:
        return [h["shift"] for h in self.history if h["task"] == name]


def _lengths(old: np.ndarray, new: np.ndarray) -> float:
    return float(np.sqrt((((old - new) / 2**20) ** 2).sum(axis=1)).sum()) if old.shape == new.shape else float("inf")


def start(points: DataFrame, group: TaskGroup) -> dict[str, np.ndarray]:
    return seeding.seeds_of(points, group.tasks)


def run(
    points: DataFrame,
    group: TaskGroup,
    mode: str | object = "auto",
    models: dict[str, np.ndarray] | None = None,
    max_iter: int | None = None,
    empty: str = "keep",
    on_anchor_done: str = "repick",
) -> ClusterModelSet:
    """Lloyd iterations of all tasks until each meets its stop rule; finished tasks leave the scan.

    on_anchor_done: "repick" picks another anchor when the anchor's task is done, "freeze" keeps it
    in the scan with the centroids that it ended with, as a guide.
    """
    validate(points, group)
    models = dict(models) if models else start(points, group)
    if any(not len(m) for m in models.values()):
        return ClusterModelSet(group, models, iterations={t.name: 0 for t in group.tasks})
    if mode == "auto":
        group, plan = planner.plan(points, group, models)
        group = replace(group, anchor=plan.anchor, carrier=plan.carrier)
        mode = {"isolated": Isolated(), "hybrid": Hybrid(guided=plan.guided), "joint": Joint(layout=plan.layout, guided=plan.guided)}[plan.mode]
    chosen = MODES[mode] if isinstance(mode, str) else mode
    anchor, followers = group.roles()
    if isinstance(chosen, Joint) and followers and (anchor.stop.rss or anchor.stop.rss_relative) and set(anchor.attributes) != set(followers[0].attributes):
        chosen = Hybrid(guided=chosen.guided)  # the anchor's residuals would need its squares beside the carrier's
    cached = points.persist() if getattr(chosen, "cache", False) else None
    out = ClusterModelSet(group, models, iterations={t.name: 0 for t in group.tasks})
    active, began, frozen = [t.name for t in group.tasks], time.monotonic(), None
    rss_before: dict[str, float | None] = dict.fromkeys(active)
    while active:
        names = active if frozen is None else [t.name for t in group.tasks if t.name in (*active, frozen)]
        current = group.only(names)
        if group.aggregates and out.aggregates is None:
            out.aggregates, partials = mixed_partials(points, current, out.models, *group.aggregates)
            rows = recalc.finish(partials).collect()
        else:
            rows = _iterate(points, current, out.models, chosen)
        new, counts = recalc.update(rows, current, {n: out.models[n] for n in names}, empty)
        rss = recalc.residuals(rows, current, out.models)
        examined = sum(int(r["examined"] or 0) for r in rows)
        if empty == "reseed_farthest":
            new = _reseed(points, current, new, counts)
        done = []
        for name in list(active):
            t = group[name]
            moved = _lengths(out.models[name], new[name])
            out.iterations[name] += 1
            out.history.append({"task": name, "iteration": out.iterations[name], "shift": moved, "rss": rss[name], "examined": examined, "seconds": time.monotonic() - began})
            limit = min(t.stop.max_iter, max_iter) if max_iter else t.stop.max_iter
            if t.stop.met(out.iterations[name], moved, rss[name], rss_before[name]) or out.iterations[name] >= limit:
                done.append(name)
            rss_before[name] = rss[name]
            out.models[name], out.counts[name] = new[name], counts[name]
        if on_anchor_done == "freeze" and len(active) > len(done):
            first = current.roles()[0].name
            frozen = first if first in done or first == frozen else frozen
        active = [n for n in active if n not in done]
    out.seconds = time.monotonic() - began
    if cached is not None:
        cached.unpersist()
    return out


def _iterate(points, group, models, mode):
    """The collected totals of one iteration: one row a task and cluster."""
    if isinstance(mode, Isolated) and len(group.tasks) > 1:

        def one(i):
            t = group.tasks[i]
            if mode.concurrent:  # a pool a task, where the scheduler is fair
                points.sparkSession.sparkContext.setLocalProperty("spark.scheduler.pool", t.name)
            single = TaskGroup([t])
            total = recalc.finish(mode.partials(points, single, models)).collect()
            places = [group.union_attributes().index(a) for a in t.attributes]
            wide = len(group.union_attributes())
            rows = []
            for r in total:
                row = r.asDict() | {"task": i}
                sums = {f"s{j}": 0 for j in range(wide)} | {f"s{p}": r[f"s{k}"] for k, p in enumerate(places)}
                rows.append(row | sums)
            return rows

        numbers = range(len(group.tasks))
        if mode.concurrent:
            with ThreadPoolExecutor(len(group.tasks)) as pool:
                parts = list(pool.map(one, numbers))
        else:
            parts = [one(i) for i in numbers]
        return [r for p in parts for r in p]
    partials = mode.partials(points, group, models)
    if isinstance(mode, Joint) and len(group.tasks) > 1:
        anchor, followers = group.roles()
        if len(models[anchor.name]) * sum(len(models[t.name]) for t in followers) <= DRIVER_CELLS:
            return recalc.joint_rows(partials, group)
        return recalc.joint(partials, group).collect()
    return recalc.finish(partials).collect()


def _reseed(points, group, models, counts):
    """An unused centroid takes the place of the point farthest from the rest of its task."""
    from pyspark.sql import functions as F

    from ..operators.assign import exhaustive

    for t in group.tasks:
        for c in np.flatnonzero(counts[t.name] == 0):
            used = np.delete(models[t.name], c, axis=0)
            if not len(used):
                continue
            far = points.agg(F.max_by(F.struct(*t.attributes), F.struct(exhaustive(t.attributes, used, t.metric)["d"], *t.attributes)).alias("x")).first()["x"]
            if far is not None:
                models[t.name][c] = [float(v) for v in far]
    return models


def refine(points: DataFrame, found: ClusterModelSet, more: TaskGroup, mode: str = "auto") -> ClusterModelSet:
    """New tasks after a look at the last ones; a task with the name of an earlier one and its shape starts from its centroids."""
    kept = {t.name for t in more.tasks if t.name in found.models and found.models[t.name].shape == (t.k, len(t.attributes)) and found.group[t.name].attributes == t.attributes}
    warm = seeding.seeds_of(points, [t for t in more.tasks if t.name not in kept]) | {n: found.models[n] for n in kept}
    return run(points, more, mode, warm)
