"""Roles and mode of a group, from what is known of it and from a sample."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np

from . import costmodel
from .tasks import ClusterTask, TaskGroup


def union_attributes(group: TaskGroup) -> list[str]:
    return group.union_attributes()


def overlap(task: ClusterTask, union: list[str]) -> int:
    return len(set(task.attributes) & set(union))


def pick_carrier(group: TaskGroup, anchor: str) -> str:
    """The follower that covers most of the union; of equal ones the one with the fewest clusters, as
    its entries, which hold the union, repeat for each of them."""
    union = group.union_attributes()
    rest = [t for t in group.tasks if t.name != anchor]
    return min(rest, key=lambda t: (-overlap(t, union), t.k)).name


def pick_anchor(group: TaskGroup, min_keys: int = 1, iterations: dict[str, float] | None = None) -> str:
    """The task with the most iterations to go; then one with enough clusters to keep `min_keys` reducers busy;
    then the one that covers most of the union, leaving the cover to the carrier last."""
    union = group.union_attributes()
    expected = iterations or {t.name: t.stop.max_iter for t in group.tasks}
    return min(group.tasks, key=lambda t: (-expected.get(t.name, 0), t.k < min_keys, -overlap(t, union), t.k)).name


def estimate_iterations(rows: np.ndarray, group: TaskGroup, models: dict[str, np.ndarray], points: float | None = None, limit: int = 30) -> dict[str, int]:
    """Iterations of each task until its stop rule is met on sampled rows over the union attributes, in the driver.

    points: how many points the rows stand for, so that a residual limit is met at the same mean residual. A task
    that stops by a number of iterations alone needs no estimate.
    """
    from ..functions import kernels

    union, out = group.union_attributes(), {}
    scale = (points or len(rows)) / max(len(rows), 1)
    for t in group.tasks:
        if t.stop.shift is None and t.stop.rss is None and t.stop.rss_relative is None:
            out[t.name] = t.stop.max_iter
            continue
        own, c, before = rows[:, t.places(union)], np.array(models[t.name], float), None
        for step in range(1, min(t.stop.max_iter, limit) + 1):
            cluster, rank = kernels.nearest(own, c, t.metric)
            n, s = kernels.sums(cluster, len(c), list(own.T))
            new = np.where(n[:, None] > 0, s / np.maximum(n, 1)[:, None], c)
            rss = scale * float((((own - c[cluster]) / 2**20) ** 2).sum())
            moved = float(np.sqrt((((new - c) / 2**20) ** 2).sum(axis=1)).sum())
            c = new
            if t.stop.met(step, moved, rss, before):
                break
            before = rss
        out[t.name] = step
    return out


@dataclass(frozen=True)
class Stats:
    """Measured on a sample: the discard factor, the occupied cells a partition, the iterations to go; and the cores that reduce."""

    alpha: float = 0.0
    cells: float | None = None
    partitions: int = 1
    iterations: dict[str, int] = field(default_factory=dict)
    cores: int = 1


@dataclass
class Plan:
    mode: str
    layout: str
    guided: str | None
    anchor: str
    carrier: str | None
    reasons: list[str] = field(default_factory=list)

    def explain(self) -> str:
        return "\n".join([f"{self.mode}/{self.layout}, guided {self.guided}, anchor {self.anchor}, carrier {self.carrier}", *self.reasons])


def use_guide(group: TaskGroup, alpha: float, lookup: float = 4.0) -> bool:
    """Whether the distances saved are worth a lookup a point and follower."""
    anchor, followers = group.roles()
    return any(alpha * t.k * len(t.attributes) > lookup + np.log2(max(2, t.k)) for t in followers if set(t.attributes) <= set(anchor.attributes) and t.metric == anchor.metric)


def _sampled(points, group: TaskGroup, least: int = 2_000, most: int = 20_000) -> np.ndarray:
    """A bounded hash sample over the union attributes, taken to the driver."""
    from ..operators.seeding import row_hash

    union = group.union_attributes()
    return points.select(*union).orderBy(row_hash(union, 11)).limit(max(least, most)).toPandas().to_numpy(float).reshape(-1, len(union))


def _stats(rows: np.ndarray, group: TaskGroup, models, **known) -> Stats:
    from ..operators.modes import assign_block, make_spec

    if not len(rows) or len(group.tasks) == 1:
        return Stats(**known)
    spec = make_spec(group, models, "nearest")
    cluster, examined = assign_block(rows, spec)
    all_ = sum(len(spec.models[i]) for i in spec.followers) * len(rows)
    seen = sum(int(examined[i].sum()) for i in spec.followers)
    cells = sum(len(np.unique(cluster[spec.anchor] * len(spec.models[i]) + cluster[i])) for i in spec.followers)
    return Stats(1 - seen / all_, float(cells), **known)


def plan(points, group: TaskGroup, models) -> tuple[TaskGroup, Plan]:
    """The group with its roles, and the mode. Roles that the group names stay; the others go by `best_order`."""
    rows = _sampled(points, group)
    needs = any(t.stop.rss is not None for t in group.tasks)
    iterations = estimate_iterations(rows, group, models, points.count() if needs else None)
    known = {"iterations": iterations, "cores": points.sparkSession.sparkContext.defaultParallelism}
    reasons = []
    if group.anchor is None and len(group.tasks) > 1:
        before = _stats(rows, group, models, **known)
        order = best_order(group, before.alpha, iterations, known["cores"])
        reasons = [f"iterations {iterations}, order {'-'.join(order)}"]
        group = replace(group, anchor=order[0], carrier=group.carrier if group.carrier not in (None, order[0]) else order[1])
    chosen = choose(group, _stats(rows, group, models, **known))
    chosen.reasons[:0] = reasons
    return group, chosen


def choose(group: TaskGroup, stats: Stats) -> Plan:
    """One task: isolated. Else the layout with the fewest bytes a partition, guided if it pays."""
    anchor, followers = group.roles()
    if not followers:
        return Plan("isolated", "flat", None, anchor.name, None, ["one task"])
    d, ks = len(group.union_attributes()), [anchor.k, *[t.k for t in followers]]
    merged = costmodel.post_bytes_scan_merged(ks, d)
    nested = costmodel.post_bytes_joint(ks, d, "table") if stats.cells is None else stats.cells * costmodel.entry(d) + anchor.k * costmodel.INT
    guided = "nearest" if use_guide(group, stats.alpha) else None
    sorts = [costmodel.sort_cost(x) for x in (merged, nested)]
    reasons = [f"scan-merged {merged:.0f} bytes a partition, joint {nested:.0f}; sort cost {sorts[0]:.0f} and {sorts[1]:.0f}", f"discard factor {stats.alpha:.2f}: guiding {'on' if guided else 'off'}"]
    if nested <= merged:
        small = len(ks) <= 3 and np.prod(ks) <= 512 and guided is None
        return Plan("joint", "cells" if small else "nested", guided, anchor.name, followers[0].name, reasons)
    return Plan("hybrid", "flat", guided, anchor.name, followers[0].name, [*reasons, "the cells of the joint mode outweigh its shared record"])


def best_order(group: TaskGroup, alpha: float = 0.0, iterations: dict[str, int] | None = None, reducers: int = 1) -> list[str]:
    """Anchor and carrier by rule, then by cost.

    First the anchor that iterates longest, as the others lose their guide when it ends; then one whose
    clusters keep the reducers busy, if any task's do; then the order with the fewest bytes of the joint
    mode, in which the carrier's entries hold the union; then the fewest distances.
    """
    union, names = group.union_attributes(), [t.name for t in group.tasks]
    if len(names) == 1:
        return names
    busy = min(reducers, max(t.k for t in group.tasks))

    def cost(order):
        a, c = group[order[0]], group[order[1]]
        rest = [t for t in group.tasks if t.name not in order]
        cells = lambda t: a.k * (-(-t.k // a.k) + 1)
        bytes_ = costmodel.entry(len(union)) * cells(c) + sum(costmodel.entry(len(t.attributes)) * cells(t) for t in rest)
        free = costmodel.entry(len(a.attributes)) * a.k  # the anchor's sums come with the carrier's
        return -(iterations or {}).get(a.name, 0), a.k < busy, bytes_ - free, a.k + (1 - alpha) * sum(t.k for t in [c, *rest])

    first = min(((x, y) for x in names for y in names if x != y), key=cost)
    return [*first, *[n for n in names if n not in first]]
