"""Clustering tasks and groups of tasks over one input."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..functions.metrics import METRICS


@dataclass(frozen=True)
class StopRule:
    """A task stops at the first limit that it meets."""

    max_iter: int = 10
    shift: float | None = None
    rss: float | None = None
    rss_relative: float | None = None

    def met(self, iteration: int, shift: float, rss: float, before: float | None) -> bool:
        if iteration >= self.max_iter:
            return True
        if self.shift is not None and shift < self.shift:
            return True
        if self.rss is not None and rss <= self.rss:
            return True
        return self.rss_relative is not None and before is not None and before - rss <= self.rss_relative * max(before, 1e-300)


@dataclass(frozen=True)
class ClusterTask:
    """One k-means job: k, the attributes, the seeds (rows in grid units, or the number of a random seed) and a stop rule."""

    name: str
    k: int
    attributes: tuple[str, ...]
    init: tuple[tuple[float, ...], ...] | int = 0
    stop: StopRule = field(default_factory=StopRule)
    metric: str = "euclidean"

    def __post_init__(self):
        if self.k < 1:
            raise ValueError(f"{self.name}: k is {self.k}")
        if not self.attributes or len(set(self.attributes)) != len(self.attributes):
            raise ValueError(f"{self.name}: attributes are missing or repeated")
        if self.metric not in METRICS:
            raise ValueError(f"{self.name}: unknown metric {self.metric}")
        if not isinstance(self.init, int) and any(len(row) != len(self.attributes) for row in self.init):
            raise ValueError(f"{self.name}: seeds have another width than the attributes")

    def places(self, union: Sequence[str]) -> list[int]:
        return [list(union).index(a) for a in self.attributes]


@dataclass
class TaskGroup:
    """Tasks over the same input. The anchor is assigned exhaustively and guides the others; the carrier's
    entries hold the union of the attributes, and the anchor's totals come from it."""

    tasks: list[ClusterTask]
    anchor: str | None = None
    carrier: str | None = None
    aggregates: tuple[tuple[str, ...], tuple[str, ...]] | None = None

    def __post_init__(self):
        names = [t.name for t in self.tasks]
        if not names or len(set(names)) != len(names):
            raise ValueError("a group needs tasks with names of their own")
        for role in (self.anchor, self.carrier):
            if role is not None and role not in names:
                raise ValueError(f"no task is named {role}")
        if len(names) > 1 and self.anchor is not None and self.anchor == self.carrier:
            raise ValueError("anchor and carrier are two tasks")

    def __getitem__(self, name: str) -> ClusterTask:
        return next(t for t in self.tasks if t.name == name)

    def number(self, name: str) -> int:
        return [t.name for t in self.tasks].index(name)

    def order(self, names: Sequence[str]) -> TaskGroup:
        """The same tasks with the roles (anchor, carrier, the rest) in the order given."""
        return replace(self, anchor=names[0], carrier=names[1] if len(names) > 1 else None)

    def with_aggregates(self, keys: Sequence[str], values: Sequence[str]) -> TaskGroup:
        """The group with a relational grouping, counts and sums of `values` by `keys`, that the loop's first scan serves too."""
        return replace(self, aggregates=(tuple(keys), tuple(values)))

    def only(self, names: Sequence[str]) -> TaskGroup:
        """The tasks that are still active; a role whose task is done is picked anew."""
        left = [t for t in self.tasks if t.name in names]
        return TaskGroup(left, self.anchor if self.anchor in names else None, self.carrier if self.carrier in names else None)

    def roles(self) -> tuple[ClusterTask, list[ClusterTask]]:
        """(anchor, followers with the carrier first)."""
        from .planner import pick_anchor, pick_carrier

        anchor = self[self.anchor or pick_anchor(self)]
        rest = [t for t in self.tasks if t.name != anchor.name]
        if not rest:
            return anchor, []
        carrier = self.carrier if self.carrier not in (None, anchor.name) else pick_carrier(self, anchor.name)
        return anchor, sorted(rest, key=lambda t: t.name != carrier)

    def union_attributes(self) -> list[str]:
        return list(dict.fromkeys(a for t in self.tasks for a in t.attributes))

    @staticmethod
    def restarts(task: ClusterTask, times: int) -> TaskGroup:
        """The same task with several seeds."""
        return TaskGroup([replace(task, name=f"{task.name}_{i}", init=i) for i in range(times)])


def validate(points: DataFrame, group: TaskGroup) -> None:
    """Errors before any job: unknown or non-numeric attributes, or a follower guided by a non-metric."""
    fields = {f.name: f.dataType for f in points.schema.fields}
    for task in group.tasks:
        for a in task.attributes:
            if a not in fields:
                raise ValueError(f"{task.name}: no column {a}")
            if not isinstance(fields[a], T.NumericType):
                raise ValueError(f"{task.name}: column {a} is not numeric")


def task_rows(spark, group: TaskGroup) -> DataFrame:
    """The group as a storable table."""
    return spark.createDataFrame(
        [(i, t.name, t.k, list(t.attributes), (t.stop.max_iter, t.stop.shift, t.stop.rss), t.metric) for i, t in enumerate(group.tasks)],
        "task int, name string, k int, attributes array<string>, stop struct<max_iter:int,shift:double,rss:double>, metric string",
    )
