"""Streams: labels by shared models, windowed counts a cluster, decayed sums, mini-batch recalculation."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..operators.modes import Joint
from ..operators.predict import label_all
from ..operators import recalc
from ..plans.tasks import TaskGroup


def label_stream(rows: DataFrame, group: TaskGroup, models: dict[str, np.ndarray]) -> DataFrame:
    """A stream with a label a task; models are constants of the plan."""
    return label_all(rows, group, models)


def counts(rows: DataFrame, at: str, by: str, window: str, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """Rows a (sliding) window and cluster; with a watermark, later rows are dropped and counted by the engine."""
    late = rows.withWatermark(at, watermark) if watermark else rows
    span = F.window(at, window, slide) if slide else F.window(at, window)
    return late.groupBy(span, by).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), F.col("window.end").alias("stop"), by, "n")


def session_counts(rows: DataFrame, at: str, by: list[str], gap: str, watermark: str | None = None) -> DataFrame:
    late = rows.withWatermark(at, watermark) if watermark else rows
    return late.groupBy(F.session_window(at, gap), *by).agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("stop"), *by, "n")


def without_repeats(rows: DataFrame, keys: list[str], at: str, watermark: str) -> DataFrame:
    return rows.withWatermark(at, watermark).dropDuplicatesWithinWatermark(keys)


class Decayed(StatefulProcessor):
    """A count and a sum a cluster that fade: each batch keeps `keep` of what was there."""

    def __init__(self, value: str, keep: float = 0.5):
        self.value, self.keep = value, keep

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("sums", "n double, total double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n = total = 0.0
        for part in rows:
            n, total = n + len(part), total + float(part[self.value].sum())
        if self.state.exists():
            before = self.state.get()
            n, total = n + self.keep * before[0], total + self.keep * before[1]
        self.state.update((n, total))
        yield pd.DataFrame({"cluster": [int(key[0])], "n": [n], "total": [total]})

    def close(self) -> None:
        pass


def decayed_sums(labelled: DataFrame, cluster: str, value: str, keep: float = 0.5) -> DataFrame:
    """Fading sums a cluster; needs a state store that keeps column families (RocksDB)."""
    return labelled.groupBy(cluster).transformWithStateInPandas(Decayed(value, keep), "cluster int, n double, total double", "Update", "None")


class MiniBatch:
    """`foreachBatch` target: each batch moves the centroids towards its means by its share of the points so far."""

    def __init__(self, group: TaskGroup, models: dict[str, np.ndarray]):
        self.group, self.models = group, {n: np.array(m, float) for n, m in models.items()}
        self.seen = {n: np.zeros(len(m)) for n, m in models.items()}
        self.batches: dict[int, int] = {}

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number in self.batches:  # a batch that is run again after a failure
            return
        rows = recalc.joint(Joint(layout="nested").partials(batch, self.group, self.models), self.group).collect() if len(self.group.tasks) > 1 else recalc.finish(Joint().partials(batch, self.group, self.models)).collect()
        new, counts_ = recalc.update(rows, self.group, self.models)
        for name, n in counts_.items():
            self.seen[name] += n
            share = np.divide(n, self.seen[name], out=np.zeros(len(n)), where=self.seen[name] > 0)[:, None]
            self.models[name] += share * (new[name] - self.models[name])
        self.batches[number] = sum(int(n.sum()) for n in counts_.values())
