"""Execution modes: how the assignments of a group become partial sums.

Every mode and layout yields the same `partials` table, of any number of rows a key:
anchor INT (null without one), task INT, cluster INT, n, s0.. (sums over the group's union
attributes, 0 where a task does not need one), q_hi and q_lo (sums of the upper and lower limbs of squares),
examined BIGINT. So the recalculation and the tests are shared.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import guide as G
from ..functions import kernels as K
from ..functions.metrics import METRICS, require_metric
from ..plans.tasks import TaskGroup
from .assign import label

LIMB = 20
#: With guided="auto", followers of so many clusters are guided; a dense search of fewer is as fast as a lookup.
WORTH = 128


def schema(width: int) -> str:
    return "anchor int, task int, cluster int, n long, " + ", ".join(f"s{j} long" for j in range(width)) + ", q_hi long, q_lo long, examined long"


def _square(attributes: Sequence[str]) -> Column:
    """Sum of squared grid values, exact: at most 64 attributes of 2**40 each."""
    out = F.lit(0).cast("long")
    for a in attributes:
        out = out + F.col(a) * F.col(a)
    return out


def _aggregates(task, union: Sequence[str], n: Column | None = None) -> list[Column]:
    q = _square(task.attributes)
    return [
        F.count("*").alias("n"),
        *[(F.sum(a) if a in task.attributes else F.first(F.lit(0).cast("long"))).alias(f"s{j}") for j, a in enumerate(union)],
        F.sum(F.shiftright(q, LIMB)).alias("q_hi"),
        F.sum(q.bitwiseAND((1 << LIMB) - 1)).alias("q_lo"),
    ]


def _tagged(df: DataFrame, number: int, cluster: str, width: int, k: int, anchor: str | None = None) -> DataFrame:
    return df.select(
        (F.col(anchor) if anchor else F.lit(None)).cast("int").alias("anchor"), F.lit(number).alias("task"), F.col(cluster).cast("int").alias("cluster"),
        "n", *[f"s{j}" for j in range(width)], "q_hi", "q_lo", (F.col("n") * k).alias("examined"),
    )


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


@dataclass(frozen=True)
class Isolated:
    """Every task on its own: one job a task and iteration. The baseline.

    combine: partial sums before the shuffle; without it, every point crosses it.
    cache: the points stay in memory over jobs. concurrent: the jobs of the tasks run at once.
    kernel: "expr" assigns by an unrolled expression, "arrow" in the batch, which large k needs.
    """

    combine: bool = True
    cache: bool = False
    concurrent: bool = False
    kernel: str = "expr"
    shares_scan = False
    name = "isolated"

    def partials(self, points: DataFrame, group: TaskGroup, models: dict[str, np.ndarray]) -> DataFrame:
        union, frames = group.union_attributes(), []
        if self.kernel == "arrow" and len(group.tasks) == 1:
            return arrow_partials(points, group, models, joint=False)
        for i, t in enumerate(group.tasks):
            placed = points.select(*t.attributes).withColumn("c", label(t.attributes, models[t.name], t.metric))
            if not self.combine:
                placed = placed.repartition("c")
            frames.append(_tagged(placed.groupBy("c").agg(*_aggregates(t, union)), i, "c", len(union), len(models[t.name])))
        return _union(frames)


@dataclass(frozen=True)
class ScanMerged:
    """One scan for all tasks, a record a point and task, keyed by both.

    kernel: "expr" emits with grouping sets (or exploded rows without combining), "arrow" sums in the batch.
    """

    combine: bool = True
    kernel: str = "expr"
    shares_scan = True
    name = "scan_merged"

    def partials(self, points: DataFrame, group: TaskGroup, models: dict[str, np.ndarray]) -> DataFrame:
        if self.kernel == "arrow":
            return arrow_partials(points, group, models, joint=False)
        union = group.union_attributes()
        width = len(union)
        if not self.combine or len(group.tasks) == 1:
            rows = points.select(
                *union,
                F.inline(F.array(*[F.struct(F.lit(i).alias("task"), label(t.attributes, models[t.name], t.metric).alias("cluster")) for i, t in enumerate(group.tasks)])),
            )
            if not self.combine:
                rows = rows.repartition("task", "cluster")
            per_task = rows.groupBy("task", "cluster")
            return self._per_task(per_task, group, models, union)
        columns = [f"a{i}" for i in range(len(group.tasks))]
        rows = points.select(*union, *[label(t.attributes, models[t.name], t.metric).alias(c) for c, t in zip(columns, group.tasks, strict=True)])
        squares = [F.shiftright(_square(t.attributes), LIMB) for t in group.tasks], [_square(t.attributes).bitwiseAND((1 << LIMB) - 1) for t in group.tasks]
        sets = rows.groupingSets([[F.col(c)] for c in columns], *[F.col(c) for c in columns]).agg(
            F.grouping_id(*columns).alias("set"),
            F.count("*").alias("n"),
            *[F.sum(a).alias(f"s{j}") for j, a in enumerate(union)],
            *[F.sum(x).alias(f"q_{limb}{i}") for limb, xs in zip(("hi", "lo"), squares, strict=True) for i, x in enumerate(xs)],
        )
        m = len(columns)
        task = F.coalesce(*[F.when(F.col("set") == (1 << m) - 1 - (1 << (m - 1 - i)), F.lit(i)) for i in range(m)])
        pick = lambda xs: F.coalesce(*[F.when(F.col("task") == i, x) for i, x in enumerate(xs)])
        out = sets.withColumn("task", task)
        return out.select(
            F.lit(None).cast("int").alias("anchor"), "task", pick([F.col(c) for c in columns]).cast("int").alias("cluster"), "n",
            *[pick([F.col(f"s{j}") if a in t.attributes else F.lit(0).cast("long") for t in group.tasks]).alias(f"s{j}") for j, a in enumerate(union)],
            pick([F.col(f"q_hi{i}") for i in range(m)]).alias("q_hi"), pick([F.col(f"q_lo{i}") for i in range(m)]).alias("q_lo"),
            (F.col("n") * pick([F.lit(len(models[t.name])) for t in group.tasks])).alias("examined"),
        )

    @staticmethod
    def _per_task(grouped, group, models, union):
        pick = lambda xs: F.coalesce(*[F.when(F.col("task") == i, x) for i, x in enumerate(xs)])
        q = pick([_square(t.attributes) for t in group.tasks])
        return grouped.agg(
            F.count("*").alias("n"),
            *[F.sum(pick([F.col(a) if a in t.attributes else F.lit(0).cast("long") for t in group.tasks])).alias(f"s{j}") for j, a in enumerate(union)],
            F.sum(F.shiftright(q, LIMB)).alias("q_hi"),
            F.sum(q.bitwiseAND((1 << LIMB) - 1)).alias("q_lo"),
        ).select(
            F.lit(None).cast("int").alias("anchor"), "task", "cluster", "n", *[f"s{j}" for j in range(len(union))], "q_hi", "q_lo",
            (F.col("n") * pick([F.lit(len(models[t.name])) for t in group.tasks])).alias("examined"),
        )


@dataclass(frozen=True)
class Joint:
    """One record a point, keyed by the anchor's cluster; the followers' clusters ride along.

    layout: "cells" groups by all ids at once, "nested" ships one row a partition and anchor cluster with
    the followers' sums inside, "dense" one row an anchor cluster with a column a follower
    cluster and attribute. guided: how follower distances are saved, or None (nested only).
    """

    combine: bool = True
    layout: str = "cells"
    guided: str | None = None
    shares_scan = True
    name = "joint"

    def partials(self, points: DataFrame, group: TaskGroup, models: dict[str, np.ndarray]) -> DataFrame:
        if len(group.tasks) == 1:
            return Isolated(combine=self.combine).partials(points, group, models)
        if self.guided or self.layout == "nested":
            return arrow_partials(points, group, models, joint=True, guided=self.guided)
        return self._dense(points, group, models) if self.layout == "dense" else self._cells(points, group, models)

    def _cells(self, points, group, models):
        anchor, followers = group.roles()
        union, first = group.union_attributes(), group.number(anchor.name)
        columns = [f"a{i}" for i in range(len(group.tasks))]
        rows = points.select(*union, *[label(t.attributes, models[t.name], t.metric).alias(c) for c, t in zip(columns, group.tasks, strict=True)])
        if not self.combine:
            rows = rows.repartition(f"a{first}")
        squares = [x for t in followers for q in [_square(t.attributes)] for x in (F.shiftright(q, LIMB), q.bitwiseAND((1 << LIMB) - 1))]
        cells = rows.groupBy(*columns).agg(
            F.count("*").alias("n"), *[F.sum(a).alias(f"s{j}") for j, a in enumerate(union)], *[F.sum(x).alias(f"q{i}") for i, x in enumerate(squares)]
        )
        return self._spread(cells, group, models, anchor, followers, union, F.col(f"a{first}"))

    @staticmethod
    def _spread(cells, group, models, anchor, followers, union, key):
        """One row a follower of each cell, summed; the carrier's rows keep the union's sums and count the anchor's work."""
        rows = []
        for at, t in enumerate(followers):
            wanted = union if at == 0 else t.attributes
            work = len(models[t.name]) + (len(models[anchor.name]) if at == 0 else 0)
            rows.append(
                F.struct(
                    key.cast("int").alias("anchor"), F.lit(group.number(t.name)).alias("task"), F.col(f"a{group.number(t.name)}").cast("int").alias("cluster"), F.col("n"),
                    *[(F.col(f"s{j}") if a in wanted else F.lit(0).cast("long")).alias(f"s{j}") for j, a in enumerate(union)],
                    F.col(f"q{2 * at}").alias("q_hi"), F.col(f"q{2 * at + 1}").alias("q_lo"), (F.col("n") * work).alias("examined"),
                )
            )
        parts = cells.select(F.inline(F.array(*rows)))
        return parts.groupBy("anchor", "task", "cluster").agg(*[F.sum(c).alias(c) for c in ("n", *[f"s{j}" for j in range(len(union))], "q_hi", "q_lo", "examined")])

    def _dense(self, points, group, models):
        anchor, followers = group.roles()
        union, first = group.union_attributes(), group.number(anchor.name)
        width = sum(len(models[t.name]) for t in followers) * (len(union) + 3)
        if width > 1500:
            raise ValueError(f"the dense layout would have {width} columns; use cells or nested")
        rows = points.select(*union, *[label(t.attributes, models[t.name], t.metric).alias(f"a{i}") for i, t in enumerate(group.tasks)])
        if not self.combine:
            rows = rows.repartition(f"a{first}")
        sums, parts = [], []
        for at, t in enumerate(followers):
            i, wanted, q = group.number(t.name), (union if at == 0 else t.attributes), _square(t.attributes)
            work = len(models[t.name]) + (len(models[anchor.name]) if at == 0 else 0)
            for c in range(len(models[t.name])):
                mine, tag = F.col(f"a{i}") == c, f"t{i}_{c}"
                sums.append(F.count_if(mine).alias(f"{tag}_n"))
                sums += [F.sum(F.when(mine, F.col(a)).otherwise(0)).alias(f"{tag}_s{j}") for j, a in enumerate(union) if a in wanted]
                sums += [F.sum(F.when(mine, x).otherwise(0)).alias(f"{tag}_q{k}") for k, x in enumerate((F.shiftright(q, LIMB), q.bitwiseAND((1 << LIMB) - 1)))]
                parts.append(
                    F.struct(
                        F.col(f"a{first}").cast("int").alias("anchor"), F.lit(i).alias("task"), F.lit(c).alias("cluster"), F.col(f"{tag}_n").alias("n"),
                        *[(F.col(f"{tag}_s{j}") if a in wanted else F.lit(0).cast("long")).alias(f"s{j}") for j, a in enumerate(union)],
                        F.col(f"{tag}_q0").alias("q_hi"), F.col(f"{tag}_q1").alias("q_lo"), (F.col(f"{tag}_n") * work).alias("examined"),
                    )
                )
        return rows.groupBy(f"a{first}").agg(*sums).select(F.inline(F.array(*parts))).where("n > 0")


@dataclass(frozen=True)
class Hybrid:
    """Guided assignment in the batch, then sums by task and cluster: the joint mode's distances, the scan-merged shuffle."""

    guided: str | None = "nearest"
    shares_scan = True
    name = "hybrid"

    def partials(self, points: DataFrame, group: TaskGroup, models: dict[str, np.ndarray]) -> DataFrame:
        return arrow_partials(points, group, models, joint=False, guided=self.guided)


@dataclass
class _Spec:
    """What a worker needs of a group: numbers, places, centroids and guide tables. All small: k rows a task."""

    union: list[str]
    anchor: int
    followers: list[int]
    places: dict[int, list[int]]
    models: dict[int, np.ndarray]
    metric: dict[int, str]
    guided: dict[int, str]
    tables: dict[int, G.GuideTable] = field(default_factory=dict)
    chain: dict[tuple[int, int], G.GuideTable] = field(default_factory=dict)


def make_spec(group: TaskGroup, models: dict[str, np.ndarray], guided: str | None) -> _Spec:
    anchor, followers = group.roles()
    union = group.union_attributes()
    number = {t.name: i for i, t in enumerate(group.tasks)}
    spec = _Spec(
        union, number[anchor.name], [number[t.name] for t in followers], {number[t.name]: t.places(union) for t in group.tasks},
        {number[t.name]: np.asarray(models[t.name], float) for t in group.tasks}, {number[t.name]: t.metric for t in group.tasks}, {},
    )
    if guided:
        require_metric(anchor.metric)
        for t in followers:
            require_metric(t.metric)
            if t.metric == anchor.metric and set(t.attributes) <= set(anchor.attributes) and (guided != "auto" or t.k >= WORTH):
                places = [list(anchor.attributes).index(a) for a in t.attributes]
                i = number[t.name]
                spec.guided[i] = "nearest" if guided == "auto" else guided
                spec.tables[i] = G.build(spec.models[spec.anchor][:, places], spec.models[i], t.metric)
        if guided == "chain":
            for at, t in enumerate(followers):
                for earlier in followers[:at]:
                    if earlier.attributes == t.attributes and earlier.metric == t.metric:
                        i, j = number[t.name], number[earlier.name]
                        spec.chain[j, i] = G.build(spec.models[j], spec.models[i], t.metric)
    return spec


def _to_own(x: np.ndarray, c: np.ndarray, cluster: np.ndarray, form) -> np.ndarray:
    """The rank value of each point to the centroid of its own cluster."""
    out = np.empty(len(x))
    for a in np.unique(cluster):
        out[cluster == a] = form.block(x[cluster == a], c[a : a + 1])[:, 0]
    return out


def assign_block(x: np.ndarray, spec: _Spec) -> tuple[dict[int, np.ndarray], dict[int, np.ndarray]]:
    """(cluster, distances examined) of each task for a block of points over the union attributes."""
    own = x[:, spec.places[spec.anchor]]
    p, rank = K.nearest(own, spec.models[spec.anchor], spec.metric[spec.anchor])
    cluster, examined = {spec.anchor: p}, {spec.anchor: np.full(len(x), len(spec.models[spec.anchor]))}
    for i in spec.followers:
        c, metric = spec.models[i], spec.metric[i]
        mine = x[:, spec.places[i]]
        kind = spec.guided.get(i)
        if kind is None:
            cluster[i], examined[i] = K.nearest(mine, c, metric, ranked=False)[0], np.full(len(x), len(c))
            continue
        table, form = spec.tables[i], METRICS[metric]
        # In the follower's own subspace, so that a subset of the anchor's attributes may be guided too.
        inner = spec.models[spec.anchor][:, [spec.places[spec.anchor].index(a) for a in spec.places[i]]]
        same = spec.places[i] == spec.places[spec.anchor]
        if kind in ("nearest", "sequential", "chain"):
            if same:
                radius = form.length(rank)
            else:
                radius = form.length(_to_own(mine, inner, p, form))
            if kind == "chain":
                mask = table.by_centroid[p] <= G.widened(2 * radius, table.longest)[:, None]
                for j in cluster:
                    if (j, i) in spec.chain:
                        # A follower that has its clusters already guides the next one as an anchor does.
                        other = x[:, spec.places[j]]
                        own = form.length(_to_own(other, spec.models[j], cluster[j], form))
                        mask &= spec.chain[j, i].by_centroid[cluster[j]] <= G.widened(2 * own, spec.chain[j, i].longest)[:, None]
                cluster[i], examined[i] = K.guided_masked(mine, c, mask, metric)
                continue
            search = K.guided_block if kind == "nearest" else K.guided_sequential
            cluster[i], examined[i] = search(mine, c, table, p, radius, metric)
        else:
            mask = G.surviving(kind, {"": table}, "", form.length(form.block(mine, inner)), p)
            cluster[i], examined[i] = K.guided_masked(mine, c, mask, metric)
    return cluster, examined


def _blocks(batches: Iterator[pa.RecordBatch], width: int, rows: int) -> Iterator[np.ndarray]:
    """Grid values in blocks of about `rows`, whatever the batches: slices of guided points need company."""
    held, size = [], 0
    for batch in batches:
        held.append(np.stack([batch.column(j).to_numpy() for j in range(width)], axis=1).astype(np.int64))
        size += len(held[-1])
        if size >= rows:
            yield np.concatenate(held)
            held, size = [], 0
    if size:
        yield np.concatenate(held)


def arrow_partials(points: DataFrame, group: TaskGroup, models: dict[str, np.ndarray], joint: bool, guided: str | None = None, rows: int = 65_536) -> DataFrame:
    """Sums in the batch, one row a partition and occupied (anchor cluster, task, cluster).

    joint: the rows of a partition and anchor cluster go as one row, with the others nested, dealt out by the anchor
    cluster; few anchors are salted, so that all cores reduce, and a second sum ends it.
    """
    spec = make_spec(group, models, guided)
    shared = points.sparkSession.sparkContext.broadcast(spec)
    width, m = len(spec.union), len(group.tasks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        spec = shared.value
        total: dict[tuple[int, int], np.ndarray] = {}
        k1 = len(spec.models[spec.anchor]) if joint else 1
        tasks = spec.followers if joint and spec.followers else [spec.anchor, *spec.followers]
        for i in tasks:
            total[i] = np.zeros((k1, len(spec.models[i]), width + 4), np.int64)
        for g in _blocks(batches, width, rows):
            cluster, examined = assign_block(g.astype(float), spec)
            for place, i in enumerate(tasks):
                k = len(spec.models[i])
                cell = cluster[i] + k * cluster[spec.anchor] if joint else cluster[i]
                own = g[:, spec.places[i]]
                q = np.einsum("ij,ij->i", own, own)
                wanted = range(width) if joint and place == 0 else spec.places[i]
                work = examined[i] + (examined[spec.anchor] if joint and place == 0 and spec.followers else 0)
                n, s = K.sums(cell, k1 * k, [*[g[:, j] for j in wanted], q >> LIMB, q & ((1 << LIMB) - 1), work])
                flat = total[i].reshape(k1 * k, width + 4)
                flat[:, 0] += n
                flat[:, [1 + j for j in wanted] + [width + 1, width + 2, width + 3]] += s
        flat = []
        for i in tasks:
            a, c = np.nonzero(total[i][:, :, 0])
            flat.append(np.concatenate((a[:, None], np.full((len(a), 1), i), c[:, None], total[i][a, c]), axis=1))
        cells = np.concatenate(flat) if flat else np.zeros((0, width + 7), np.int64)
        if joint:
            cells = cells[np.argsort(cells[:, 0], kind="stable")]
            anchors, first = np.unique(cells[:, 0], return_index=True)
            sums = pa.ListArray.from_arrays(pa.array(np.arange(len(cells) + 1) * (width + 4), pa.int32()), pa.array(cells[:, 3:].ravel()))
            parts = pa.StructArray.from_arrays([pa.array(cells[:, 1].astype(np.int32)), pa.array(cells[:, 2].astype(np.int32)), sums], names=["task", "cluster", "sums"])
            nested = pa.ListArray.from_arrays(pa.array(np.append(first, len(cells)), pa.int32()), parts)
            yield pa.RecordBatch.from_arrays([pa.array(anchors.astype(np.int32)), nested], names=["anchor", "cells"])
        else:
            columns = [pa.nulls(len(cells), pa.int32()), *[pa.array(cells[:, j].astype(np.int32)) for j in (1, 2)], *[pa.array(cells[:, j]) for j in range(3, width + 7)]]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    names = ["anchor", "task", "cluster", "n", *[f"s{j}" for j in range(width)], "q_hi", "q_lo", "examined"]
    source = points.select(*spec.union)
    values = names[3:]
    if joint and m > 1:
        shipped = source.mapInArrow(run, "anchor int, cells array<struct<task:int,cluster:int,sums:array<bigint>>>")
        cores = points.sparkSession.sparkContext.defaultParallelism
        salts = max(1, -(-cores // len(spec.models[spec.anchor])))
        # Dealt by the anchor alone, the sums below need no second shuffle.
        dealt = shipped.repartition("anchor") if salts == 1 else shipped.withColumn("salt", F.pmod(F.spark_partition_id(), F.lit(salts))).repartition("anchor", "salt")
        rows_ = dealt.select("anchor", F.inline("cells")).select("anchor", "task", "cluster", *[F.get("sums", j).alias(v) for j, v in enumerate(values)])
        return rows_.groupBy("anchor", "task", "cluster").agg(*[F.sum(F.col(v).cast("decimal(20,0)")).alias(v) for v in values])
    return source.mapInArrow(run, schema(width))
