"""The published experiment workloads on the given tables: groups, modes, and what each measures.

`python -m sharedclust.workloads FOLDER [NAME...]` runs them and prints one JSON line each; $TRIALS is the number of
trials, three unless set, $CPUS the cores. Three iterations, combining on, labelling left out, seeding not timed; a mean of the trials.
"""

from __future__ import annotations

import atexit
import json
import os
import shutil
import sys
import tempfile
import time
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .catalog import g, tasks
from .operators import measures, seeding
from .plans import costmodel, lloyd
from .plans.tasks import ClusterTask, StopRule, TaskGroup
from .sources import tables, views

#: One engine for all modes of a comparison, so that only the sharing differs. With expressions, records
#: are emitted as published, one a point and task or one a point; the batch kernel sums before it emits.
COMPARED = {
    "isolated": "isolated_arrow", "scan_merged": "scan_merged_arrow", "joint": "joint_auto", "hybrid": "hybrid_auto",
    "isolated_records": "isolated", "scan_merged_records": "scan_merged", "joint_records": "joint_cells",
}
BATCH, RECORDS = ("isolated", "scan_merged", "joint", "hybrid"), ("isolated_records", "scan_merged_records", "joint_records")


@dataclass(frozen=True)
class Workload:
    """view: the points; group: the tasks; modes: what is compared; extra: a measure besides the times."""

    name: str
    view: str
    group: TaskGroup
    modes: tuple[str, ...] = BATCH
    extra: Callable | None = None
    iterations: int = 3


def _alpha(points, group, models) -> dict:
    m = measures.discard_factor(points, group, models)
    return {k: round(m[k], 4) for k in ("alpha", "saving", "guided", "unguided")}


def _orders(names: str, group: TaskGroup, view: str = "P12") -> Iterator[Workload]:
    from itertools import permutations

    for order in permutations(names):
        yield Workload(f"order_{''.join(order).lower()}", view, group.order(order), ("joint",), iterations=1)


def all_workloads() -> list[Workload]:
    same = [Workload(f"w3_tasks_{m}", "P6", tasks(*[4] * m, d=6)) for m in (2, 3, 4, 5)]
    mixed = [Workload(f"w4_mixedk_{m}", "P3", tasks(*[2, 4, 6, 8, 10][:m])) for m in (2, 3, 4, 5)]
    pairs = [(40, 60), (40, 80), (40, 100), (40, 200), (60, 200), (80, 200), (100, 200)]
    many = [(40, 60, 80), (40, 60, 80, 100), (40, 60, 80, 100, 200)]
    named = lambda ks: TaskGroup(tasks(*ks).tasks, "t0", "t1")
    large = [Workload(f"w5_k_{a}_{b}", "P3", named((a, b)), extra=_alpha) for a, b in pairs]
    large += [Workload(f"w6_manyk_{len(ks)}", "P3", named(ks), extra=_alpha) for ks in many]
    large += [Workload(f"w5_wide_{a}_{b}", "P6", TaskGroup(tasks(a, b, d=6).tasks, "t0", "t1"), extra=_alpha) for a, b in pairs]
    attrs = [Workload(f"w8_attrs_{d}", "P6", tasks(4, 4, 4, d=d)) for d in (2, 3, 4, 5, 6)]
    a = TaskGroup([ClusterTask("A", 4, g(4), 0), ClusterTask("B", 4, g(6), 1), ClusterTask("C", 4, g(12), 2)])
    p = TaskGroup([ClusterTask("P", 40, g(4), 0), ClusterTask("Q", 10, g(6), 1), ClusterTask("R", 20, g(12), 2)])
    orders = [Workload(f"w10_{w.name}", w.view, w.group, w.modes, iterations=1) for w in _orders("ABC", a)]
    orders += [Workload(f"w11_{w.name}", w.view, w.group, w.modes, iterations=1) for w in _orders("PQR", p)]
    records = [Workload("w4_records_2", "P3", tasks(2, 4), RECORDS), Workload("w8_records_2", "P2", tasks(4, 4, 4, d=2), RECORDS)]
    return [*records, Workload("w1_segmentation", "CU", tasks(2, 4, 2, d=4)), *same, *mixed, *large, *attrs, *orders]


_STORED: dict[tuple[str, str, str], str] = {}


def _input(spark: SparkSession, folder: str, view: str) -> DataFrame:
    """The points of a view as a stored table of a file a core, as published: normalised once, before anything is timed.

    The given tables have one row group each, which one task reads, whatever the cores.
    """
    key = (spark.sparkContext.applicationId, folder, view)
    if key not in _STORED:
        shared = spark.conf.get("spark.checkpoint.dir", None)
        if not shared and not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        if not shared:
            shared = tempfile.mkdtemp(prefix="sharedclust-")
            atexit.register(shutil.rmtree, shared, ignore_errors=True)
        _STORED[key] = f"{shared.rstrip('/')}/points-{uuid.uuid4().hex}"
        views.points(spark, folder, view).repartition(spark.sparkContext.defaultParallelism).write.parquet(_STORED[key])
    return spark.read.parquet(_STORED[key])


def timed(points: DataFrame, group: TaskGroup, mode, iterations: int, models=None, trials: int = 1) -> float:
    """Mean seconds of the iterations; seeds are drawn before."""
    models = models or lloyd.start(points, group)
    spent = []
    for _ in range(trials):
        began = time.monotonic()
        lloyd.run(points, group, mode, models, max_iter=iterations)
        spent.append(time.monotonic() - began)
    return sum(spent) / trials


def run(spark: SparkSession, folder: str, w: Workload, trials: int = 1) -> dict:
    points = _input(spark, folder, w.view)
    models = lloyd.start(points, w.group)
    seconds = {m: round(timed(points, w.group, COMPARED[m], w.iterations, models, trials), 3) for m in w.modes}
    out = {"workload": w.name, "seconds": seconds}
    for end in ("", "_records"):
        best = min((seconds[m + end] for m in ("joint", "hybrid") if m + end in seconds), default=None)
        for other in ("isolated", "scan_merged"):
            if best and other + end in seconds:
                out[f"gain_over_{other}{end}"] = round(costmodel.gain(best, seconds[other + end]), 3)
    if w.extra:
        out |= w.extra(points, w.group, models)
    return out


def seeding_matrix(spark: SparkSession, folder: str, trials: int = 1) -> dict:
    """Random and k-means++ seeds, isolated, scan-merged and joint, to convergence (at most ten iterations, shift below 0.01)."""
    points, out = _input(spark, folder, "P3"), {}
    stop = StopRule(10, shift=0.01)
    for ks in ((2, 4), (2, 8)):
        group = tasks(*ks, stop=stop)
        random = lloyd.start(points, group)
        plus = seeding.plus_plus_group(points, {t.name: (t.k, t.attributes, i) for i, t in enumerate(group.tasks)}, 0.06)
        for label, models in (("random", random), ("plus", plus)):
            for mode in ("isolated", "scan_merged", "joint", "isolated_records", "scan_merged_records", "joint_records"):
                spent, found = [], None
                for _ in range(trials):
                    began = time.monotonic()
                    found = lloyd.run(points, group, COMPARED[mode], models)
                    spent.append(time.monotonic() - began)
                rss = {n: round([h["rss"] for h in found.history if h["task"] == n][-1], 2) for n in found.models}
                out[f"{mode}_{label}_{'_'.join(map(str, ks))}"] = {"seconds": round(sum(spent) / trials, 3), "iterations": list(found.iterations.values()), "rss": list(rss.values())}
    return {"workload": "w12_seeding", "runs": out}


def combiner(spark: SparkSession, folder: str, trials: int = 1) -> dict:
    """One task with k = 200, sums before the shuffle or not."""
    points, group = _input(spark, folder, "P6"), tasks(200, d=6)
    models = lloyd.start(points, group)
    return {"workload": "w13_combine", "seconds": {m: round(timed(points, group, m, 1, models, trials), 3) for m in ("isolated_arrow", "isolated", "isolated_raw")}}


def enlarged(points: DataFrame, times: int) -> DataFrame:
    """The points several times over, each copy moved by a few grid steps; nothing is written."""
    copies = points.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    return copies.select(*[F.least(F.col(c) + F.col("copy"), F.lit(1 << 20)).alias(c) for c in points.columns])


def size_series(spark: SparkSession, folder: str, trials: int = 1, scales: tuple[int, ...] = (1, 8), modes: tuple[str, ...] = tuple(COMPARED)) -> dict:
    """The times of all modes as the points grow: once, and eight times over."""
    out = {}
    for times in scales:
        points = _input(spark, folder, "P3")
        points = enlarged(points, times) if times > 1 else points
        for m in (2, 4):
            group = tasks(*[2, 4, 6, 8][:m])
            models = lloyd.start(_input(spark, folder, "P3"), group)
            out[f"w7_x{times}_tasks_{m}"] = {x: round(timed(points, group, COMPARED[x], 3, models, trials), 3) for x in modes}
    return {"workload": "w7_sizes", "runs": out}


def measured(spark: SparkSession, folder: str, log: str) -> dict:
    """Bytes scanned and shuffled in one iteration of each mode, read from the event log that a session of its own writes.

    The formulas' bytes a mapper stand beside them, times the mappers.
    """
    out = {}
    for name, group in (("2_4", tasks(2, 4)), ("40_200", TaskGroup(tasks(40, 200).tasks, "t0", "t1"))):
        points = _input(spark, folder, "P3")
        models = lloyd.start(points, group)
        mappers, ks = points.rdd.getNumPartitions(), [t.k for t in group.tasks]
        for mode in ("isolated_arrow", "scan_merged_arrow", "joint_nested", "hybrid", "isolated", "scan_merged", "joint_cells"):
            spark.sparkContext.setJobGroup(f"{name}.{mode}", mode)
            lloyd.run(points, group, mode, models, max_iter=1)
        spark.sparkContext.setJobGroup("rest", "rest")
        out[name] = {"mappers": mappers, "formula_scan_merged": mappers * costmodel.post_bytes_scan_merged(ks, 3), "formula_joint": mappers * costmodel.post_bytes_joint(ks, 3), "formula_network": mappers * costmodel.post_bytes_joint(ks, 3, "network")}
    file = os.path.join(log, spark.sparkContext.applicationId)
    found = tables.measured_bytes(spark, next(f for f in (file, file + ".inprogress") if os.path.exists(f)))
    for r in found.where(F.col("group").contains(".")).collect():
        out[r["group"].split(".")[0]][r["group"].split(".")[1]] = {c: r[c] for c in ("bytes_read", "records_written", "shuffle_written")} | {"balance": round(r["balance"], 2) if r["balance"] else None}
    return {"workload": "k_measured_bytes", "runs": out}


def session(cores: int | str, **more) -> SparkSession:
    conf = {"spark.sql.shuffle.partitions": str(cores), "spark.driver.memory": "6g", "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.sql.files.maxPartitionBytes": "2m"}
    spark = SparkSession.builder.master(f"local[{cores}]").config(map=conf | more).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def scale_out(folder: str, trials: int = 1) -> dict:
    """The same workload on two, four and eight cores, each in a session of its own; eight times the points."""
    out = {}
    for cores in (2, 4, 8):
        spark = session(cores)
        run(spark, folder, Workload("warm", "P3", tasks(2, 4), ("scan_merged", "joint")))
        out |= {f"cores_{cores}_{k}": v for k, v in size_series(spark, folder, trials, (8,), ("isolated", "scan_merged", "joint", "hybrid"))["runs"].items()}
        spark.stop()
    return {"workload": "scale_out", "runs": out}


def main(args: list[str]) -> None:
    folder, names, trials = args[0], args[1:], int(os.environ.get("TRIALS", "3"))
    wanted = lambda name: not names or name in names
    if wanted("scale_out"):
        print(json.dumps(scale_out(folder, trials)), flush=True)
    log = tempfile.mkdtemp(prefix="sharedclust-")
    spark = session(os.environ.get("CPUS", "4"), **{"spark.eventLog.enabled": "true", "spark.eventLog.dir": f"file://{log}", "spark.eventLog.rolling.enabled": "false", "spark.eventLog.compress": "false"})
    run(spark, folder, Workload("warm", "P3", tasks(2, 4)))
    if wanted("k_measured_bytes"):
        print(json.dumps(measured(spark, folder, log)), flush=True)
    for name, f in (("w7_sizes", size_series), ("w12_seeding", seeding_matrix), ("w13_combine", combiner)):
        if wanted(name):
            print(json.dumps(f(spark, folder, trials)), flush=True)
    for w in all_workloads():
        if wanted(w.name):
            print(json.dumps(run(spark, folder, w, trials)), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
