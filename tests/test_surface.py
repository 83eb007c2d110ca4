"""Registered queries against DuckDB, sources and sinks, streams, statements."""

import json
import os
import subprocess
import sys
import time

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from sharedclust import catalog, surface
from sharedclust.functions import udtf
from sharedclust.operators import features
from sharedclust.plans import lloyd
from sharedclust.plans.tasks import ClusterTask, StopRule, TaskGroup, task_rows
from sharedclust.sources import tables, views
from sharedclust.streaming import label as streams

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(v):
    if v is None or isinstance(v, bool):
        return str(v)
    try:
        return f"{float(v) + 0.0:.5f}"
    except (TypeError, ValueError):
        return str(v)


@pytest.mark.parametrize("name", sorted(catalog.ORACLE_SQL))
def test_query_equals_sql(spark, sf, duck, name):
    df = catalog.QUERIES[name](spark, sf)
    cursor = duck.execute(catalog.ORACLE_SQL[name])
    columns = [d[0] for d in cursor.description]
    assert sorted(df.columns) == sorted(columns)
    want = sorted([plain(v) for v in row] for row in cursor.fetchall())
    got = sorted([plain(r[c]) for c in columns] for r in df.collect())
    assert got == want


def test_ranges_of_all_suppliers(spark):
    sf = "/root/testdata/sf0.01"  # at sf0.001 no part lies in any range
    mids = [abs(float(r.s_acctbal)) for r in tables.table(spark, sf, "supplier").collect()]
    want = {}
    for r in tables.table(spark, sf, "part").collect():
        n = sum(mid - 25 <= float(r.p_retailprice) <= mid + 25 for mid in mids)
        want[r.p_brand] = want.get(r.p_brand, 0) + n
    got = {r.p_brand: r.n for r in catalog.QUERIES["op_range_radius"](spark, sf).collect()}
    assert got == {b: n for b, n in want.items() if n}
    assert sum(got.values()) > sum(r.n for r in catalog.QUERIES["op_range_radius"](spark, sf).collect())


def test_versions_of_many_event_types(spark, tmp_path):
    rows = spark.range(150).select(F.format_string("t%03d", "id").alias("event_type"), F.expr("timestamp'2024-01-10'").alias("ts"))
    rows.write.parquet(str(tmp_path / "events.parquet"))
    found = catalog.QUERIES["op_asof_model"](spark, str(tmp_path)).collect()
    assert len(found) == 150 and {(r.version, r.n) for r in found} == {(1, 1)}


def test_entry(spark):
    assert entry.entry(spark).count() == 12
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_event_labels_stream(spark, sf, tmp_path):
    group = TaskGroup([ClusterTask("t0", 3, catalog.g(4), 0)])
    points = views.points(spark, sf, "EV").join(tables.table(spark, sf, "events", ("event_id", "ts")), "event_id").withColumn("ts", F.col("ts").cast("timestamp"))
    models = lloyd.start(points, group)
    points.repartition(3).write.parquet(str(tmp_path / "in"))
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in points.schema)
    stream = streams.label_stream(tables.stream(spark, str(tmp_path / "in"), schema), group, models)
    query = streams.counts(stream, "ts", "label_t0", "1 day").writeStream.outputMode("complete").format("memory").queryName("daily").trigger(availableNow=True).start()
    query.awaitTermination(120)
    want = streams.counts(streams.label_stream(points, group, models), "ts", "label_t0", "1 day")
    assert sorted(map(tuple, spark.table("daily").collect())) == sorted(map(tuple, want.collect()))


def test_watermarked_sessions_and_repeats(spark, sf, tmp_path):
    rows = tables.table(spark, sf, "events", ("event_id", "user_id", "ts")).withColumn("ts", F.col("ts").cast("timestamp"))
    rows.unionByName(rows.limit(50)).coalesce(1).write.parquet(str(tmp_path / "in"))
    source = tables.stream(spark, str(tmp_path / "in"), "event_id long, user_id long, ts timestamp")
    distinct = streams.without_repeats(source, ["event_id"], "ts", "1 hour")
    query = distinct.writeStream.format("memory").queryName("distinct_events").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination(120)
    assert spark.table("distinct_events").count() == rows.count()


def test_mini_batches_move_centroids(spark, sf, tmp_path):
    points = views.points(spark, sf, "P2")
    group = catalog.tasks(2, 3, d=2)
    target = streams.MiniBatch(group, lloyd.start(points, group))
    before = {n: m.copy() for n, m in target.models.items()}
    points.repartition(4).write.parquet(str(tmp_path / "in"))
    query = tables.stream(spark, str(tmp_path / "in"), "g0 long, g1 long").writeStream.foreachBatch(target).trigger(availableNow=True).start()
    query.awaitTermination(120)
    assert sum(target.batches.values()) == 2 * points.count() and all((before[n] != target.models[n]).any() for n in before)


def test_decayed_sums(spark, tmp_path):
    for i, values in enumerate(([1.0, 2.0], [4.0])):
        spark.createDataFrame([(0, v) for v in values], "cluster int, value double").coalesce(1).write.parquet(str(tmp_path / "in" / f"b{i}"))
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    flat = tmp_path / "flat"
    flat.mkdir()
    for i in (0, 1):
        part = next((tmp_path / "in" / f"b{i}").glob("*.parquet"))
        (flat / f"{i}.parquet").write_bytes(part.read_bytes())
        os.utime(flat / f"{i}.parquet", (time.time() - 100 + i * 10,) * 2)
    try:
        faded = streams.decayed_sums(tables.stream(spark, str(flat), "cluster int, value double"), "cluster", "value", 0.5)
        query = faded.writeStream.format("memory").queryName("faded").outputMode("update").trigger(availableNow=True).start()
        query.awaitTermination(120)
        assert sorted(map(tuple, spark.table("faded").collect())) == [(0, 2.0, 3.0), (0, 2.0, 5.5)]
    except ModuleNotFoundError as error:
        pytest.skip(f"stateful pandas operators need {error.name}")
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_models_round_trip(spark, sf, tmp_path):
    points = views.points(spark, sf, "P2")
    found = lloyd.run(points, catalog.tasks(2, 3, d=2), "scan_merged", max_iter=1)
    tables.write_models(found.clusters(spark), str(tmp_path / "models"))
    assert tables.read_models(spark, str(tmp_path / "models")).count() == 5
    again = tables.models_from_json(tables.models_to_json(found.models))
    assert all(np.array_equal(np.array(again[n]), found.models[n]) for n in again)
    assert task_rows(spark, found.group).count() == 2


def test_formats(spark, tmp_path):
    rows = spark.createDataFrame([(1, 2.5), (2, 3.5)], "a long, b double")
    for form in ("csv", "json", "orc", "parquet"):
        rows.write.format(form).save(str(tmp_path / form))
        assert tables.read(spark, str(tmp_path / form), form, "a long, b double").orderBy("a").collect() == rows.collect()


def test_event_log(spark, tmp_path):
    line = '{"Event":"SparkListenerTaskEnd","Stage ID":3,"Task Metrics":{"Executor Run Time":5,"Disk Bytes Spilled":0,"Input Metrics":{"Bytes Read":10},"Shuffle Write Metrics":{"Shuffle Bytes Written":7},"Shuffle Read Metrics":{"Remote Bytes Read":%d,"Local Bytes Read":2}}}'
    (tmp_path / "log").write_text("\n".join([line % 8, line % 28, '{"Event":"Other"}']))
    log = tables.event_log(spark, str(tmp_path / "log"))
    assert log.count() == 2
    assert tables.reducer_balance(log).first()["balance"] == 1.5


def test_statement_script(spark, sf):
    views.points(spark, sf, "P2").createOrReplaceTempView("points")
    found = udtf.execute(spark, "GROUP points INTO 2 BY g0, g1 STOP AFTER 1; GROUP points INTO 3 BY g1 AS one STOP AFTER 2")
    assert found.iterations == {"task0": 1, "one": 2}


def test_user_scales(spark):
    df = spark.createDataFrame([(1.0,), (3.0,)], "x double")
    assert [r.x for r in features.scale(df, ("x",), "range", {"x": (0.0, 4.0)}).collect()] == [0.25, 0.75]
    assert [r.x for r in features.scale(df, ("x",), "score").collect()] == [-1.0, 1.0]
    assert features.scale(df, ("x",), "none").collect() == df.collect()


def test_restarts(spark, sf):
    group = TaskGroup.restarts(ClusterTask("r", 2, catalog.g(2), 0, StopRule(1)), 2)
    assert [t.name for t in group.tasks] == ["r_0", "r_1"] and surface.ROLES.order(["B", "C", "A"]).roles()[1][0].name == "C"


def test_measured_bytes_of_a_real_event_log(sf):
    """One iteration of each mode: what the event log says was scanned and shuffled, beside the formulas."""
    env = os.environ | {"CPUS": "2", "TRIALS": "1"}
    out = subprocess.run([sys.executable, "-m", "sharedclust.workloads", sf, "k_measured_bytes"], capture_output=True, text=True, timeout=600, env=env, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    found = json.loads(out.stdout.strip().splitlines()[-1])["runs"]
    for name, ks in (("2_4", (2, 4)), ("40_200", (40, 200))):
        runs = found[name]
        assert runs["isolated_arrow"]["bytes_read"] > 1.5 * runs["scan_merged_arrow"]["bytes_read"]
        assert runs["joint_nested"]["records_written"] <= runs["mappers"] * ks[0]
        assert runs["scan_merged_arrow"]["records_written"] <= runs["mappers"] * sum(ks)
        assert runs["isolated_arrow"]["records_written"] == runs["scan_merged_arrow"]["records_written"]
        assert 0 < runs["hybrid"]["shuffle_written"]
