"""Registered queries of the operators around the clustering."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from .catalog import FAR, _label_chain, g, labelled, query, rounded, tasks
from .functions import udtf
from .operators import assign, recalc, relational, seeding
from .plans import lloyd, oracle
from .plans.oracle import Chain
from .plans.tasks import ClusterTask, StopRule, TaskGroup
from .sources import views
from .sources.tables import table
from .streaming import label as streams


def _far_sql() -> str:
    chain = Chain("P2")
    near = chain.nearest("a", chain.given("s", FAR.tasks[0].init), g(2))
    return chain.sql(f"SELECT CAST(cluster AS INTEGER) AS cluster FROM s WHERE cluster NOT IN (SELECT cluster FROM {near})")


@query("op_semi_empty", _far_sql().replace("NOT IN", "IN"))
def op_semi_empty(spark, sf):
    return _centroids(spark).join(_placed(spark, sf), "cluster", "left_semi")


@query("op_anti_unlabelled", _far_sql())
def op_anti_unlabelled(spark, sf):
    return _centroids(spark).join(_placed(spark, sf), "cluster", "left_anti")


def _centroids(spark):
    return spark.range(3).select(F.col("id").cast("int").alias("cluster"))


def _placed(spark, sf):
    return views.points(spark, sf, "P2").select(assign.label(g(2), np.array(FAR.tasks[0].init)).alias("cluster"))


@query("op_range_radius", "SELECT p_brand, count(*) AS n FROM part JOIN (SELECT abs(s_acctbal) AS mid FROM supplier) ON p_retailprice BETWEEN mid - 25 AND mid + 25 GROUP BY 1")
def op_range_radius(spark, sf):
    ranges = table(spark, sf, "supplier").select((F.abs("s_acctbal") - 25).alias("lo"), (F.abs("s_acctbal") + 25).alias("hi"))
    return relational.range_join(table(spark, sf, "part", ("p_brand", "p_retailprice")), ranges, "p_retailprice", "lo", "hi", 50.0).groupBy("p_brand").agg(F.count("*").alias("n"))


_VERSIONS = "SELECT * FROM (VALUES (0, TIMESTAMP '2024-01-01'), (1, TIMESTAMP '2024-01-08'), (2, TIMESTAMP '2024-01-20')) AS t(version, made)"


@query("op_asof_model", f"WITH v AS ({_VERSIONS}) SELECT e.event_type, v.version, count(*) AS n FROM events e ASOF LEFT JOIN v ON e.ts >= v.made GROUP BY 1, 2")
def op_asof_model(spark, sf):
    made = spark.sql("SELECT * FROM VALUES (0, timestamp'2024-01-01'), (1, timestamp'2024-01-08'), (2, timestamp'2024-01-20') AS t(version, made)")
    events = table(spark, sf, "events", ("event_type", "ts")).withColumn("ts", F.col("ts").cast("timestamp"))
    found = relational.asof_join(events, made.crossJoin(events.select("event_type").distinct()), "ts", "made", "version", ["event_type"])
    return found.groupBy("event_type", "version").agg(F.count("*").alias("n"))


@query("op_interval_events", "SELECT a.user_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) // 1000000 - epoch_us(b.ts) // 1000000) <= 3600 GROUP BY 1")
def op_interval_events(spark, sf):
    events = table(spark, sf, "events", ("event_id", "user_id", "ts")).select("event_id", "user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("at"))
    pairs = relational.interval_join(events, events, F.col("at"), F.col("at"), 3600, ["user_id"]).where("event_id_l < event_id_r")
    return pairs.groupBy("user_id").agg(F.count("*").alias("n"))


def _setops_sql() -> str:
    chain = _label_chain((2, 4), "CU", 4)
    one, two = "SELECT c_custkey, label_t0 AS l FROM labelled", "SELECT c_custkey, label_t1 AS l FROM labelled"
    return chain.sql(f"SELECT 'same' AS part, count(*) AS n FROM ({one} INTERSECT {two}) UNION ALL SELECT 'changed', count(*) FROM ({one} EXCEPT {two}) UNION ALL SELECT 'either', count(*) FROM ({one} UNION {two})")


@query("op_setops_labels", _setops_sql())
def op_setops_labels(spark, sf):
    both = labelled(spark, sf, (2, 4), "CU", 4, False)
    one, two = both.select("c_custkey", F.col("label_t0").alias("l")), both.select("c_custkey", F.col("label_t1").alias("l"))
    count = lambda df, name: df.agg(F.lit(name).alias("part"), F.count("*").alias("n"))
    return count(one.intersect(two), "same").union(count(one.exceptAll(two), "changed")).union(count(one.union(two).distinct(), "either"))


@query("op_json_props", "SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS k, count(*) AS n FROM events GROUP BY 1, 2")
def op_json_props(spark, sf):
    parsed = table(spark, sf, "events", ("event_type", "props")).withColumn("p", F.from_json("props", "k bigint"))
    return parsed.groupBy("event_type", (F.col("p.k") % 10).alias("k")).agg(F.count("*").alias("n"))


def _slice_sql() -> str:
    chain = Chain("P2")
    one, two = chain.seeds("s", g(2), 4, 0), chain.seeds("t", g(2), 8, 1)
    chain.add("across", f"SELECT s.cluster AS anchor, t.cluster AS centroid, sqrt((s.c0 - t.c0) * (s.c0 - t.c0) + (s.c1 - t.c1) * (s.c1 - t.c1)) AS d FROM {one} s, {two} t")
    return chain.sql("SELECT CAST(anchor AS INTEGER) AS anchor, string_agg(centroid, ',' ORDER BY d, centroid) AS first3 FROM (SELECT *, row_number() OVER (PARTITION BY anchor ORDER BY d, centroid) AS place FROM across) WHERE place <= 3 GROUP BY 1")


@query("op_array_slice_survivors", _slice_sql())
def op_array_slice_survivors(spark, sf):
    from .functions import guide

    points = views.points(spark, sf, "P2")
    one, two = seeding.random_rows(points, 4, g(2), 0), seeding.random_rows(points, 8, g(2), 1)
    rows = assign.guide_rows(spark, guide.build(one, two), two)
    return rows.select("anchor", F.array_join(F.transform(F.slice("ordered", 1, 3), lambda x: x.cast("string")), ",").alias("first3"))


def _labelled_events(spark, sf):
    points = views.points(spark, sf, "EV")
    group = tasks(3, d=4)
    stamped = points.join(table(spark, sf, "events", ("event_id", "ts", "user_id")), "event_id")
    return streams.label_stream(stamped.withColumn("ts", F.col("ts").cast("timestamp")), group, lloyd.start(points, group))


def _event_chain() -> Chain:
    chain = _label_chain((3,), "EV", 4)
    chain.add("e", "SELECT l.*, ts, user_id FROM labelled l JOIN events USING (event_id)")
    return chain


@query("op_tumbling_counts", _event_chain().sql("SELECT strftime(time_bucket(INTERVAL '1 day', ts), '%Y-%m-%d %H:%M') AS start, label_t0, count(*) AS n FROM e GROUP BY 1, 2"))
def op_tumbling_counts(spark, sf):
    found = streams.counts(_labelled_events(spark, sf), "ts", "label_t0", "1 day")
    return found.select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "label_t0", "n")


@query(
    "op_sliding_counts",
    _event_chain().sql("SELECT strftime(s, '%Y-%m-%d %H:%M') AS start, label_t0, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL '6 hours', ts), time_bucket(INTERVAL '6 hours', ts) - INTERVAL '6 hours']) AS s, label_t0 FROM e) GROUP BY 1, 2"),
)
def op_sliding_counts(spark, sf):
    found = streams.counts(_labelled_events(spark, sf), "ts", "label_t0", "12 hours", "6 hours")
    return found.select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "label_t0", "n")


@query(
    "op_session_counts",
    "WITH s AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL '2 hours' THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), "
    "n AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM s) SELECT user_id, n, count(*) AS sessions FROM (SELECT user_id, session, count(*) AS n FROM n GROUP BY 1, 2) GROUP BY 1, 2",
)
def op_session_counts(spark, sf):
    events = table(spark, sf, "events", ("user_id", "ts")).withColumn("ts", F.col("ts").cast("timestamp"))
    return streams.session_counts(events, "ts", ["user_id"], "2 hours").groupBy("user_id", "n").agg(F.count("*").alias("sessions"))


@query("op_percentiles", _label_chain((4,), "CU", 4).sql("SELECT label_t0, round(quantile_cont(c_acctbal, 0.5), 4) AS median, round(quantile_cont(c_acctbal, 0.9), 4) AS p90, round(corr(c_acctbal, c_custkey), 5) AS r FROM labelled JOIN customer USING (c_custkey) GROUP BY 1"))
def op_percentiles(spark, sf):
    rows = labelled(spark, sf, (4,), "CU", 4, False).join(table(spark, sf, "customer", ("c_custkey", "c_acctbal")), "c_custkey")
    return rows.groupBy("label_t0").agg(F.round(F.percentile("c_acctbal", 0.5), 4).alias("median"), F.round(F.percentile("c_acctbal", 0.9), 4).alias("p90"), F.round(F.corr("c_acctbal", F.col("c_custkey").cast("double")), 5).alias("r"))


@query("op_unpivot_sums", _label_chain((4,), "P3", 3).sql("SELECT label_t0, dim, CAST(total AS BIGINT) AS total FROM (SELECT label_t0, sum(g0) AS g0, sum(g1) AS g1, sum(g2) AS g2 FROM labelled GROUP BY 1) UNPIVOT (total FOR dim IN (g0, g1, g2))"))
def op_unpivot_sums(spark, sf):
    wide = labelled(spark, sf, (4,), "P3", 3, False).groupBy("label_t0").agg(*[F.sum(c).alias(c) for c in g(3)])
    return wide.unpivot("label_t0", list(g(3)), "dim", "total")


@query("op_vector_sum", "SELECT label, CAST(i AS INTEGER) AS at, round(sum(v), 3) AS total FROM (SELECT label, unnest(embedding) AS v, generate_subscripts(embedding, 1) - 1 AS i FROM embeddings) GROUP BY 1, 2")
def op_vector_sum(spark, sf):
    summed = relational.vector_sum(table(spark, sf, "embeddings").withColumn("embedding", F.col("embedding").cast("array<double>")), ["label"], "embedding")
    return summed.select("label", F.posexplode("embedding").alias("at", "total")).withColumn("total", F.round("total", 3))


@query(
    "op_shared_groupby",
    "SELECT 'flags' AS spec, concat_ws('|', l_returnflag, l_linestatus) AS keys, count(*) AS n, round(sum(l_quantity), 2) AS v0, CAST(NULL AS DOUBLE) AS v1 FROM lineitem GROUP BY 2 "
    "UNION ALL SELECT 'lines', CAST(l_linenumber AS VARCHAR), count(*), round(sum(l_extendedprice), 2), round(sum(l_discount), 2) FROM lineitem GROUP BY 2",
)
def op_shared_groupby(spark, sf):
    specs = {"flags": (["l_returnflag", "l_linestatus"], {"q": F.col("l_quantity")}), "lines": (["l_linenumber"], {"p": F.col("l_extendedprice"), "d": F.col("l_discount")})}
    found = relational.shared_groupby(table(spark, sf, "lineitem"), specs)
    return found.select("spec", F.array_join("keys", "|").alias("keys"), "n", F.round("v0", 2).alias("v0"), F.round("v1", 2).alias("v1"))


def _mixed_sql() -> str:
    """The grouping of the rows, and the sums of each task's clusters, from the same points."""
    chain = Chain()
    source, columns, _ = oracle.VIEWS["P3"]
    chain.points(source, columns, ["l_returnflag", "l_linenumber"])
    out = ["SELECT 'rows' AS side, l_returnflag AS key, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS total FROM p GROUP BY 2"]
    for i, k in enumerate((2, 4)):
        near = chain.nearest(f"a{i}", chain.seeds(f"s{i}", g(3), k, i), g(3))
        out.append(f"SELECT 't{i}', CAST(cluster AS VARCHAR), count(*), CAST(sum(g0) AS BIGINT) FROM p JOIN {near} USING (rid) GROUP BY 2")
    return chain.sql(" UNION ALL ".join(out))


@query("op_mixed_group", _mixed_sql())
def op_mixed_group(spark, sf):
    """Relational aggregates and the cluster sums of two tasks from one scan."""
    points = views.points(spark, sf, "P3", ("l_returnflag", "l_linenumber"))
    group = tasks(2, 4)
    rows, partials = relational.mixed_partials(points, group, lloyd.start(points, group), ["l_returnflag"], ["l_linenumber"])
    sides = [rows.select(F.lit("rows").alias("side"), F.col("l_returnflag").alias("key"), "n", F.col("sum_l_linenumber").alias("total"))]
    clusters = recalc.finish(partials).select(F.concat(F.lit("t"), "task").alias("side"), F.col("cluster").cast("string").alias("key"), F.col("n").cast("long").alias("n"), F.col("s0").cast("long").alias("total"))
    return sides[0].unionByName(clusters)


def _aggregated_sql() -> str:
    return oracle.run_sql("P3", tasks(2, 4), 2)


@query("group_with_aggregates", _aggregated_sql())
def group_with_aggregates(spark, sf):
    """The loop with a relational grouping in its first scan; the models are those of the loop alone."""
    points = views.points(spark, sf, "P3", ("l_returnflag", "l_linenumber"))
    found = lloyd.run(points, tasks(2, 4).with_aggregates(["l_returnflag"], ["l_linenumber"]), max_iter=2)
    return rounded(found, spark)


@query("group_with_aggregates_rows", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS sum_l_linenumber FROM lineitem GROUP BY 1")
def group_with_aggregates_rows(spark, sf):
    points = views.points(spark, sf, "P3", ("l_returnflag", "l_linenumber"))
    return lloyd.run(points, tasks(2, 4).with_aggregates(["l_returnflag"], ["l_linenumber"]), max_iter=1).aggregates


@query("op_top_per_group", "SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")
def op_top_per_group(spark, sf):
    rows = table(spark, sf, "customer", ("c_nationkey", "c_custkey", "c_acctbal"))
    return relational.top_per_group(rows, ["c_nationkey"], [F.desc("c_acctbal"), "c_custkey"], 3).select("c_nationkey", "c_custkey")


@query("op_outer_join", "SELECT coalesce(n_name, 'none') AS n_name, count(c_custkey) AS customers, count(DISTINCT s_suppkey) AS suppliers FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey LEFT JOIN supplier ON s_nationkey = n_nationkey AND s_suppkey = c_custkey GROUP BY 1")
def op_outer_join(spark, sf):
    nation, customer, supplier = (table(spark, sf, n) for n in ("nation", "customer", "supplier"))
    rows = nation.join(customer, F.col("c_nationkey") == F.col("n_nationkey"), "left").join(supplier, (F.col("s_nationkey") == F.col("n_nationkey")) & (F.col("s_suppkey") == F.col("c_custkey")), "left")
    return rows.groupBy(F.coalesce("n_name", F.lit("none")).alias("n_name")).agg(F.count("c_custkey").alias("customers"), F.count_distinct("s_suppkey").alias("suppliers"))


@query("op_lag_shift", "SELECT user_id, CAST(sum(CASE WHEN value > before THEN 1 ELSE 0 END) AS BIGINT) AS rises FROM (SELECT user_id, value, lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events) GROUP BY 1")
def op_lag_shift(spark, sf):
    before = F.lag("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return table(spark, sf, "events").withColumn("before", before).groupBy("user_id").agg(F.sum(F.when(F.col("value") > F.col("before"), 1).otherwise(0)).alias("rises"))


@query("docs_features", "SELECT doc_id, CAST(length(coalesce(text, '')) AS INTEGER) AS n_chars, CAST(len(regexp_extract_all(coalesce(text, ''), '[A-Za-z]+')) AS INTEGER) AS n_words, CAST(length(coalesce(text, '')) - length(replace(coalesce(text, ''), chr(10), '')) + 1 AS INTEGER) AS n_lines, round(len(regexp_extract_all(coalesce(text, ''), '[0-9]')) / greatest(length(coalesce(text, '')), 1), 6) AS digit_share FROM documents")
def docs_features(spark, sf):
    return views.documents(spark, sf).withColumn("digit_share", F.round("digit_share", 6))


def _vector_sql() -> str:
    chain = Chain()
    width = 64
    grid = ", ".join(f"CAST(floor((CAST(embedding[{i + 1}] AS DOUBLE) + 1.0) / 2.0 * 1048576.0 + 0.5) AS BIGINT) AS g{i}" for i in range(width))
    chain.add("p", f"SELECT row_number() OVER () AS rid, {grid} FROM embeddings", True)
    last = chain.seeds("t0", g(width), 10, 0)
    last = chain.step("t1", last, g(width))
    return chain.sql(f"SELECT CAST(cluster AS INTEGER) AS cluster, CAST(n AS BIGINT) AS n, round(c0 / 1048576.0, 6) AS c0 FROM {last}")


@query("vectors_k10", _vector_sql())
def vectors_k10(spark, sf):
    points = views.vectors(spark, sf)
    found = lloyd.run(points, TaskGroup([ClusterTask("v", 10, g(64), 0)]), "scan_merged_arrow", max_iter=1)
    return rounded(found, spark).select("cluster", "n", "c0")


def _vector_agreement_sql() -> str:
    chain, out = Chain(), []
    grid = ", ".join(f"CAST(floor((CAST(embedding[{i + 1}] AS DOUBLE) + 1.0) / 2.0 * 1048576.0 + 0.5) AS BIGINT) AS g{i}" for i in range(64))
    chain.add("p", f"SELECT row_number() OVER () AS rid, label, {grid} FROM embeddings", True)
    for k in (5, 10, 20):
        last = chain.seeds(f"k{k}_0", g(64), k, 0)
        for step in (1, 2, 3, 4):
            last = chain.step(f"k{k}_{step}", last, g(64))
        near = chain.nearest(f"l{k}", last, g(64))
        chain.add(f"ct{k}", f"SELECT l.cluster AS a, label AS b, count(*) AS n FROM p JOIN {near} l USING (rid) GROUP BY 1, 2")
        chain.add(f"r{k}", f"SELECT sum(t * (t - 1) / 2.0) AS r, sum(top) AS top FROM (SELECT a, sum(n) AS t, max(n) AS top FROM ct{k} GROUP BY 1)")
        chain.add(f"c{k}", f"SELECT sum(t * (t - 1) / 2.0) AS c FROM (SELECT b, sum(n) AS t FROM ct{k} GROUP BY 1)")
        chain.add(f"x{k}", f"SELECT sum(n * (n - 1) / 2.0) AS same, sum(n) AS total FROM ct{k}")
        chance = "r * c / (total * (total - 1) / 2.0)"
        out.append(f"SELECT 'k{k}' AS task, round((same - {chance}) / ((r + c) / 2.0 - {chance}), 6) AS adjusted_rand, round(top / total, 6) AS purity FROM r{k}, c{k}, x{k}")
    return chain.sql(" UNION ALL ".join(out))


@query("vectors_agreement", _vector_agreement_sql())
def vectors_agreement(spark, sf):
    """Adjusted Rand index and purity of k = 5, 10 and 20 against the given labels."""
    from .operators import evaluate
    from .operators.predict import nearest_udf

    points = views.vectors(spark, sf)
    group = TaskGroup([ClusterTask(f"k{k}", k, g(64), 0) for k in (5, 10, 20)])
    found = lloyd.run(points, group, "hybrid_unguided", max_iter=4)
    frames = []
    for t in group.tasks:
        mine = points.withColumn("cluster", nearest_udf(found.models[t.name])(*g(64)))
        found_ = evaluate.agreement(mine, "cluster", "label")
        frames.append(found_.select(F.lit(t.name).alias("task"), F.round("adjusted_rand", 6).alias("adjusted_rand"), F.round("purity", 6).alias("purity")))
    return frames[0].unionByName(frames[1]).unionByName(frames[2])


def _nearest_k_sql() -> str:
    chain = Chain("CU")
    seeds = chain.seeds("s", g(2), 4, 0)
    chain.add("r", f"SELECT c_custkey, cluster, (g0 - c0) * (g0 - c0) + (g1 - c1) * (g1 - c1) AS d FROM p, {seeds}")
    return chain.sql("SELECT c_custkey, CAST(cluster AS INTEGER) AS cluster, round(sqrt(d) / 1048576.0, 6) AS distance FROM r QUALIFY row_number() OVER (PARTITION BY c_custkey ORDER BY d, cluster) <= 2")


@query("udtf_nearest_k", _nearest_k_sql())
def udtf_nearest_k(spark, sf):
    """The two nearest of four centroids for each customer, by the table function."""
    udtf.register(spark)
    points = views.points(spark, sf, "CU")
    places = json.dumps(seeding.random_rows(points, 4, g(2), 0).tolist())
    points.createOrReplaceTempView("customer_points")
    rows = spark.sql(f"SELECT p.c_custkey, n.cluster, n.distance FROM customer_points p, LATERAL nearest_k(array(CAST(p.g0 AS DOUBLE), CAST(p.g1 AS DOUBLE)), '{places}', 2) n")
    return rows.withColumn("distance", F.round(F.col("distance") / 1048576.0, 6))


@query("udtf_shared_kmeans", oracle.run_sql("P3", TaskGroup([ClusterTask("coarse", 2, g(2), 4, StopRule(2)), ClusterTask("fine", 3, g(3), 0, StopRule(3))]), {"coarse": 2, "fine": 3}))
def udtf_shared_kmeans(spark, sf):
    """A script of statements over a view, as a table."""
    views.points(spark, sf, "P3").createOrReplaceTempView("points")
    script = "GROUP points INTO 2 BY g0, g1 AS coarse SEED 4 STOP AFTER 2; GROUP points INTO 3 BY g0, g1, g2 AS fine STOP AFTER 3"
    return rounded(udtf.execute(spark, script), spark)


@query("k_balance_cells", _label_chain().sql("SELECT label_t0 AS anchor, count(*) AS n FROM labelled GROUP BY 1"))
def k_balance_cells(spark, sf):
    return labelled(spark, sf, distances=False).groupBy(F.col("label_t0").alias("anchor")).agg(F.count("*").alias("n"))


def _order_query(name: str, view: str, group: TaskGroup, orders: list[str]):
    """The models are the same whatever the roles."""
    for order in orders:
        names = list(order)

        def run(spark, sf, names=names):
            return rounded(lloyd.run(views.points(spark, sf, view), group.order(names), "joint_nested", max_iter=1), spark)

        query(f"{name}_order_{order.lower()}", oracle.run_sql(view, group, 1))(run)


ROLES = TaskGroup([ClusterTask("A", 4, g(4), 0), ClusterTask("B", 4, g(6), 1), ClusterTask("C", 4, g(12), 2)])
MIXED_ROLES = TaskGroup([ClusterTask("P", 40, g(4), 0), ClusterTask("Q", 10, g(6), 1), ClusterTask("R", 20, g(12), 2)])
_order_query("w10", "P12", ROLES, ["ABC", "ACB", "BAC", "BCA", "CAB", "CBA"])
_order_query("w11", "P12", MIXED_ROLES, ["PQR", "PRQ", "QPR", "QRP", "RPQ", "RQP"])
