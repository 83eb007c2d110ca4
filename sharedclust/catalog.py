"""The registered queries of the clustering engine, each with the SQL that checks it where SQL can."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import guide as G
from .operators import assign, evaluate, features, measures, predict, recalc, seeding
from .operators.modes import Isolated, Joint, ScanMerged
from .plans import costmodel, lloyd, oracle
from .plans.oracle import Chain, run_sql
from .plans.statement import parse
from .plans.tasks import ClusterTask, StopRule, TaskGroup
from .sources import views
from .sources.tables import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return keep


def g(d: int) -> tuple[str, ...]:
    return tuple(f"g{j}" for j in range(d))


def tasks(*ks: int, d: int = 3, stop: StopRule | None = None, metric: str = "euclidean") -> TaskGroup:
    """One task for each k on the first d attributes, each with a seed of its own."""
    return TaskGroup([ClusterTask(f"t{i}", k, g(d), i, stop or StopRule(3), metric) for i, k in enumerate(ks)])


def rounded(found: lloyd.ClusterModelSet, spark: SparkSession) -> DataFrame:
    df = found.clusters(spark)
    return df.select("task", "cluster", "n", *[F.round(c, 6).alias(c) for c in df.columns[3:]])


# ---------------------------------------------------------------- preparation

_X6 = ", ".join(f"{c} AS x{j}" for j, c in enumerate(oracle.VIEWS["P6"][1]))
_NORM6 = f"""WITH src AS (SELECT {_X6} FROM lineitem), b AS (SELECT {', '.join(f'min(x{j}) AS lo{j}, max(x{j}) AS hi{j}' for j in range(6))} FROM src)
SELECT {', '.join(f'round((x{j} - lo{j}) / (hi{j} - lo{j}), 6) AS x{j}' for j in range(6))} FROM src, b"""


@query("norm_p6", _NORM6)
def norm_p6(spark, sf):
    unit = features.unit_range(views.lineitem(spark, sf).select(*views.P6), views.P6)
    return unit.select(*[F.round(c, 6).alias(f"x{j}") for j, c in enumerate(views.P6)])


@query("norm_constant_col", "SELECT count(*) AS n, sum(0.0 * l_quantity) AS total FROM lineitem")
def norm_constant_col(spark, sf):
    rows = table(spark, sf, "lineitem", ("l_quantity",)).withColumn("same", F.lit(7.0))
    return features.unit_range(rows, ("same",)).agg(F.count("*").alias("n"), F.sum("same").alias("total"))


@query("norm_z_score", "SELECT round((l_quantity - m) / s, 6) AS z FROM lineitem, (SELECT avg(l_quantity) AS m, stddev_pop(l_quantity) AS s FROM lineitem)")
def norm_z_score(spark, sf):
    return features.scale(table(spark, sf, "lineitem", ("l_quantity",)), ("l_quantity",), "score").select(F.round("l_quantity", 6).alias("z"))


@query("grid_p6", Chain("P6").sql("SELECT g0, g1, g2, g3, g4, g5, count(*) AS n FROM p GROUP BY ALL"))
def grid_p6(spark, sf):
    return views.points(spark, sf, "P6").groupBy(*g(6)).agg(F.count("*").alias("n"))


@query("minmax_p12", Chain("P12").sql("SELECT " + ", ".join(f"round(lo{j}, 6) AS lo{j}, round(hi{j}, 6) AS hi{j}" for j in range(12)) + " FROM b"))
def minmax_p12(spark, sf):
    found = views.wide(spark, sf).select(*views.P12)
    return found.agg(*[F.round(f(F.col(c).cast("double")), 6).alias(f"{n}{j}") for j, c in enumerate(views.P12) for n, f in (("lo", F.min), ("hi", F.max))])


@query("wide_p12", Chain("P12").sql("SELECT count(*) AS n, " + ", ".join(f"CAST(sum(g{j}) AS BIGINT) AS s{j}" for j in range(12)) + " FROM p"))
def wide_p12(spark, sf):
    return views.points(spark, sf, "P12").agg(F.count("*").alias("n"), *[F.sum(f"g{j}").alias(f"s{j}") for j in range(12)])


@query("attr_union", "SELECT * FROM (VALUES (0, 'g0'), (1, 'g1'), (2, 'g4'), (3, 'g5')) AS t(place, attribute)")
def attr_union(spark, sf):
    group = TaskGroup([ClusterTask("a", 2, ("g0", "g1")), ClusterTask("b", 2, ("g1", "g4")), ClusterTask("c", 2, ("g5",))])
    return spark.createDataFrame(list(enumerate(group.union_attributes())), "place int, attribute string")


_NULLS = "SELECT o_orderkey, CASE WHEN o_orderkey % 7 = 0 THEN NULL ELSE o_totalprice END AS price FROM orders"


@query("null_policy_drop", f"SELECT count(*) AS n, round(max(price), 6) AS top FROM ({_NULLS}) WHERE price IS NOT NULL")
def null_policy_drop(spark, sf):
    return features.null_policy(_some_null(spark, sf), ("price",), "drop").agg(F.count("*").alias("n"), F.round(F.max("price"), 6).alias("top"))


@query("null_policy_sentinel", f"SELECT price IS NULL AS incomplete, count(*) AS n FROM ({_NULLS}) GROUP BY 1")
def null_policy_sentinel(spark, sf):
    return features.null_policy(_some_null(spark, sf), ("price",), "sentinel").groupBy("incomplete").agg(F.count("*").alias("n"))


def _some_null(spark, sf):
    rows = table(spark, sf, "orders", ("o_orderkey", "o_totalprice"))
    return rows.select("o_orderkey", F.when(F.col("o_orderkey") % 7 != 0, F.col("o_totalprice")).alias("price"))


# -------------------------------------------------------------------- seeding


def seed_frame(spark, seeds: dict[int, np.ndarray]) -> DataFrame:
    rows = [(t, i, *map(float, r)) for t, s in seeds.items() for i, r in enumerate(s)]
    width = max(s.shape[1] for s in seeds.values())
    return spark.createDataFrame(rows, "task int, cluster int, " + ", ".join(f"c{j} double" for j in range(width)))


def _seed_select(name: str, task: int, d: int) -> str:
    return f"SELECT CAST({task} AS INTEGER) AS task, CAST(cluster AS INTEGER) AS cluster, {', '.join(f'c{j}' for j in range(d))} FROM {name}"


def _plus_plus_sql(chain: Chain, name: str, source: str, k: int, d: int, seed: int) -> None:
    """Exponential races over the distinct rows of `source`, one CTE a seed."""
    a, cols = g(d), ", ".join(g(d))
    md5 = lambda s: f"md5(concat_ws('|', {', '.join(f'CAST({x} AS VARCHAR)' for x in a)}, '{s}'))"
    chain.add(f"{name}_d", f"SELECT DISTINCT {cols} FROM {source}", True)
    last = chain.add(f"{name}_0", f"SELECT 0 AS cluster, {', '.join(f'CAST({x} AS DOUBLE) AS c{j}' for j, x in enumerate(a))} FROM {name}_d ORDER BY {md5(seed)}, {cols} LIMIT 1", True)
    for i in range(1, k):
        rank = " + ".join(f"({x} - c{j}) * ({x} - c{j})" for j, x in enumerate(a))
        u = f"((CAST('0x' || substr({md5(seed + i)}, 1, 8) AS BIGINT) + 0.5) / 4294967296.0)"
        chain.add(f"{name}_r{i}", f"SELECT {cols}, min({rank}) AS d FROM {name}_d, {last} GROUP BY ALL", True)
        last = chain.add(
            f"{name}_{i}",
            f"SELECT * FROM {last} UNION ALL (SELECT {i} AS cluster, {', '.join(f'CAST({x} AS DOUBLE)' for x in a)} FROM {name}_r{i} WHERE d > 0 ORDER BY -ln({u}) / d, {cols} LIMIT 1)",
            True,
        )
    chain.add(name, f"SELECT * FROM {last}")


def _pp_sql(k: int, d: int, seed: int, fraction: float | None = None) -> str:
    chain = Chain("P3")
    source = "p"
    if fraction:
        h = f"md5(concat_ws('|', {', '.join(f'CAST({x} AS VARCHAR)' for x in g(d))}, '{seed}'))"
        source = chain.add("q", f"SELECT * FROM p WHERE CAST('0x' || substr({h}, 1, 8) AS BIGINT) < {int(fraction * (1 << 32))}")
    _plus_plus_sql(chain, "s", source, k, d, seed)
    return chain.sql(_seed_select("s", 0, d))


def _random_seed_sql() -> str:
    chain = Chain("P3")
    return chain.sql(_seed_select(chain.seeds("s", g(3), 5, 3), 0, 3))


@query("seed_random", _random_seed_sql())
def seed_random(spark, sf):
    return seed_frame(spark, {0: seeding.random_rows(views.points(spark, sf, "P3"), 5, g(3), 3)})


@query("seed_explicit", "SELECT * FROM (VALUES (0, 0, 1.0::DOUBLE, 2.0::DOUBLE), (0, 1, 3.0::DOUBLE, 4.0::DOUBLE)) AS t(task, cluster, c0, c1)")
def seed_explicit(spark, sf):
    return seed_frame(spark, {0: seeding.explicit([(1, 2), (3, 4)])})


@query("seed_plus_plus_k4", _pp_sql(4, 3, 5))
def seed_plus_plus_k4(spark, sf):
    return seed_frame(spark, {0: seeding.plus_plus(views.points(spark, sf, "P3"), 4, g(3), 5)})


@query("seed_pp_sample", _pp_sql(4, 3, 5, 0.06))
def seed_pp_sample(spark, sf):
    return seed_frame(spark, {0: seeding.plus_plus(views.points(spark, sf, "P3"), 4, g(3), 5, 0.06)})


def _group_seed_sql() -> str:
    chain = Chain("P3")
    _plus_plus_sql(chain, "s", "p", 3, 3, 5)
    _plus_plus_sql(chain, "u", "p", 4, 3, 9)
    return chain.sql(_seed_select("s", 0, 3) + " UNION ALL " + _seed_select("u", 1, 3))


@query("seed_group", _group_seed_sql())
def seed_group(spark, sf):
    found = seeding.plus_plus_group(views.points(spark, sf, "P3"), {"a": (3, g(3), 5), "b": (4, g(3), 9)})
    return seed_frame(spark, {0: found["a"], 1: found["b"]})


@query("seed_parallel")
def seed_parallel(spark, sf):
    return seed_frame(spark, {0: seeding.parallel(views.points(spark, sf, "P3"), 6, g(3), 1)})


# ----------------------------------------------------------------- assignment


def _assign_sql(view: str, k: int, d: int, metric: str = "euclidean", seed: int = 0) -> str:
    chain = Chain(view)
    near = chain.nearest("a", chain.seeds("s", g(d), k, seed), g(d), metric)
    return chain.sql(f"SELECT CAST(cluster AS INTEGER) AS cluster, count(*) AS n, CAST(sum(g0) AS BIGINT) AS s0 FROM p JOIN {near} USING (rid) GROUP BY 1")


def _sized(labelled: DataFrame, column: str = "cluster") -> DataFrame:
    return labelled.groupBy(F.col(column).cast("int").alias("cluster")).agg(F.count("*").alias("n"), F.sum("g0").alias("s0"))


def _assigned(view: str, k: int, d: int, metric: str = "euclidean"):
    def run(spark, sf):
        points = views.points(spark, sf, view)
        seeds = seeding.random_rows(points, k, g(d), 0)
        return _sized(points.withColumn("cluster", assign.label(g(d), seeds, metric)))

    return run


for _name, _metric in (("exhaustive", "euclidean"), ("manhattan", "manhattan"), ("chebyshev", "chebyshev"), ("angular", "angular"), ("squared", "squared_euclidean"), ("cosine", "cosine")):
    query(f"assign_{_name}", _assign_sql("P3", 6, 3, _metric))(_assigned("P3", 6, 3, _metric))


def _second_sql() -> str:
    chain = Chain("P3")
    seeds = chain.seeds("s", g(3), 6, 0)
    rank = " + ".join(f"(g{j} - c{j}) * (g{j} - c{j})" for j in range(3))
    chain.add("r", f"SELECT rid, g0, cluster, row_number() OVER (PARTITION BY rid ORDER BY {rank}, cluster) AS place FROM p, {seeds}")
    return chain.sql("SELECT CAST(cluster AS INTEGER) AS cluster, count(*) AS n, CAST(sum(g0) AS BIGINT) AS s0 FROM r WHERE place = 2 GROUP BY 1")


@query("assign_second_nearest", _second_sql())
def assign_second_nearest(spark, sf):
    points = views.points(spark, sf, "P3")
    return _sized(points.withColumn("cluster", assign.second_nearest(g(3), seeding.random_rows(points, 6, g(3), 0))["c"]))


@query("assign_batch_kernel", _assign_sql("P3", 6, 3))
def assign_batch_kernel(spark, sf):
    points = views.points(spark, sf, "P3")
    return _sized(points.withColumn("cluster", predict.nearest_udf(seeding.random_rows(points, 6, g(3), 0))(*g(3))))


def _guide_chain() -> tuple[Chain, str, str]:
    chain = Chain("P2")
    one, two = chain.seeds("s", g(2), 4, 0), chain.seeds("t", g(2), 8, 1)
    dist = "sqrt((s.c0 - t.c0) * (s.c0 - t.c0) + (s.c1 - t.c1) * (s.c1 - t.c1))"
    chain.add("across", f"SELECT s.cluster AS anchor, t.cluster AS centroid, {dist} AS d FROM {one} s, {two} t", True)
    return chain, one, two


def _guide_seeds(points):
    return seeding.random_rows(points, 4, g(2), 0), seeding.random_rows(points, 8, g(2), 1)


@query("guide_thresholds_compact", _guide_chain()[0].sql("SELECT CAST(anchor AS INTEGER) AS anchor, CAST(centroid AS INTEGER) AS centroid, round((d - min(d) OVER (PARTITION BY anchor)) / 1048576.0, 6) AS gap FROM across"))
def guide_thresholds_compact(spark, sf):
    built = G.build(*_guide_seeds(views.points(spark, sf, "P2")))
    rows = [(i, k, float(built.by_centroid[i, k]) / 2**20) for i in range(4) for k in range(8)]
    return spark.createDataFrame(rows, "anchor int, centroid int, gap double").withColumn("gap", F.round("gap", 6))


@query(
    "guide_thresholds_pairs",
    _guide_chain()[0].sql("SELECT CAST(a.anchor AS INTEGER) AS anchor, count(*) AS pairs, round(sum(a.d - b.d) / 1048576.0, 4) AS total FROM across a JOIN across b ON a.anchor = b.anchor AND a.d > b.d GROUP BY 1"),
)
def guide_thresholds_pairs(spark, sf):
    built = G.build_pairs(*_guide_seeds(views.points(spark, sf, "P2")))
    rows = [(i, len(x), float(x.sum()) / 2**20) for i, x in enumerate(built.differences)]
    return spark.createDataFrame(rows, "anchor int, pairs long, total double").withColumn("total", F.round("total", 4))


def _survivor_sql(final: str) -> str:
    chain, one, two = _guide_chain()
    chain.nearest("near", one, g(2))
    chain.add("gaps", "SELECT anchor, centroid, d - min(d) OVER (PARTITION BY anchor) AS gap FROM across")
    return chain.sql(final)


@query("guide_survivors", _survivor_sql("SELECT CAST(n.cluster AS INTEGER) AS anchor, CAST(centroid AS INTEGER) AS survivor, count(*) AS n FROM near n JOIN gaps ON anchor = n.cluster AND gap <= 2 * sqrt(n.d) * (1 + pow(2, -40)) + pow(2, -40) GROUP BY 1, 2"))
def guide_survivors(spark, sf):
    points = views.points(spark, sf, "P2")
    return assign.survivors(points, *_guide_seeds(points), g(2)).groupBy("anchor", "survivor").agg(F.count("*").alias("n"))


def _follower_sql() -> str:
    chain = Chain("P2")
    near = chain.nearest("a", chain.seeds("t", g(2), 8, 1), g(2))
    return chain.sql(f"SELECT CAST(cluster AS INTEGER) AS cluster, count(*) AS n, CAST(sum(g0) AS BIGINT) AS s0 FROM p JOIN {near} USING (rid) GROUP BY 1")


@query("assign_guided", _follower_sql())
def assign_guided(spark, sf):
    points = views.points(spark, sf, "P2")
    return _sized(assign.guided_sql(points, *_guide_seeds(points), g(2)))


def _guided_by(kind: str, view: str = "P2", anchor: int = 2, follower: int = 2):
    """The follower's clusters by a batch kernel, through the partial sums of the hybrid mode."""

    def run(spark, sf):
        from .operators.modes import arrow_partials

        points = views.points(spark, sf, view)
        group = TaskGroup([ClusterTask("a", 4, g(anchor), 0), ClusterTask("b", 8, g(follower), 1)], "a", "b")
        partials = arrow_partials(points, group, lloyd.start(points, group), joint=False, guided=kind)
        # Each partition has a row a cluster, so that a table of several files needs a second sum.
        return recalc.finish(partials.where("task = 1")).select("cluster", F.col("n").cast("long").alias("n"), F.col("s0").cast("long").alias("s0"))

    return run


for _kind in ("nearest", "all", "bounds", "sequential", "chain"):
    query(f"assign_guided_{ {'all': 'allguides', 'sequential': 'intra'}.get(_kind, _kind) }", _follower_sql())(_guided_by(_kind))


def _subset_sql() -> str:
    chain = Chain("P3")
    near = chain.nearest("a", chain.seeds("t", g(2), 8, 1), g(2))
    return chain.sql(f"SELECT CAST(cluster AS INTEGER) AS cluster, count(*) AS n, CAST(sum(g0) AS BIGINT) AS s0 FROM p JOIN {near} USING (rid) GROUP BY 1")


query("assign_guided_subset", _subset_sql())(_guided_by("nearest", "P3", 3, 2))

# ---------------------------------------------------------------------- modes

PAIR = tasks(2, 4)


def _mode(name: str, view: str, group: TaskGroup, mode, steps: int):
    def run(spark, sf):
        return rounded(lloyd.run(views.points(spark, sf, view), group, mode, max_iter=steps), spark)

    query(name, run_sql(view, group, steps))(run)


for _steps in (1, 3):
    _mode(f"isolated_{_steps}it", "P3", PAIR, "isolated", _steps)
    _mode(f"scan_merged_{_steps}it", "P3", PAIR, "scan_merged", _steps)
for _name, _m in {
    "isolated_raw_3it": "isolated_raw", "isolated_cached_3it": "isolated_cached", "isolated_concurrent_3it": "isolated_concurrent", "scan_merged_raw_3it": "scan_merged_raw",
    "scan_merged_arrow_3it": "scan_merged_arrow", "joint_cells_3it": "joint_cells", "joint_raw_3it": "joint_raw", "joint_nested_3it": "joint_nested", "joint_guided_3it": "joint_guided",
    "joint_dense_3it": "joint_dense", "hybrid_3it": "hybrid", "auto_3it": "auto",
}.items():
    _mode(_name, "P3", PAIR, _m, 3)
_mode("joint_m1", "P3", tasks(5), "joint_cells", 3)
_mode("joint_five_tasks", "P3", tasks(2, 4, 6, 8, 10), "joint_nested", 2)
MIXED = TaskGroup([ClusterTask("a", 3, ("g0", "g1"), 0), ClusterTask("b", 4, ("g1", "g2", "g3"), 1), ClusterTask("c", 2, ("g0", "g1", "g2", "g3", "g4", "g5"), 2)])
DISJOINT = TaskGroup([ClusterTask("a", 3, ("g0", "g1"), 0), ClusterTask("b", 4, ("g2", "g4"), 1)])
for _layout in ("cells", "nested", "dense", "guided"):
    _mode(f"joint_mixed_attrs_{_layout}", "P6", MIXED, f"joint_{_layout}", 2)
_mode("joint_disjoint_attrs", "P6", DISJOINT, "joint_nested", 2)
SEGMENT = TaskGroup([ClusterTask("two", 2, g(4), 0), ClusterTask("four", 4, g(4), 1), ClusterTask("narrow", 2, ("g0", "g2"), 2)])
_mode("w1_segmentation", "CU", SEGMENT, "joint_cells", 3)
_mode("events_joint", "EV", tasks(3, 5, d=4), "joint_nested", 3)
_mode("w18_docs", "DOC", tasks(3, 4, d=4), "joint_nested", 2)

CENTROID_TOY = TaskGroup([ClusterTask("a", 2, ("g0",), ((0.3 * 2**20,), (0.8 * 2**20,))), ClusterTask("b", 4, ("g0",), tuple((x * 2**20,) for x in (0.15, 0.5, 0.7, 0.95)))], "a", "b")
TOY = (0.45, 0.40, 0.18, 0.75, 0.91, 0.58)


@query(
    "w2_toy",
    "SELECT * FROM (VALUES (0, 0, 3, 0.3433::DOUBLE), (0, 1, 3, 0.7467::DOUBLE), (1, 0, 1, 0.18::DOUBLE), (1, 1, 3, 0.4767::DOUBLE), (1, 2, 1, 0.75::DOUBLE), (1, 3, 1, 0.91::DOUBLE)) AS t(task, cluster, n, c0)",
)
def w2_toy(spark, sf):
    points = spark.createDataFrame([(round(x * 2**20),) for x in TOY], "g0 long")
    found = rounded(lloyd.run(points, CENTROID_TOY, "joint_guided", max_iter=1), spark)
    return found.select("task", "cluster", F.col("n").cast("int").alias("n"), F.round("c0", 4).alias("c0"))


def _partials_sql() -> str:
    chain = Chain("P3")
    chain.nearest("a", chain.seeds("s", g(3), 2, 0), g(3))
    chain.nearest("f", chain.seeds("t", g(3), 4, 1), g(3))
    sums = ", ".join(f"CAST(sum(g{j}) AS BIGINT) AS s{j}" for j in range(3))
    q = "+".join(f"g{j}*g{j}" for j in range(3))
    return chain.sql(f"SELECT CAST(a.cluster AS INTEGER) AS anchor, CAST(f.cluster AS INTEGER) AS cluster, count(*) AS n, {sums}, CAST(sum(CAST({q} AS HUGEINT)) AS DOUBLE) AS squares FROM p JOIN a USING (rid) JOIN f USING (rid) GROUP BY 1, 2")


def _partials(mode):
    def run(spark, sf):
        points, group = views.points(spark, sf, "P3"), TaskGroup(PAIR.tasks, "t0", "t1")
        parts = mode.partials(points, group, lloyd.start(points, group)).where("task = 1")
        squares = F.col("q_hi").cast("decimal(30,0)") * 1048576 + F.col("q_lo")
        return parts.select("anchor", "cluster", "n", "s0", "s1", "s2", squares.cast("double").alias("squares"))

    return run


for _name, _layout in (("joint_partials", "cells"), ("joint_partials_nested", "nested"), ("joint_partials_dense", "dense")):
    query(_name, _partials_sql())(_partials(Joint(layout=_layout)))


def _anchor_total_sql() -> str:
    chain = Chain("P3")
    chain.nearest("a", chain.seeds("s", g(3), 3, 0), g(3))
    one = "SELECT {} AS total_from, CAST(cluster AS INTEGER) AS cluster, count(*) AS n, CAST(sum(g0) AS BIGINT) AS s0 FROM p JOIN a USING (rid) GROUP BY 2"
    return chain.sql(one.format("'t1'") + " UNION ALL " + one.format("'t2'"))


@query("joint_anchor_from_each_follower", _anchor_total_sql())
def joint_anchor_from_each_follower(spark, sf):
    points, group = views.points(spark, sf, "P3"), TaskGroup(tasks(3, 4, 5).tasks, "t0", "t1")
    parts = Joint().partials(points, group, lloyd.start(points, group))
    out = [recalc.joint(parts, group, f).where("task = 0").select(F.lit(f).alias("total_from"), "cluster", F.col("n").cast("long").alias("n"), F.col("s0").cast("long").alias("s0")) for f in ("t1", "t2")]
    return out[0].unionByName(out[1])


FAR = TaskGroup([ClusterTask("far", 3, g(2), ((0.0, 0.0), (500_000.0, 500_000.0), (9e6, 9e6))), ClusterTask("t", 2, g(2), 1)])
_mode("empty_cluster_keep", "P2", FAR, "joint_cells", 2)


@query("empty_cluster_drop", run_sql("P2", TaskGroup([FAR.tasks[0]]), 1).replace("FROM t0_1", "FROM t0_1 WHERE n > 0"))
def empty_cluster_drop(spark, sf):
    return rounded(lloyd.run(views.points(spark, sf, "P2"), TaskGroup([FAR.tasks[0]]), "isolated", max_iter=1, empty="drop"), spark)


def _reseed_sql() -> str:
    """After the first step the unused centroid takes the place of the point farthest from the others."""
    chain, d = Chain("P2"), "cluster, n"
    once = chain.step("t0_1", chain.given("t0_0", FAR.tasks[0].init), g(2))
    chain.nearest("far", chain.add("used", f"SELECT * FROM {once} WHERE n > 0"), g(2))
    chain.add("pick", "SELECT g0, g1 FROM p JOIN far USING (rid) ORDER BY d DESC, g0 DESC, g1 DESC LIMIT 1")
    moved = chain.add("t0_1r", f"SELECT {d}, CASE WHEN n = 0 THEN CAST(g0 AS DOUBLE) ELSE c0 END AS c0, CASE WHEN n = 0 THEN CAST(g1 AS DOUBLE) ELSE c1 END AS c1 FROM {once}, pick", True)
    first = chain.step("t0_2", moved, g(2))
    second = chain.step("t1_2", chain.step("t1_1", chain.seeds("t1_0", g(2), 2, 1), g(2)), g(2))
    return chain.sql(" UNION ALL ".join(f"SELECT {oracle.model_columns(i, g(2), g(2))} FROM {t}" for i, t in enumerate((first, second))))


@query("empty_cluster_reseed", _reseed_sql())
def empty_cluster_reseed(spark, sf):
    return rounded(lloyd.run(views.points(spark, sf, "P2"), FAR, "scan_merged", max_iter=2, empty="reseed_farthest"), spark)


def _stop_sql(rule: str, group: TaskGroup, d: int, limit: float, most: int) -> str:
    """Iterations until the rule is met: all are unrolled, the first that meets it counts."""
    chain, out = Chain("P2"), []
    for i, t in enumerate(group.tasks):
        last = chain.seeds(f"t{i}_0", g(d), t.k, t.init)
        tests = []
        for s in range(1, most + 1):
            now = chain.step(f"t{i}_{s}", last, g(d))
            if rule == "shift":
                move = " + ".join(f"(a.c{j} - b.c{j}) * (a.c{j} - b.c{j})" for j in range(d))
                value = f"(SELECT sum(sqrt({move})) / 1048576.0 FROM {last} a JOIN {now} b USING (cluster))"
            else:
                value = f"(SELECT sum(d) / pow(2, 40) FROM a_t{i}_{s})"
            tests.append(f"WHEN {value} {'<' if rule == 'shift' else '<='} {limit} THEN {s}")
            last = now
        out.append(f"SELECT '{t.name}' AS task, CAST(CASE {' '.join(tests)} ELSE {most} END AS INTEGER) AS iterations")
    return chain.sql(" UNION ALL ".join(out))


def _iterations(found, spark):
    return spark.createDataFrame(list(found.iterations.items()), "task string, iterations int")


SHIFT = tasks(2, 3, d=2, stop=StopRule(6, shift=0.05))
RSS = tasks(2, 3, d=2, stop=StopRule(6, rss=1250.0))


@query("stop_shift", _stop_sql("shift", SHIFT, 2, 0.05, 6))
def stop_shift(spark, sf):
    return _iterations(lloyd.run(views.points(spark, sf, "P2"), SHIFT, "joint_cells"), spark)


@query("stop_rss", _stop_sql("rss", RSS, 2, 1250.0, 6))
def stop_rss(spark, sf):
    return _iterations(lloyd.run(views.points(spark, sf, "P2"), RSS, "hybrid"), spark)


# ------------------------------------------------------------------- measures

_PUBLISHED = [((40, 60), .66), ((40, 80), .69), ((40, 100), .72), ((40, 200), .74), ((60, 200), .79), ((80, 200), .82), ((100, 200), .85), ((40, 60, 80), .68), ((40, 60, 80, 100), .68), ((40, 60, 80, 100, 200), .69)]


@query(
    "k_saving",
    "SELECT * FROM (VALUES " + ", ".join(f"('{'-'.join(map(str, ks))}', round({a} * {sum(ks[1:])} * 100.0 / {sum(ks)}, 4)::DOUBLE, round({ks[0]} + (1 - {a}) * {sum(ks[1:])}, 4)::DOUBLE)" for ks, a in _PUBLISHED) + ") AS t(ks, saving, guided)",
)
def k_saving(spark, sf):
    rows = [("-".join(map(str, ks)), round(costmodel.saving_percent(a, ks), 4), round(costmodel.distances(ks, a), 4)) for ks, a in _PUBLISHED]
    return spark.createDataFrame(rows, "ks string, saving double, guided double")


@query(
    "k_cost_model",
    "SELECT * FROM (VALUES "
    + ", ".join(
        f"('{'-'.join(map(str, ks))}', {sum(ks)}*56, {ks[0]}*(4+56*({' + '.join(f'CAST(ceil({k}/{ks[0]}.0+1) AS INT)' for k in ks[1:])})), {sum(ks)}*56-{ks[0]}*52, {len(ks)}*1000, 1000, 56, {48 + (len(ks) - 1) * 8 + 4})"
        for ks, _ in _PUBLISHED
    )
    + ") AS t(ks, scan_merged, joint_table, joint_network, records_merged, records_joint, size_merged, size_joint)",
)
def k_cost_model(spark, sf):
    rows = [
        ("-".join(map(str, ks)), costmodel.post_bytes_scan_merged(ks, 6), costmodel.post_bytes_joint(ks, 6), int(costmodel.post_bytes_joint(ks, 6, "network")), costmodel.pre_records(1000, len(ks), False), costmodel.pre_records(1000, len(ks), True), costmodel.pre_size(6, len(ks), False), costmodel.pre_size(6, len(ks), True))
        for ks, _ in _PUBLISHED
    ]
    return spark.createDataFrame(rows, "ks string, scan_merged int, joint_table int, joint_network int, records_merged int, records_joint int, size_merged int, size_joint int")


@query("k_distances", _survivor_sql("SELECT count(*) + (SELECT 4 * count(*) FROM p) AS guided, (SELECT 12 * count(*) FROM p) AS unguided FROM near n JOIN gaps ON anchor = n.cluster AND gap <= 2 * sqrt(n.d) * (1 + pow(2, -40)) + pow(2, -40)"))
def k_distances(spark, sf):
    points = views.points(spark, sf, "P2")
    group = TaskGroup([ClusterTask("a", 4, g(2), 0), ClusterTask("b", 8, g(2), 1)], "a", "b")
    models = lloyd.start(points, group)
    total = lambda mode: mode.partials(points, group, models).agg(F.sum("examined").cast("long").alias("x"))
    return total(Joint(layout="nested", guided="nearest")).withColumnRenamed("x", "guided").join(F.broadcast(total(Joint()).withColumnRenamed("x", "unguided")))


def _gaps(chain: Chain, name: str, one: str, near: str, two: str, d: int) -> str:
    """The follower distances that guiding leaves: the pairs of a point and a centroid whose gap is within twice the point's radius."""
    dist = "sqrt(" + " + ".join(f"(s.c{j} - t.c{j}) * (s.c{j} - t.c{j})" for j in range(d)) + ")"
    chain.add(f"g{name}", f"SELECT s.cluster AS anchor, {dist} - min({dist}) OVER (PARTITION BY s.cluster) AS gap FROM {one} s, {two} t", True)
    return chain.add(f"x{name}", f"SELECT count(*) AS x FROM {near} n JOIN g{name} ON anchor = n.cluster AND gap <= 2 * sqrt(n.d) * (1 + pow(2, -40)) + pow(2, -40)", True)


def _alpha_columns(ks, examined: list[str]) -> str:
    alpha = f"(1 - ({' + '.join(f'(SELECT x FROM {x})' for x in examined)})::DOUBLE / ((SELECT count(*) FROM p) * {sum(ks[1:])}))"
    return f"'{'-'.join(map(str, ks))}' AS ks, round({alpha}, 4) AS alpha, round(100 * {alpha} * {sum(ks[1:])} / {sum(ks)}, 2) AS saving, round({ks[0]} + (1 - {alpha}) * {sum(ks[1:])}, 2) AS guided"


def _alpha_table_sql() -> str:
    out = []
    for view, d in (("P2", 2), ("P3", 3), ("P6", 6)):
        chain, models, parts = Chain(view), {}, []
        for ks in ((8, 8), (40, 60), (40, 200)):
            for i, k in enumerate(ks):
                if (k, i) not in models:
                    last = chain.seeds(f"t{i}_{k}_0", g(d), k, i)
                    for step in (1, 2):
                        last = chain.step(f"t{i}_{k}_{step}", last, g(d))
                    models[k, i] = last, chain.nearest(f"n{i}_{k}", last, g(d))
            one, near = models[ks[0], 0]
            x = _gaps(chain, f"{ks[0]}_{ks[1]}", one, near, models[ks[1], 1][0], d)
            parts.append(f"SELECT '{view}' AS view, {_alpha_columns(ks, [x])}, {sum(ks)}::DOUBLE AS unguided")
        out.append(f"SELECT * FROM ({chain.sql(' UNION ALL '.join(parts))})")
    return " UNION ALL ".join(out)


@query("k_alpha_table", _alpha_table_sql())
def k_alpha_table(spark, sf):
    """Discard factor and saving on three views after two iterations, as the published table has them for its data."""
    rows = []
    for view, d in (("P2", 2), ("P3", 3), ("P6", 6)):
        points = views.points(spark, sf, view).persist()
        for ks in ((8, 8), (40, 60), (40, 200)):
            group = TaskGroup(tasks(*ks, d=d).tasks, "t0", "t1")
            models = lloyd.run(points, group, "hybrid_unguided", max_iter=2).models
            m = measures.discard_factor(points, group, models)
            rows.append((view, "-".join(map(str, ks)), round(m["alpha"], 4), round(m["saving"], 2), round(m["guided"], 2), float(m["unguided"])))
        points.unpersist()
    return spark.createDataFrame(rows, "view string, ks string, alpha double, saving double, guided double, unguided double")


def _lists_sql() -> str:
    """Survivors of each follower at the seeds, from the sorted gaps of an anchor cluster and the sorted radii of its points."""
    chain, ones, twos, parts = Chain("P3"), {}, {}, []
    for ks, _ in _PUBLISHED:
        if ks[0] not in ones:
            seeds = chain.seeds(f"s{ks[0]}", g(3), ks[0], 0)
            ones[ks[0]] = seeds, chain.nearest(f"n{ks[0]}", seeds, g(3))
        one, near = ones[ks[0]]
        examined = []
        for i, k in enumerate(ks[1:], 1):
            if (k, i) not in twos:
                twos[k, i] = chain.seeds(f"f{k}_{i}", g(3), k, i)
            name = f"{ks[0]}_{k}_{i}"
            examined.append(f"x{name}")
            if f"x{name} AS" not in "".join(chain.parts):
                _gaps(chain, name, one, near, twos[k, i], 3)
        parts.append(f"SELECT {_alpha_columns(ks, examined)}")
    return chain.sql(" UNION ALL ".join(parts))


@query("k_alpha_lists", _lists_sql())
def k_alpha_lists(spark, sf):
    """Discard factor, saving and distances a point of the ten published lists of k, at the seeds."""
    points, rows = views.points(spark, sf, "P3").persist(), []
    wanted = {f"{k}_{i}": (k, g(3), i) for ks, _ in _PUBLISHED for i, k in enumerate(ks)}
    seeds = seeding.random_rows_group(points, wanted)
    for ks, _ in _PUBLISHED:
        group = TaskGroup(tasks(*ks).tasks, "t0", "t1")
        m = measures.discard_factor(points, group, {f"t{i}": seeds[f"{k}_{i}"] for i, k in enumerate(ks)})
        rows.append(("-".join(map(str, ks)), round(m["alpha"], 4), round(m["saving"], 2), round(m["guided"], 2)))
    points.unpersist()
    return spark.createDataFrame(rows, "ks string, alpha double, saving double, guided double")


@query("k_records_pre", "SELECT count(*) * 2 AS scan_merged, count(*) AS joint FROM lineitem")
def k_records_pre(spark, sf):
    points = views.points(spark, sf, "P3")
    models = lloyd.start(points, PAIR)
    merged = ScanMerged(combine=False).partials(points, PAIR, models).agg(F.sum("n").alias("scan_merged"))
    joint = Joint(combine=False).partials(points, TaskGroup(PAIR.tasks, "t0", "t1"), models).agg(F.sum("n").alias("joint"))
    return merged.join(F.broadcast(joint))


def _label_chain(ks=(2, 4, 6), view="P3", d=3) -> Chain:
    chain = Chain(view)
    for i, k in enumerate(ks):
        chain.nearest(f"l{i}", chain.seeds(f"s{i}", g(d), k, i), g(d))
    joins = " ".join(f"JOIN l{i} USING (rid)" for i in range(1, len(ks)))
    keys = "".join(f"{k}, " for k in oracle.VIEWS[view][2])
    chain.add("labelled", f"SELECT p.rid, {keys}{', '.join(g(d))}, {', '.join(f'CAST(l{i}.cluster AS INTEGER) AS label_t{i}, round(sqrt(l{i}.d) / 1048576.0, 6) AS dist_t{i}' for i in range(len(ks)))} FROM p JOIN l0 USING (rid) {joins}", True)
    return chain


def labelled(spark, sf, ks=(2, 4, 6), view="P3", d=3, distances=True) -> DataFrame:
    points, group = views.points(spark, sf, view), tasks(*ks, d=d)
    return predict.label_all(points, group, lloyd.start(points, group), distances)


@query("k_keys_post", _label_chain().sql("SELECT count(DISTINCT label_t0) + count(DISTINCT label_t1) + count(DISTINCT label_t2) AS scan_merged, count(DISTINCT label_t0) AS joint FROM labelled"))
def k_keys_post(spark, sf):
    keys = measures.keys_per_partition(labelled(spark, sf), ["label_t0", "label_t1", "label_t2"])
    return keys.agg(F.max(F.col("label_t0") + F.col("label_t1") + F.col("label_t2")).alias("scan_merged"), F.max("label_t0").alias("joint"))


@query("k_cells", _label_chain().sql("SELECT 'label_t1' AS follower, count(*) AS cells FROM (SELECT DISTINCT label_t0, label_t1 FROM labelled) UNION ALL SELECT 'label_t2', count(*) FROM (SELECT DISTINCT label_t0, label_t2 FROM labelled)"))
def k_cells(spark, sf):
    return measures.occupied_cells(labelled(spark, sf), "label_t0", ["label_t1", "label_t2"])


def _rss_sql() -> str:
    chain, out = Chain("P3"), []
    for i, k in enumerate((2, 4)):
        near = chain.nearest(f"l{i}", chain.seeds(f"s{i}", g(3), k, i), g(3))
        out.append(f"SELECT 't{i}' AS task, round(sum(d) / pow(2, 40), 3) AS rss FROM {near}")
    return chain.sql(" UNION ALL ".join(out))


@query("k_rss", _rss_sql())
def k_rss(spark, sf):
    found = lloyd.run(views.points(spark, sf, "P3"), PAIR, "joint_cells", max_iter=1)
    return spark.createDataFrame([(h["task"], float(h["rss"])) for h in found.history], "task string, rss double").withColumn("rss", F.round("rss", 3))


def _shift_sql() -> str:
    chain, out = Chain("P3"), []
    for i, k in enumerate((2, 4)):
        last = chain.seeds(f"t{i}_0", g(3), k, i)
        for s in (1, 2, 3):
            now = chain.step(f"t{i}_{s}", last, g(3))
            move = " + ".join(f"(a.c{j} - b.c{j}) * (a.c{j} - b.c{j})" for j in range(3))
            out.append(f"SELECT 't{i}' AS task, {s} AS iteration, round(sum(sqrt({move})) / 1048576.0, 6) AS shift FROM {last} a JOIN {now} b USING (cluster)")
            last = now
    return chain.sql(" UNION ALL ".join(out))


@query("k_shift", _shift_sql())
def k_shift(spark, sf):
    found = lloyd.run(views.points(spark, sf, "P3"), PAIR, "joint_nested", max_iter=3)
    rows = [(h["task"], h["iteration"], h["shift"]) for h in found.history]
    return spark.createDataFrame(rows, "task string, iteration int, shift double").withColumn("shift", F.round("shift", 6))


@query("k_size_density", _label_chain().sql("SELECT label_t1, count(*) AS n, round(avg(dist_t1), 5) AS mean_dist, round(max(dist_t1), 5) AS radius, round(count(*) / avg(dist_t1), 1) AS density FROM labelled GROUP BY 1"))
def k_size_density(spark, sf):
    found = evaluate.describe(labelled(spark, sf), "label_t1", "dist_t1")
    return found.select("label_t1", "n", F.round("mean_dist", 5).alias("mean_dist"), F.round("radius", 5).alias("radius"), F.round("density", 1).alias("density"))


def _agreement_sql() -> str:
    chain = _label_chain()
    chain.add("ct", "SELECT label_t0 AS a, label_t1 AS b, count(*) AS n FROM labelled GROUP BY 1, 2")
    chain.add("r", "SELECT sum(t * (t - 1) / 2.0) AS r, sum(top) AS top FROM (SELECT a, sum(n) AS t, max(n) AS top FROM ct GROUP BY 1)")
    chain.add("k", "SELECT sum(t * (t - 1) / 2.0) AS c FROM (SELECT b, sum(n) AS t FROM ct GROUP BY 1)")
    chain.add("x", "SELECT sum(n * (n - 1) / 2.0) AS same, sum(n) AS total FROM ct")
    chance = "r * c / (total * (total - 1) / 2.0)"
    return chain.sql(f"SELECT round((same - {chance}) / ((r + c) / 2.0 - {chance}), 6) AS adjusted_rand, round(top / total, 6) AS purity FROM r, k, x")


@query("k_agreement", _agreement_sql())
def k_agreement(spark, sf):
    found = evaluate.agreement(labelled(spark, sf), "label_t0", "label_t1")
    return found.select(F.round("adjusted_rand", 6).alias("adjusted_rand"), F.round("purity", 6).alias("purity"))


# ------------------------------------------------------- labelling and profile


@query("label_all", _label_chain().sql("SELECT g0, g1, g2, label_t0, label_t1, label_t2, count(*) AS n FROM labelled GROUP BY ALL"))
def label_all(spark, sf):
    return labelled(spark, sf, distances=False).groupBy("g0", "g1", "g2", "label_t0", "label_t1", "label_t2").agg(F.count("*").alias("n"))


def _segments(spark, sf):
    customers = views.customers(spark, sf).select("c_custkey", "c_mktsegment", "c_nationkey", "c_acctbal")
    return labelled(spark, sf, (2, 4), "CU", 4).join(customers, "c_custkey")


_SEGMENTS = "SELECT l.*, c_mktsegment, c_nationkey, c_acctbal FROM labelled l JOIN customer USING (c_custkey)"


@query("cluster_profile_cube", _label_chain((2, 4), "CU", 4).sql(f"SELECT label_t1, c_mktsegment, count(*) AS n FROM ({_SEGMENTS}) GROUP BY CUBE (label_t1, c_mktsegment)"))
def cluster_profile_cube(spark, sf):
    return _segments(spark, sf).cube("label_t1", "c_mktsegment").agg(F.count("*").alias("n"))


@query("cluster_profile_rollup", _label_chain((2, 4), "CU", 4).sql(f"SELECT label_t1, c_mktsegment, count(*) AS n, round(avg(c_acctbal), 4) AS balance FROM ({_SEGMENTS}) GROUP BY ROLLUP (label_t1, c_mktsegment)"))
def cluster_profile_rollup(spark, sf):
    return _segments(spark, sf).rollup("label_t1", "c_mktsegment").agg(F.count("*").alias("n"), F.round(F.avg("c_acctbal"), 4).alias("balance"))


@query("cluster_topk_members", _label_chain((2, 4), "CU", 4).sql("SELECT label_t1, c_custkey, dist_t1 FROM labelled QUALIFY row_number() OVER (PARTITION BY label_t1 ORDER BY dist_t1, c_custkey) <= 5"))
def cluster_topk_members(spark, sf):
    rows = labelled(spark, sf, (2, 4), "CU", 4).withColumn("dist_t1", F.round("dist_t1", 6))
    place = F.row_number().over(Window.partitionBy("label_t1").orderBy("dist_t1", "c_custkey"))
    return rows.withColumn("place", place).where("place <= 5").select("label_t1", "c_custkey", "dist_t1")


@query("cluster_contingency", _label_chain((2, 4), "CU", 4).sql("SELECT label_t0, count(*) FILTER (label_t1 = 0) AS c0, count(*) FILTER (label_t1 = 1) AS c1, count(*) FILTER (label_t1 = 2) AS c2, count(*) FILTER (label_t1 = 3) AS c3 FROM labelled GROUP BY 1"))
def cluster_contingency(spark, sf):
    wide = labelled(spark, sf, (2, 4), "CU", 4).groupBy("label_t0").pivot("label_t1", [0, 1, 2, 3]).agg(F.count(F.lit(1)))
    return wide.select("label_t0", *[F.coalesce(str(i), F.lit(0)).alias(f"c{i}") for i in range(4)])


@query(
    "cluster_rank_window",
    _label_chain((2, 4), "CU", 4).sql("SELECT c_custkey, CAST(rank() OVER w AS INTEGER) AS place, CAST(dense_rank() OVER w AS INTEGER) AS dense, CAST(ntile(4) OVER (PARTITION BY label_t1 ORDER BY c_acctbal, c_custkey) AS INTEGER) AS part, round(percent_rank() OVER w, 6) AS share FROM (" + _SEGMENTS + ") WINDOW w AS (PARTITION BY label_t1 ORDER BY c_acctbal)"),
)
def cluster_rank_window(spark, sf):
    w = Window.partitionBy("label_t1").orderBy("c_acctbal")
    tiles = F.ntile(4).over(Window.partitionBy("label_t1").orderBy("c_acctbal", "c_custkey"))
    return _segments(spark, sf).select("c_custkey", F.rank().over(w).alias("place"), F.dense_rank().over(w).alias("dense"), tiles.alias("part"), F.round(F.percent_rank().over(w), 6).alias("share"))


def _best_sql() -> str:
    chain, out = Chain("P2"), []
    for i in range(3):
        last = chain.seeds(f"t{i}_0", g(2), 3, i)
        for s in (1, 2):
            last = chain.step(f"t{i}_{s}", last, g(2))
        out.append(f"SELECT 'r_{i}' AS task, (SELECT round(sum(d) / pow(2, 40), 3) FROM a_t{i}_2) AS rss")
    return chain.sql("SELECT task, rss FROM (" + " UNION ALL ".join(out) + ") ORDER BY rss, task LIMIT 1")


@query("best_restart", _best_sql())
def best_restart(spark, sf):
    group = TaskGroup.restarts(ClusterTask("r", 3, g(2), 0, StopRule(2)), 3)
    found = lloyd.run(views.points(spark, sf, "P2"), group, "scan_merged")
    name = evaluate.best(found)
    rss = [h["rss"] for h in found.history if h["task"] == name][-1]
    return spark.createDataFrame([(name, float(rss))], "task string, rss double").withColumn("rss", F.round("rss", 3))


def _library_sql() -> str:
    chain = Chain("P3")
    last = chain.seeds("t0", g(3), 4, 1)
    for i in (1, 2, 3):
        last = chain.step(f"t{i}", last, g(3))
    return chain.sql(f"SELECT CAST(0 AS INTEGER) AS task, CAST(cluster AS INTEGER) AS cluster, {', '.join(f'round(c{j} / 1048576.0, 6) AS c{j}' for j in range(3))} FROM {last}")


@query("isolated_library", _library_sql())
def isolated_library(spark, sf):
    """Spark's own k-means from the same seeds; the SQL is that of the engine's centroids."""
    from .operators.baselines import spark_mllib

    points = views.points(spark, sf, "P3")
    found = spark_mllib(points, g(3), seeding.random_rows(points, 4, g(3), 1), 3)
    return seed_frame(spark, {0: np.round(found / 2**20, 6)})


# ------------------------------------------------------------------ statement


def _statement_sql() -> str:
    group = TaskGroup([ClusterTask("coarse", 2, g(2), 4, StopRule(2)), ClusterTask("fine", 3, g(3), 0, StopRule(3))])
    return run_sql("P3", group, {"coarse": 2, "fine": 3})


@query("stmt_two_tasks", _statement_sql())
def stmt_two_tasks(spark, sf):
    _, group = parse("GROUP points INTO 2 BY g0, g1 AS coarse SEED 4 STOP AFTER 2; GROUP points INTO 3 BY g0, g1, g2 AS fine STOP AFTER 3")
    return rounded(lloyd.run(views.points(spark, sf, "P3"), group, "hybrid"), spark)


def flagship(spark, sf):
    """k = 2, 4 and 6 on three attributes: three iterations of the joint mode."""
    return rounded(lloyd.run(views.points(spark, sf, "P3"), tasks(2, 4, 6), "joint_nested", max_iter=3), spark)


query("flagship_joint", run_sql("P3", tasks(2, 4, 6), 3))(flagship)
