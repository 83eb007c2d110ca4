"""Guided queries equal their SQL where rounding or missing rows could make them lose a centroid."""

import datetime

import duckdb
import pytest

from sharedclust import catalog

#: Grid places on the diagonal: 524295 has two nearest of the eight seeds, one on each side, so far off that the rounding of their lengths exceeds its radius's.
BOTH_SIDES = [0, 14258, 75277, 262658, 269704, 524288, 524295, 524298, 524300, 778872, 785918, 973299, 1034318, 1048576]
#: A crowd in a corner, and one far point whose lengths to the crowd round by more than the least distances in it allow for.
CORNER = [*range(0, 84, 7), 1048576]
LINES = [("assign_guided_nearest", BOTH_SIDES), ("assign_guided_allguides", BOTH_SIDES), ("assign_guided_chain", BOTH_SIDES), ("assign_guided_bounds", CORNER), ("assign_guided_intra", BOTH_SIDES)]


def lineitem(spark, folder, places):
    rows = [(float(v), float(v), datetime.datetime(1995, 1, 2)) for v in places]
    spark.createDataFrame(rows, "l_quantity double, l_extendedprice double, l_shipdate timestamp_ntz").coalesce(1).write.parquet(f"{folder}/lineitem.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{folder}/lineitem.parquet/*.parquet'")
    return con


@pytest.mark.parametrize("name, places", LINES)
def test_points_on_a_line(spark, tmp_path, name, places):
    want = lineitem(spark, tmp_path, places).execute(catalog.ORACLE_SQL[name]).fetchall()
    assert sorted(map(tuple, catalog.QUERIES[name](spark, str(tmp_path)).collect())) == sorted(want)


@pytest.mark.parametrize("name", [name for name, _ in LINES])
def test_empty_table(spark, tmp_path, name):
    assert lineitem(spark, tmp_path, []).execute(catalog.ORACLE_SQL[name]).fetchall() == []
    got = catalog.QUERIES[name](spark, str(tmp_path))
    assert [t for _, t in got.dtypes] == ["int", "bigint", "bigint"] and got.collect() == []
