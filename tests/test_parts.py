"""Registered queries over a table of several files equal their SQL."""

import duckdb
import pytest

from sharedclust import catalog
from sharedclust.operators import seeding
from sharedclust.sources import tables

GUIDED = ["assign_guided_allguides", "assign_guided_chain", "assign_guided_nearest", "assign_guided_bounds", "assign_guided_intra", "assign_guided_subset"]
SEEDS = ["seed_group", "seed_plus_plus_k4"]


@pytest.fixture(scope="module")
def parts(spark, sf, tmp_path_factory):
    """A folder whose lineitem has three files, so that scans have three partitions."""
    folder = str(tmp_path_factory.mktemp("parts"))
    tables.table(spark, sf, "lineitem").repartition(3).write.parquet(f"{folder}/lineitem.parquet")
    return folder


def wanted(folder, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{folder}/lineitem.parquet/*.parquet'")
    return sorted(con.execute(catalog.ORACLE_SQL[name]).fetchall())


@pytest.mark.parametrize("name", GUIDED)
def test_guided_sums_over_several_files(spark, parts, name):
    spark.conf.set("spark.sql.files.openCostInBytes", 128 << 20)  # a partition a file
    try:
        got = catalog.QUERIES[name](spark, parts)
        assert [t for _, t in got.dtypes] == ["int", "bigint", "bigint"]
        assert sorted(map(tuple, got.collect())) == wanted(parts, name)
    finally:
        spark.conf.unset("spark.sql.files.openCostInBytes")


@pytest.mark.parametrize("name", SEEDS)
def test_seeds_of_all_rows(spark, parts, monkeypatch, name):
    monkeypatch.setattr(seeding, "SAMPLE_ROWS", 100, raising=False)  # where more rows than so many were sampled
    assert sorted(map(tuple, catalog.QUERIES[name](spark, parts).collect())) == wanted(parts, name)
