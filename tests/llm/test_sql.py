"""The whole results of three operators against SQL that finds them another way."""

import duckdb
import pytest

from sharedclust.llm.queries import ORACLE_SQL, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    cursor = con.execute(ORACLE_SQL[name])
    columns = [d[0] for d in cursor.description]
    want = sorted(map(str, cursor.fetchall()))
    rows = QUERIES[name](spark, sf)
    assert sorted(rows.columns) == sorted(columns)
    assert sorted(str(tuple(r[c] for c in columns)) for r in rows.collect()) == want
