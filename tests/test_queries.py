"""Every registered workload against DuckDB on the smallest tables."""

import os

import duckdb
import pytest

from groupwise import registry

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for name in os.listdir(SF):
        con.execute(f"create view {name.split('.')[0]} as select * from '{SF}/{name}'")
    return con


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", sorted(registry.QUERIES))
def test_query(spark, duck, name):
    df = registry.QUERIES[name](spark, SF)
    rows = df.collect()
    if name not in registry.ORACLE:
        assert rows
        return
    want = duck.sql(registry.ORACLE[name])
    columns = sorted(want.columns)
    assert sorted(df.columns) == columns
    order = [want.columns.index(c) for c in columns]
    expected = sorted((tuple(plain(r[i]) for i in order) for r in want.fetchall()), key=repr)
    assert sorted((tuple(plain(r[c]) for c in columns) for r in rows), key=repr) == expected


def test_entry_points(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["nation", "year", "profit"]
    assert set(entry.oracle_sql()) <= set(entry.queries())
