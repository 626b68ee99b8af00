"""Every query of the library outside of `llm` against its DuckDB equivalent at the smallest scale."""

import os

import duckdb
import pytest

from twosite import queries, relational

SF = "/root/testdata/sf0.001"
ALL = queries.QUERIES | relational.QUERIES
SQL = queries.ORACLES | relational.ORACLES


@pytest.fixture(scope="module")
def con():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return con


def value(x):
    return round(x, 6) if isinstance(x, float) else x


@pytest.mark.parametrize("name", ALL)
def test_equals_sql(spark, con, name):
    df = ALL[name](spark, SF)
    columns = sorted(df.columns)
    got = [tuple(value(r[c]) for c in columns) for r in df.collect()]
    if name in SQL:
        want = con.sql(f"select {', '.join(f'{chr(34)}{c}{chr(34)}' for c in columns)} from ({SQL[name]})").fetchall()
        assert sorted(map(str, got)) == sorted(map(str, (tuple(map(value, r)) for r in want)))
    else:
        assert got
