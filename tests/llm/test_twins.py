"""Queries that have a SQL twin, on the smallest tables."""

import os

import duckdb
import pytest

from cubeserve.llm import queries

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", sorted(queries.SQL))
def test_equals_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    df = queries.QUERIES[name](spark, SF)
    got = sorted(tuple(str(r[c]) for c in sorted(df.columns)) for r in df.collect())
    cursor = con.execute(queries.SQL[name])
    names = [d[0] for d in cursor.description]
    at = [names.index(c) for c in sorted(names)]
    assert sorted(names) == sorted(df.columns)
    assert sorted(tuple(str(r[i]) for i in at) for r in cursor.fetchall()) == got and got
