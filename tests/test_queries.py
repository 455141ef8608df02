"""Every registered query against its SQL twin in DuckDB, on the smallest tables."""

import decimal
import math
import os

import duckdb
import pytest

from cubeserve import registry

SF = "/root/testdata/sf0.001"


def plain(v):
    if isinstance(v, (float, decimal.Decimal)):
        v = float(v)
        return "nan" if math.isnan(v) else repr(round(v, 9) + 0.0)
    if isinstance(v, (list, tuple)):
        return "[" + ",".join(map(plain, v)) + "]"
    return str(v)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    return con


@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_equals_sql(spark, duck, name):
    df = registry.QUERIES[name](spark, SF)
    got = df.collect()
    cursor = duck.execute(registry.SQL[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == sorted(df.columns)
    order = sorted(names)
    at = [names.index(n) for n in order]
    want = sorted(tuple(plain(r[i]) for i in at) for r in cursor.fetchall())
    assert sorted(tuple(plain(r[n]) for n in order) for r in got) == want


@pytest.mark.parametrize("name", sorted(set(registry.QUERIES) - set(registry.SQL)))
def test_runs(spark, name):
    """What has no SQL twin is held against brute force, bounds or golden values elsewhere; here it must give rows."""
    assert registry.QUERIES[name](spark, SF).count() > 0


def test_entry_without_the_extra_subpackage(tmp_path):
    """A copy of the repository without the extra folders imports and has all other queries."""
    import shutil
    import subprocess
    import sys

    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(f"{top}/cubeserve", tmp_path / "cubeserve", ignore=lambda d, names: [n for n in names if n in ("llm", "__pycache__")])
    shutil.copy(f"{top}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=os.environ | {"PYTHONPATH": str(tmp_path)}, capture_output=True, text=True, check=True)
    assert done.stdout.split() == [str(len(registry.QUERIES)), str(len(registry.SQL))]
