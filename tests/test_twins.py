"""Every query against its SQL twin on DuckDB, on the smallest tables; and the plans of the joins that must not be quadratic."""

import datetime
import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from tessella import catalogue
from tessella.operators import entities as en

NAMES = sorted(catalogue.queries())


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for p in glob.glob(f"{sf_dir}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def _plain(x):
    if isinstance(x, float):
        return None if x != x else round(x, 5) + 0.0
    return x.isoformat() if isinstance(x, (datetime.date, datetime.datetime)) else x


def _rows(rows, cols):
    at = [cols.index(c) for c in sorted(cols)]
    return sorted((tuple(_plain(r[i]) for i in at) for r in rows), key=repr)


@pytest.mark.parametrize("name", NAMES)
def test_twin(spark, sf_dir, duck, name):
    df = catalogue.queries()[name](spark, sf_dir)
    got = df.collect()
    sql = catalogue.oracle_sql().get(name)
    if sql is None:
        return
    r = duck.execute(sql)
    cols = [c[0] for c in r.description]
    assert sorted(df.columns) == sorted(cols)
    assert _rows(got, df.columns) == _rows(r.fetchall(), cols)


def test_entry(spark):
    rows = {r["left"]: r["status"] for r in entry.entry(spark).collect()}
    assert rows["c_name"] == "adopt"
    assert set(catalogue.oracle_sql()) <= set(entry.queries())


def test_no_cross_join_in_the_set_join(spark):
    plan = en.set_join(spark.createDataFrame([(1, 1), (2, 1)], "id long, tok long"), 0.5)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan
    assert "BroadcastNestedLoopJoin" not in plan


def test_the_entry_imports_without_a_session():
    """Queries can be listed before any session is there."""
    import subprocess
    import sys

    root = os.path.dirname(os.path.abspath(entry.__file__))
    run = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()))"], cwd=root, capture_output=True, text=True, timeout=120)
    assert run.returncode == 0, run.stderr[-500:]
