"""Every registered query of the engine against DuckDB on the same tables."""

import glob
import math
import os

import duckdb
import pytest

import __spark_entry__ as driver
from lakeindex.plans import session
from lakeindex.workloads import figures, registry, reports

#: Whole-workload reports of seconds take minutes: their parts are tested with SQL, they run with this set.
LONG = set() if os.environ.get("RUN_REPORTS") else figures.TIMED
NAMES = sorted(set(registry.queries()) - LONG)


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for p in glob.glob(f"{sf_dir}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def norm(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 4)
    return tuple(map(norm, v)) if isinstance(v, list | tuple) else v


def test_all_have_sql_but_reports():
    assert set(registry.queries()) - set(registry.oracle_sql()) == {"k05_storage"} | reports.TIMED | figures.TIMED


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, sf_dir, duck, name):
    df = registry.queries()[name](spark, sf_dir)
    columns = sorted(df.columns)
    got = sorted((tuple(map(norm, r)) for r in df.select(*[f"`{c}`" for c in columns]).collect()), key=str)
    assert not session.failed  # a rewriter that throws would answer rightly, from the source
    if name not in registry.oracle_sql():
        return
    cur = duck.execute(registry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == columns
    place = [names.index(c) for c in columns]
    assert got == sorted((tuple(norm(r[i]) for i in place) for r in cur.fetchall()), key=str)


def test_gains_have_a_row_for_each_query(spark, sf_dir):
    got = figures.gains(spark, sf_dir, "cust", "parquet", 1)
    assert [r[2] for r in got] == [*figures.workload("cust"), "mean of gains", "gain of totals"]


def test_entry(spark):
    assert driver.entry(spark).count() >= 0
