"""Every registered query against its SQL on the smallest tables."""

import glob
import math
import os

import duckdb
import pytest

import __spark_entry__ as entry

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
QUERIES, ORACLES = entry.queries(), entry.oracle_sql()
#: The corpus operators have tests of their own.
OWN = [n for n in QUERIES if not n.startswith("op") and n != "pipeline"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


def norm(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 9)
    return v


@pytest.mark.parametrize("name", OWN)
def test_query(spark, duck, name):
    df = QUERIES[name](spark, SF)
    rows = sorted((tuple(norm(r[c]) for c in sorted(df.columns)) for r in df.collect()), key=repr)
    if name not in ORACLES:
        assert df.columns
        return
    got = duck.sql(ORACLES[name])
    order = sorted(range(len(got.columns)), key=lambda i: got.columns[i])
    assert [got.columns[i] for i in order] == sorted(df.columns)
    assert rows == sorted((tuple(norm(r[i]) for i in order) for r in got.fetchall()), key=repr)


def test_entry(spark):
    assert entry.entry(spark).count() == 4


def test_oracles_belong_to_queries():
    assert set(ORACLES) <= set(QUERIES)
