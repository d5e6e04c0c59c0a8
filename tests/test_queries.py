"""Every query with a DuckDB text gives the same rows on the smallest tables."""

import glob
import os
from decimal import Decimal

import duckdb
import pytest

import __spark_entry__
from varietywin.plans import catalogue

QUERIES, ORACLE = catalogue.queries(), catalogue.oracle_sql()


def text(v):
    if v is None or isinstance(v, float) and v != v:
        return "null"
    return str(round(float(v), 6) + 0.0) if isinstance(v, (float, Decimal)) else str(v)


def rows(names, values):
    order = sorted(range(len(names)), key=lambda k: names[k])
    return sorted(tuple(text(r[k]) for k in order) for r in values)


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for path in glob.glob(f"{sf}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(path)[:-8]} AS SELECT * FROM '{path}'")
    return con


@pytest.mark.parametrize("name", sorted(ORACLE))
def test_same_as_sql(spark, sf, duck, name):
    ours, theirs = QUERIES[name](spark, sf), duck.sql(ORACLE[name])
    assert sorted(ours.columns) == sorted(theirs.columns)
    assert rows(ours.columns, ours.collect()) == rows(theirs.columns, theirs.fetchall())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLE)))
def test_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() >= 0


def test_entry(spark):
    regions = __spark_entry__.entry(spark).collect()
    assert len(regions) == 13
    assert max(r.n_categories for r in regions) == 3
