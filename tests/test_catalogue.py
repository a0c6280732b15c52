"""Every query with SQL equals it on the smallest tables."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from tallspan.plans import catalogue

NAMES = list(catalogue.oracle_sql())


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, sf, duck, name):
    got = catalogue.queries()[name](spark, sf).toPandas()
    want = duck.execute(catalogue.oracle_sql()[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    as_rows = lambda df: sorted(map(repr, df[cols].astype(object).where(df[cols].notna(), None).values.tolist()))
    assert as_rows(got) == as_rows(want)


def test_entry(spark):
    assert entry.entry(spark).count() > 0
