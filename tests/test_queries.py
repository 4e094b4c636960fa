"""Every query with SQL against DuckDB on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry_module
from pagesieve.workloads import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    made = duckdb.connect(config={"threads": 4})
    made.execute("SET timezone = 'UTC'")
    for name in os.listdir(SF):
        made.execute(f"CREATE VIEW {name.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{SF}/{name}')")
    return made


def plain(frame):
    frame = frame[sorted(frame.columns)].astype(object)
    return sorted(tuple(f"{x:.9g}" if isinstance(x, float) else str(x) for x in row) for row in frame.where(frame.notna(), None).itertuples(index=False, name=None))


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query_equals_its_sql(spark, duck, name):
    got = QUERIES[name](spark, SF).toPandas()
    if name in ORACLES:
        want = duck.sql(ORACLES[name]).df()
        assert sorted(got.columns) == sorted(want.columns)
        assert plain(got) == plain(want)
    else:
        assert len(got.columns)


def test_entry_module(spark):
    assert entry_module.entry(spark).columns == ["doc_id", "filter_id"]
    assert set(QUERIES) <= set(entry_module.queries()) and set(entry_module.oracle_sql()) <= set(entry_module.queries())
