"""Every query with a DuckDB statement, on the smallest tables."""

import os

import duckdb
import pytest

from profilefold.plans import oracles, queries

DATA = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(DATA), reason="tables are not here")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(DATA):
        con.sql(f"create view {f.removesuffix('.parquet')} as select * from '{DATA}/{f}'")
    return con


def rows(frame, columns):
    return sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in (r[c] for c in columns)) for r in frame), key=repr)


@pytest.mark.parametrize("name", sorted(oracles.oracle_sql()))
def test_same_rows(spark, duck, name):
    got = queries.queries()[name](spark, DATA)
    want = duck.sql(oracles.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    assert rows((r.asDict() for r in got.collect()), columns) == rows((dict(zip(want.columns, r)) for r in want.fetchall()), columns)

