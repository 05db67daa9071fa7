"""Every query with SQL beside it agrees with DuckDB on a small data set; the others give rows."""

import os
from decimal import Decimal
from pathlib import Path

import duckdb
import pytest

from vecstat.workloads import ORACLES, QUERIES

DATA = "/root/testdata/sf0.001"


def plain(v):
    return float(v) if isinstance(v, Decimal) else v


def canonical(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(repr(tuple(plain(r[i]) for i in order)) for r in rows)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in Path(DATA).glob("*.parquet"):
        con.sql(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    return con


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, duck, name):
    if not os.path.isdir(DATA):
        pytest.skip("no test data")
    df = QUERIES[name](spark, DATA)
    rows = [tuple(r) for r in df.collect()]
    if name in ORACLES:
        expected = duck.sql(ORACLES[name])
        columns, right = expected.columns, expected.fetchall()
        assert sorted(df.columns) == sorted(columns)
        assert canonical(rows, df.columns) == canonical(right, columns)
    else:
        assert rows
