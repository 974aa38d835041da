"""Every query with SQL against DuckDB, on the smallest tables."""

import datetime
import decimal
import math

import duckdb
import pytest

from relshape import queries as methods
from relshape import surface
from relshape.streaming import queries as streams
from relshape.workloads import TABLES

ALL = {**methods.QUERIES, **surface.QUERIES, **streams.QUERIES}
SQL = {**methods.ORACLES, **surface.ORACLES, **streams.ORACLES}
#: Slow at any size, and covered by others.
LONG = {"fd_count_report", "soft_fds_prefiltered", "profile_reviews"}


def plain(v):
    if isinstance(v, decimal.Decimal):
        v = float(v)
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6) + 0.0
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return v.isoformat() if hasattr(v, "isoformat") else v


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(set(SQL) - LONG))
def test_equals_sql(spark, sf, duck, name):
    df = ALL[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted(repr([plain(r[c]) for c in columns]) for r in df.collect())
    result = duck.execute(SQL[name])
    names = [x[0] for x in result.description]
    assert sorted(names) == columns
    want = sorted(repr([plain(r[names.index(c)]) for c in columns]) for r in result.fetchall())
    assert got == want


def test_entry_and_names():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 140
