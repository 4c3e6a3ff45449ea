"""Every query with SQL gives the rows that DuckDB gives."""

import datetime
import math
import os
from decimal import Decimal

import duckdb
import pytest

import __spark_entry__ as entry
from earlyfold import queries


def plain(v):
    if isinstance(v, float) and math.isnan(v):
        return None
    if isinstance(v, (list, tuple)):
        return tuple(map(plain, v))
    if isinstance(v, Decimal):
        return float(v)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None)
    return v


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for f in os.listdir(sf):
        c.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{sf}/{f}'")
    return c


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_query(spark, sf, duck, name):
    df = queries.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    if name == "level_table":
        assert df.count() == 5  # 10, 5, 3, 2 and 1 runs of 1,000 events
    want = duck.sql(f"SELECT {', '.join(cols)} FROM ({queries.ORACLE_SQL[name]})").fetchall()
    assert sorted((plain(tuple(r)) for r in df.select(*cols).collect()), key=repr) == sorted(map(plain, want), key=repr)


def test_approximate_counts_are_close(spark, sf):
    exact = spark.read.parquet(f"{sf}/events.parquet").selectExpr("event_type", "user_id").distinct().groupBy("event_type").count()
    want = dict(exact.collect())
    for name in ("approx_users", "sketch_users"):
        for kind, users in queries.QUERIES[name](spark, sf).collect():
            assert abs(users - want[kind]) <= max(3, 0.1 * want[kind])


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
