"""Every query runs; those with SQL give its rows."""

import math

import duckdb
import pytest

import __spark_entry__ as entry_points

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SQL = entry_points.registry.oracle_sql()
NAMES = list(entry_points.registry.queries())


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    c.execute("SET timezone = 'UTC'")
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 9) + 0.0
    if isinstance(v, (list, tuple)):
        return tuple(map(plain, v))
    return v


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, sf, duck, name):
    df = entry_points.queries()[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    if name in SQL:
        found = duck.execute(SQL[name])
        order = [[d[0] for d in found.description].index(c) for c in columns]
        assert len(found.description) == len(columns)
        assert got == sorted((tuple(plain(r[k]) for k in order) for r in found.fetchall()), key=str)


def test_entry(spark):
    assert entry_points.entry(spark).count() > 0
