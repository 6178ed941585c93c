"""Queries on the given tables: ends of windows and bins, and that tables are read at all."""

import datetime

import duckdb
import pytest

import __spark_entry__ as entry_points
from projbin.plans import compare, core


def test_windows_count_to_the_nearest_second(spark, tmp_path):
    at = [datetime.datetime(2024, 1, 1, 5, 59, 59, us) for us in (499_999, 500_000, 600_000)] + [datetime.datetime(2024, 1, 1, 6)]
    d = duckdb.connect()
    d.execute("CREATE TABLE events AS SELECT unnest(?::TIMESTAMP[]) AS ts, 'view' AS event_type", [at])
    d.execute(f"COPY events TO '{tmp_path}/events.parquet'")
    got = entry_points.queries()["event_hour_windows"](spark, str(tmp_path)).select("start_s", "event_type", "n").collect()
    assert sorted(map(tuple, got)) == sorted(d.execute(entry_points.registry.oracle_sql()["event_hour_windows"]).fetchall())
    assert sorted(r["n"] for r in got) == [1, 3]


def test_grid_bins_end_where_whole_units_do(spark, monkeypatch):
    """18 of 0 to 20 is in bin 18 * 8 // 21; by a projection's millionths it was a bin further."""
    rows = [(k, 0, 0, [v] * 8) for k, v in enumerate((0, 5, 18, 20))]
    points = spark.createDataFrame(rows, "point_id long, site int, truth int, q array<long>")
    monkeypatch.setattr(compare, "points8", lambda s, d: points)
    assert {r["point_id"]: list(r["b"]) for r in compare._bins8(spark, "").collect()} == {k: [v * 8 // 21] * 8 for k, (*_, (v, *_)) in enumerate(rows)}
    monkeypatch.setattr(core, "planted", lambda s, d, n: points)
    assert {r["point_id"]: list(r["b"]) for r in core._abc_cuts(spark, "")[0].collect()} == {k: [v * 32 // 21] * 8 for k, (*_, (v, *_)) in enumerate(rows)}


@pytest.mark.parametrize("name", "dim_bound_table distance_bound_table hypergeom_table operation_counts scaling_slope target_dims_table useful_picks_table".split())
def test_tables_are_read(spark, sf, name):
    assert entry_points.queries()[name](spark, sf).inputFiles()
