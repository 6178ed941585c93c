import datetime as dt

import pytest
from pyspark.sql import functions as F

from projbin.operators.project import project
from projbin.functions.matrix import random_directions
from projbin.sources import files
from projbin.sources.points import planted
from projbin.streaming.histograms import near_in_time


@pytest.mark.parametrize("kind", ["parquet", "orc", "json"])
def test_points_through_files(spark, sf, tmp_path, kind):
    pts = planted(spark, sf, 8)
    getattr(pts.write, kind)(str(tmp_path / kind))
    back = files.read(spark, str(tmp_path / kind), kind, files.POINTS)
    assert sorted(map(str, back.select(*pts.columns).collect())) == sorted(map(str, pts.collect()))


def test_csv_needs_a_schema_and_whole_rows(spark, tmp_path):
    spark.createDataFrame([("a", 0, 0, 1, 5)], files.HISTOGRAM).write.option("header", True).csv(str(tmp_path / "h"))
    assert files.read(spark, str(tmp_path / "h"), "csv", files.HISTOGRAM).first()["n"] == 5
    with pytest.raises(ValueError, match="schema"):
        files.read(spark, str(tmp_path / "h"), "csv")
    (tmp_path / "bad.csv").write_text("site,trial,dim,bin,n\na,x,0,1,5\n")
    with pytest.raises(Exception, match="(?i)malformed|parse|failfast"):
        files.read(spark, str(tmp_path / "bad.csv"), "csv", files.HISTOGRAM).collect()


def test_sinks(spark, sf, tmp_path):
    rows = spark.createDataFrame([(k, k % 5) for k in range(50)], "point_id long, cell long")
    files.write_labels(rows, str(tmp_path / "labels"))
    assert {r["point_id"] for r in files.read_cell(spark, str(tmp_path / "labels"), 3).collect()} == {k for k in range(50) if k % 5 == 3}
    assert files.column_bounds(rows, ["point_id", "cell"]) == ([0, 0], [49, 4])
    pts = planted(spark, sf, 8).limit(0)
    assert project(pts, random_directions(8, 3), "arrow").count() == 0
    files.noop(rows)


def test_points_meet_heartbeats_of_their_site(spark, tmp_path):
    at = lambda s: dt.datetime(2024, 1, 1, 0, 0, s)
    spark.createDataFrame([("a", at(10), 1), ("a", at(50), 2), ("b", at(10), 3)], "site string, ts timestamp, id int").write.parquet(str(tmp_path / "p"))
    spark.createDataFrame([("a", at(5), 7), ("b", at(12), 8)], "site string, ts timestamp, beat int").write.parquet(str(tmp_path / "b"))
    points = files.read_stream(spark, str(tmp_path / "p"), "parquet", "site string, ts timestamp, id int")
    beats = files.read_stream(spark, str(tmp_path / "b"), "parquet", "site string, ts timestamp, beat int")
    joined = near_in_time(points, beats, "site", 20).select("id", "beat")
    joined.writeStream.format("memory").queryName("beats").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    assert {tuple(r) for r in spark.table("beats").collect()} == {(1, 7)}
    assert files.ticks(spark).isStreaming
    assert spark.range(1).select(F.lit(1)).count() == 1
