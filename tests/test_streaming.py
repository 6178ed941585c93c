import datetime as dt

from pyspark.sql import functions as F

from projbin.functions.matrix import random_directions
from projbin.operators import curve, hist
from projbin.sources.points import event_points
from projbin.streaming.histograms import HistogramStream, Publish, as_of, forgetting, last_labels, stream_bins, stream_counts

RANGES = [[(-(10**15), 10**15)] * 2]


def files(spark, sf, folder, n=4):
    events = spark.read.parquet(f"{sf}/events.parquet")
    for k in range(n):
        events.where(F.col("event_id") % n == k).coalesce(1).write.parquet(f"{folder}/{k}")
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/*")


def test_published_counts_equal_the_batch(spark, sf, tmp_path):
    d = random_directions(3, 2, 1)
    seen = []
    publish = lambda batch, h, _: seen.append((batch, h.agg(F.sum("n")).first()[0], curve.cuts_minima(curve.curves(hist.pack(h, 6), 6)).count()))
    stream = HistogramStream(spark, str(tmp_path / "state"), d, RANGES, 6, Publish("batch"), publish)
    rows = event_points(files(spark, sf, tmp_path / "in")).select(F.col("event_id").alias("point_id"), "q")
    stream.start(rows, str(tmp_path / "checkpoint")).awaitTermination()
    batch = event_points(spark.read.parquet(f"{sf}/events.parquet")).select(F.col("event_id").alias("point_id"), "q")
    want = hist.histogram(stream_bins(batch, d, RANGES, 6), 2)
    key = lambda df: sorted(tuple(r) for r in df.select("trial", "dim", "bin", "n").collect())
    assert len(seen) == 4 and key(stream.hist()) == key(want)
    part = spark.read.parquet(*[f"{tmp_path}/in/{k}" for k in range(4)])
    assert part.count() == batch.count()


def test_a_batch_that_runs_again_counts_once(spark, tmp_path):
    """Snapshots and parts after a restart: what is due follows from what is stored."""
    rows = lambda n: spark.range(n).select(F.col("id").alias("point_id"), F.array(F.col("id") * 10**6, F.lit(0).cast("long"), F.lit(0).cast("long")).alias("q"))
    seen = []
    make = lambda policy: HistogramStream(spark, str(tmp_path / "s"), random_directions(3, 2, 1), RANGES, 4, policy, lambda b, h, _: seen.append((b, h.agg(F.sum("n")).first()[0])))
    for batch in (0, 1, 1, 2):
        make(Publish("updates", 15)).batch(rows(10), batch)
    assert seen == [(1, 40), (1, 40)] and make(Publish()).hist().agg(F.sum("n")).first()[0] == 60
    make(Publish("updates", 15)).batch(rows(10), 3)
    assert seen[-1] == (3, 80) and make(Publish()).hist().agg(F.sum("n")).first()[0] == 80
    make(Publish("period", 3600)).batch(rows(5), 4)
    assert len(seen) == 3 and make(Publish()).hist().agg(F.sum("n")).first()[0] == 90


def test_stream_fit_follows_the_batch(spark, sf, tmp_path):
    """After all batches the cuts are those of a fit on all points, and every point has a label of a published version."""
    from projbin.plans.pbc import PBC
    from projbin.sources.points import planted
    from projbin.streaming.fit import StreamFit

    points = planted(spark, sf, 20)
    for k in range(3):
        points.where(F.col("point_id") % 3 == k).select("point_id", "q").coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
    whole = PBC(trials=2, depth=5).fit(points)
    options = PBC(trials=2, depth=5, ranges=whole.ranges)
    fit = StreamFit(spark, str(tmp_path / "fit"), options, 20, whole.ranges)
    source = spark.readStream.schema("point_id long, q array<bigint>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*"))
    fit.start(source, str(tmp_path / "c")).awaitTermination()
    assert fit.model().cuts == options.fit(points).cuts
    got = fit.labels()
    assert got.count() == points.count() and got.select("version").distinct().count() == 3
    last = got.where("version = 2")
    want = fit.model().transform(points).select("point_id", "cell")
    assert last.select("point_id", "cell").exceptAll(want).isEmpty()


def test_late_rows_count_inside_the_watermark(spark, tmp_path):
    rows = [(dt.datetime(2024, 1, 1, h), [h * 10**6, 0, 0]) for h in (0, 5, 6, 23)]
    late, last = [(dt.datetime(2024, 1, 1, 22), [10**6, 0, 0])], [(dt.datetime(2024, 1, 1, 1), [10**6, 0, 0]), (dt.datetime(2024, 1, 3), [0, 0, 0])]
    for k, part in enumerate((rows, late, last)):
        spark.createDataFrame(part, "ts timestamp, q array<bigint>").coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
    source = spark.readStream.schema("ts timestamp, q array<bigint>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*"))
    counts = stream_counts(stream_bins(source, random_directions(3, 2, 1), RANGES, 4, "ts"), 2, "2 hours", "6 hours")
    query = counts.writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    by = {r["w"]: r["n"] for r in spark.table("late").groupBy(F.hour("window.start").alias("w")).agg((F.sum("n") / 2).cast("int").alias("n")).collect()}
    assert by[0] == 2 and by[18] == 2 and by[6] == 1
    assert sum(p["stateOperators"][0]["numRowsDroppedByWatermark"] for p in query.recentProgress if p["stateOperators"]) > 0


def test_forgetting(spark):
    w = spark.createDataFrame([(0, 0, 1, 8, 2), (0, 0, 1, 4, 1)], "trial int, dim int, bin int, n long, window_start int")
    assert forgetting(w).first()["n"] == 10.0


def test_as_of_over_days(spark):
    at = lambda d, h: dt.datetime(2024, 1, d, h)
    rows = spark.createDataFrame([(1, "a", at(1, 0)), (2, "a", at(1, 9)), (3, "a", at(4, 1)), (4, "b", at(4, 1)), (5, "a", at(2, 3))], "id int, k string, ts timestamp")
    versions = spark.createDataFrame([("a", at(1, 5), 10), ("a", at(1, 9), 11), ("a", at(2, 4), 12), ("b", at(4, 2), 20)], "k string, ts timestamp, version int")
    assert {r["id"]: r["version"] for r in as_of(rows, versions, ["k"]).collect()} == {1: None, 2: 11, 3: 12, 4: None, 5: 11}


def test_last_labels(spark, tmp_path):
    spark.createDataFrame([(1, f, f // 3) for f in range(8)] + [(2, 0, 9)], "traj_id long, frame long, label long").coalesce(1).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema("traj_id long, frame long, label long").parquet(str(tmp_path / "in"))
    query = last_labels(source, 4).writeStream.outputMode("update").format("memory").queryName("ring").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert {tuple(r) for r in spark.table("ring").collect()} == {(1, 7, 6, "1,1,2,2"), (2, 0, 0, "9")}
