"""Histograms kept by a stream, published as versions of cuts, and used to label what comes in."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.matrix import Directions
from ..operators.hist import histogram
from ..operators.project import assign_bins, project


@dataclass(frozen=True)
class Publish:
    """When cuts are made anew: after each ``batch``, after ``every`` updates, or each ``period`` (seconds in ``every``)."""

    kind: str = "batch"
    every: int = 1


def stream_bins(points: DataFrame, directions: Directions, ranges, depth: int, keep: str = "point_id") -> DataFrame:
    """Leaf bins of a stream under declared ranges: stateless, like the batch form."""
    return assign_bins(project(points, directions), ranges, depth, keep)


def stream_counts(binned: DataFrame, dims: int, watermark: str | None = None, window: str | None = None, ts: str = "ts") -> DataFrame:
    """Running (window, trial, dim, bin, n). The state is the number of bins, times the open windows.

    With a watermark late rows count while their window is open and are dropped and metered by Spark after it.
    """
    rows = binned.withWatermark(ts, watermark) if watermark else binned
    by = [F.window(ts, window).alias("window")] if window else []
    keep = [F.col(ts)] if window else []
    each = rows.select(*keep, F.posexplode("b").alias("k", "bin"))
    trial, dim = F.call_function("div", F.col("k"), F.lit(dims)).cast("int"), F.col("k") % dims
    return each.groupBy(*by, trial.alias("trial"), dim.alias("dim"), F.col("bin").cast("int").alias("bin")).agg(F.count("*").alias("n"))


def forgetting(windows: DataFrame, weight_percent: int = 50) -> DataFrame:
    """Sum windowed histograms with weights that fall by a share from each window to the one before."""
    age = F.dense_rank().over(Window.partitionBy("trial", "dim").orderBy(F.col("window_start").desc())) - 1
    aged = windows.withColumn("age", age)
    return aged.groupBy("trial", "dim", "bin").agg(F.round(F.sum(F.col("n") * F.pow(F.lit(weight_percent / 100), F.col("age"))), 6).alias("n"))


COUNTS = "trial int, dim int, bin int, n long"


class HistogramStream:
    """Feeds micro-batches into histogram parts on shared storage and publishes cuts from their sum.

    Each batch writes its own counts under its batch id, so a batch that runs again after a failure replaces its own part and
    counts once. When the policy is due, the newest snapshot before the batch and the parts after it are summed into the batch's
    own snapshot, and ``publish(batch_id, hist, binned)`` is called on it with the batch's leaf bins. Parts behind a snapshot are
    never read again, and what is due follows from the stored parts and snapshots alone, so a restart changes nothing.
    """

    def __init__(self, spark: SparkSession, path: str, directions: Directions, ranges, depth: int, policy: Publish = Publish(), publish: Callable[..., None] | None = None) -> None:
        self.spark, self.path, self.directions, self.ranges, self.depth = spark, path, directions, ranges, depth
        self.policy, self.publish = policy, publish or (lambda batch, hist, binned: None)

    def _stored(self, kind: str, below: int | None = None) -> dict[int, int]:
        """Batch ids of the whole parts or snapshots (before a batch), with the times at which they were written."""
        folder = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{kind}")
        fs = folder.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(folder):
            return {}
        done = lambda s: fs.exists(self.spark._jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS"))
        found = {int(s.getPath().getName()): s.getModificationTime() for s in fs.listStatus(folder) if s.getPath().getName().isdigit() and done(s)}
        return {k: v for k, v in found.items() if below is None or k < below}

    def _read(self, kind: str, batches: list[int]) -> DataFrame:
        if not batches:
            return self.spark.createDataFrame([], COUNTS)
        return self.spark.read.schema(COUNTS).parquet(*[f"{self.path}/{kind}/{k}" for k in batches])

    def hist(self, below: int | None = None) -> DataFrame:
        """Counts of all batches (before a batch): the newest snapshot and the parts after it."""
        base = max(self._stored("snapshots", below), default=-1)
        late = [k for k in self._stored("counts", below) if k > base]
        every = self._read("snapshots", [base] if base >= 0 else []).unionByName(self._read("counts", late))
        return every.groupBy("trial", "dim", "bin").agg(F.sum("n").alias("n"))

    def due(self, batch_id: int) -> bool:
        if self.policy.kind == "batch":
            return True
        snapshots = self._stored("snapshots", batch_id)
        base = max(snapshots, default=-1)
        if self.policy.kind == "period":
            return base < 0 or time.time() * 1000 - snapshots[base] >= 1000 * self.policy.every
        late = [k for k in self._stored("counts", batch_id + 1) if k > base]
        n = self._read("counts", late).where("trial = 0 AND dim = 0").agg(F.sum("n")).first()[0] if late else 0
        return (n or 0) >= self.policy.every

    def batch(self, points: DataFrame, batch_id: int) -> None:
        binned = stream_bins(points, self.directions, self.ranges, self.depth)
        histogram(binned, self.directions.dims).write.mode("overwrite").parquet(f"{self.path}/counts/{batch_id}")
        if self.due(batch_id):
            whole = self.hist(batch_id).unionByName(self._read("counts", [batch_id])).groupBy("trial", "dim", "bin").agg(F.sum("n").alias("n"))
            whole.write.mode("overwrite").parquet(f"{self.path}/snapshots/{batch_id}")
            self.publish(batch_id, self._read("snapshots", [batch_id]), binned)

    def start(self, points: DataFrame, checkpoint: str, available_now: bool = True) -> StreamingQuery:
        writer = points.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint)
        return (writer.trigger(availableNow=True) if available_now else writer.trigger(processingTime="10 seconds")).start()


def as_of(rows: DataFrame, versions: DataFrame, by: list[str], ts: str = "ts") -> DataFrame:
    """Rows with the newest ``version`` at or before their time; null before the first.

    The two are put together and the last version is carried on inside each key and day; the versions in
    force at a day's start are carried over as a small table, so no key's whole history meets in one task.
    """
    day = lambda c: F.date_trunc("day", c)
    v = versions.select(*by, F.col(ts).alias("at"), "version", day(ts).alias("day"))
    opening = v.groupBy(*by, "day").agg(F.max_by("version", "at").alias("closing"))
    both = rows.select(*rows.columns, F.col(ts).alias("at"), day(ts).alias("day"), F.lit(None).cast(versions.schema["version"].dataType).alias("version"), F.lit(1).alias("side"))
    marks = v.select(*[F.col(c) if c in by else F.lit(None).cast(rows.schema[c].dataType).alias(c) for c in rows.columns], "at", "day", "version", F.lit(0).alias("side"))
    order = Window.partitionBy(*by, "day").orderBy("at", "side")
    inside = both.unionByName(marks).withColumn("found", F.last("version", ignorenulls=True).over(order)).where("side = 1")
    days = inside.select(*by, "day").distinct().withColumn("closing", F.lit(None).cast(versions.schema["version"].dataType)).withColumn("asks", F.lit(1))
    chain = days.unionByName(opening.withColumn("asks", F.lit(0)))
    # of a day that has versions itself only those of earlier days may open it, so the asking row is put first
    chain = chain.withColumn("order", F.when(F.col("asks") == 1, F.lit(0)).otherwise(F.lit(1)))
    earlier = F.last("closing", ignorenulls=True).over(Window.partitionBy(*by).orderBy("day", "order").rowsBetween(Window.unboundedPreceding, -1))
    start = chain.withColumn("start", earlier).where("asks = 1").select(*by, "day", "start")
    out = inside.join(start, [*by, "day"], "left")
    return out.select(*rows.columns, F.coalesce("found", "start").alias("version"))


def near_in_time(left: DataFrame, right: DataFrame, key: str, seconds: int) -> DataFrame:
    """Stream-stream join of points with heartbeats of their site no more than ``seconds`` before; state is dropped after that."""
    a = left.withWatermark("ts", f"{seconds} seconds")
    b = right.select(F.col(key).alias("beat_key"), F.col("ts").alias("beat_ts"), F.col("beat")).withWatermark("beat_ts", f"{seconds} seconds")
    on = (F.col(key) == F.col("beat_key")) & (F.col("beat_ts") <= F.col("ts")) & (F.col("beat_ts") >= F.col("ts") - F.expr(f"INTERVAL {seconds} SECONDS"))
    return a.join(b, on)


def last_labels(labelled: DataFrame, keep: int = 100) -> DataFrame:
    """Per trajectory the last ``keep`` labels of a stream (traj_id, frame, label), kept as keyed state.

    Gives (traj_id, frame, run_start, labels) after each update, for fingerprints online.
    """
    import pandas as pd

    def update(key, frames, state):
        at, run, ring = state.get if state.exists else (-1, 0, "")
        ring = [int(x) for x in ring.split(",")] if ring else []
        for pdf in frames:
            for frame, label in sorted(zip(pdf["frame"].tolist(), pdf["label"].tolist())):
                if frame <= at:
                    continue
                run = frame if not ring or ring[-1] != label else run
                ring, at = [*ring, int(label)][-keep:], frame
        state.update((int(at), int(run), ",".join(map(str, ring))))
        yield pd.DataFrame({"traj_id": [key[0]], "frame": [at], "run_start": [run], "labels": [",".join(map(str, ring))]})

    return labelled.groupBy("traj_id").applyInPandasWithState(update, "traj_id long, frame long, run_start long, labels string", "frame long, run long, ring string", "update", "NoTimeout")
