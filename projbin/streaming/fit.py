"""A fit that follows a stream: counts as histograms, cuts published as versions, and points labelled as they come."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.matrix import Directions
from ..operators.cells import cell_sizes, label, with_cells
from ..plans.pbc import PBC, PBCModel, Ranges
from .histograms import HistogramStream, Publish


class StreamFit:
    """Fits ``options`` over a stream of points (point_id, q) under declared ``ranges`` and ``options.depth``.

    Each batch adds to the counts. When the policy is due, cuts are made from all counts so far, the best trial is taken by the
    batch's occupied cells, and the model is saved as the version of that batch. Every batch's points are then labelled by
    the newest version and written under the batch's id, so a batch that runs again replaces its own rows. Points that
    come late count like others, as counts don't depend on order.
    """

    def __init__(self, spark: SparkSession, path: str, options: PBC, n: int, ranges: Ranges, policy: Publish = Publish()) -> None:
        self.spark, self.path, self.options, self.ranges = spark, path, options, ranges
        self.directions: Directions = options.directions(n)
        self.stream = HistogramStream(spark, path, self.directions, ranges, options.depth, policy, self._publish)

    def _publish(self, batch_id: int, hist: DataFrame, binned: DataFrame) -> None:
        model = self.options.fit_from_histograms(hist, self.directions, self.ranges, self.options.depth)
        model = self.options.select(model, cell_sizes(with_cells(binned, model.cuts)))
        replace(model, packed=None, sizes=None).save(self.spark, f"{self.path}/models/{batch_id}")

    def model(self, below: int | None = None) -> PBCModel | None:
        """The newest published version (before a batch)."""
        version = max(self.stream._stored("models", below), default=None)
        return None if version is None else PBCModel.load(self.spark, f"{self.path}/models/{version}")

    def batch(self, points: DataFrame, batch_id: int) -> None:
        self.stream.batch(points, batch_id)
        model = self.model(batch_id + 1)
        if model:
            labelled = label(model.bins(points, keep="point_id"), model.cuts[model.trial])
            labelled.withColumn("version", F.lit(max(self.stream._stored("models", batch_id + 1)))).write.mode("overwrite").parquet(f"{self.path}/labels/{batch_id}")

    def labels(self) -> DataFrame:
        """(point_id, cell, version) of all batches."""
        return self.spark.read.schema("point_id long, cell long, version int").parquet(f"{self.path}/labels/*")

    def start(self, points: DataFrame, checkpoint: str) -> StreamingQuery:
        return points.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
