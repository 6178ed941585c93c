"""Readers with explicit schemas, sinks, and ranges from column statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: Schema of points that come from other sites as files.
POINTS = "point_id long, site int, truth int, q array<bigint>"
#: Schema of a site's histogram.
HISTOGRAM = "site string, trial int, dim int, bin int, n long"


def read(spark: SparkSession, path: str, kind: str, schema: str | StructType | None = None, header: bool = True) -> DataFrame:
    """Read parquet, orc, csv, json or text. A schema is demanded where the files have none; bad CSV and JSON rows stop the read."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError("csv and json are read with a schema, not by guessing")
    reader = spark.read if schema is None else spark.read.schema(schema)
    if kind == "csv":
        return reader.option("header", header).option("mode", "FAILFAST").csv(path)
    if kind == "json":
        return reader.option("mode", "FAILFAST").json(path)
    return {"parquet": reader.parquet, "orc": reader.orc, "text": reader.text}[kind](path)


def read_stream(spark: SparkSession, path: str, kind: str, schema: str | StructType, files_per_batch: int = 100) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).format(kind).load(path)


def ticks(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """A test stream (point_id, ts, q) without files."""
    rate = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return rate.select(F.col("value").alias("point_id"), F.col("timestamp").alias("ts"), F.array(F.col("value") % 7, F.col("value") % 11).alias("q"))


def column_bounds(df: DataFrame, columns: list[str]) -> tuple[list, list]:
    """Least and greatest value of each column. Over Parquet such an aggregate reads columns alone, or only footers
    where ``spark.sql.parquet.aggregatePushdown`` is on and the V2 source is used."""
    row = df.agg(*[F.min(c).alias(f"lo_{c}") for c in columns], *[F.max(c).alias(f"hi_{c}") for c in columns]).first()
    return [row[f"lo_{c}"] for c in columns], [row[f"hi_{c}"] for c in columns]


def write_labels(labelled: DataFrame, path: str, buckets: int = 16) -> None:
    """Labels as Parquet in folders by a hash of the cell, so that one cell's points are read from one folder."""
    by = labelled.withColumn("bucket", F.pmod(F.xxhash64("cell"), F.lit(buckets)).cast("int"))
    by.write.mode("overwrite").partitionBy("bucket").parquet(path)


def read_cell(spark: SparkSession, path: str, cell: int, buckets: int = 16) -> DataFrame:
    """Points of one cell; the folder is found from the cell, so the others aren't listed in the scan."""
    bucket = spark.range(1).select(F.pmod(F.xxhash64(F.lit(cell).cast("bigint")), F.lit(buckets)).cast("int").alias("b")).first()["b"]
    return spark.read.parquet(path).where((F.col("bucket") == bucket) & (F.col("cell") == cell)).drop("bucket")


def archive_bins(binned: DataFrame, path: str) -> None:
    """Leaf bins as small integers, points dropped: all that later labelling needs."""
    binned.write.mode("overwrite").parquet(path)


def write_histogram(hist: DataFrame, path: str) -> None:
    """A model's histograms, in folders by trial."""
    hist.write.mode("overwrite").partitionBy("trial").parquet(path)


def noop(df: DataFrame) -> None:
    """Run a plan and keep nothing, for timings."""
    df.write.format("noop").mode("overwrite").save()
