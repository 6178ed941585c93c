"""Projection onto directions, ranges and leaf bins."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import leaf_bin, settled
from ..functions.matrix import Directions, long_array


def project(points: DataFrame, directions: Directions, engine: str = "sql") -> DataFrame:
    """Add ``p``: the integer coordinates over all trials and dims, trial by trial, from one scan of the points.

    ``sql`` keeps native expressions; ``arrow`` multiplies whole batches by the matrix and gives the same integers.
    """
    flat = directions.flat()
    if engine == "sql":
        zero = F.lit(0).cast("bigint")
        dot = lambda a: F.aggregate(F.zip_with("q", long_array(a), lambda x, y: x * y), zero, lambda s, v: s + v)
        return settled(points, q=F.col("q")).withColumn("p", F.array(*[dot(a) for a in flat]))
    schema = points.withColumn("p", F.array(F.lit(0).cast("bigint"))).schema
    return points.mapInArrow(partial(_multiplied, flat=flat), schema)


def _products(column: pa.Array, flat: np.ndarray) -> np.ndarray:
    q = column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), flat.shape[1])
    bound = int(np.abs(q).max(initial=0)) * int(np.abs(flat).sum(axis=1).max())
    if bound < 1 << 53:  # every partial sum is a whole number that a double holds
        return (q.astype(np.float64) @ flat.T.astype(np.float64)).astype(np.int64)
    if bound >= 1 << 62:
        raise OverflowError("coordinates need more than 62 bits; use a smaller scale")
    return q @ flat.T


def _multiplied(batches: Iterator[pa.RecordBatch], flat: np.ndarray) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if batch.num_rows:
            p = _products(batch.column(batch.schema.get_field_index("q")), flat)
            offsets = pa.array(np.arange(len(p) + 1, dtype=np.int32) * p.shape[1])
            lists = pa.ListArray.from_arrays(offsets, pa.array(p.ravel()))
            yield pa.RecordBatch.from_arrays([*batch.columns, lists], names=[*batch.schema.names, "p"])


def exact_ranges(projected: DataFrame, dims: int) -> DataFrame:
    """(trial, dim, lo, hi): partial minima and maxima of each task meet in one small shuffle."""
    each = projected.select(F.posexplode("p").alias("k", "v"))
    out = each.groupBy("k").agg(F.min("v").alias("lo"), F.max("v").alias("hi"))
    return out.select(F.call_function("div", F.col("k"), F.lit(dims)).cast("int").alias("trial"), (F.col("k") % dims).alias("dim"), "lo", "hi")


def quantile_ranges(projected: DataFrame, dims: int, eps: float = 0.001, accuracy: int = 10_000) -> DataFrame:
    """Ranges between two approximate quantiles; edge bins take what lies outside."""
    each = projected.select(F.posexplode("p").alias("k", "v"))
    q = F.approx_percentile("v", F.array(F.lit(eps), F.lit(1 - eps)), accuracy)
    out = each.groupBy("k").agg(q.alias("q"))
    return out.select(F.call_function("div", F.col("k"), F.lit(dims)).cast("int").alias("trial"), (F.col("k") % dims).alias("dim"), F.col("q")[0].alias("lo"), F.col("q")[1].alias("hi"))


def ranges_from_stats(lows: list[int], highs: list[int], directions: Directions) -> list[list[tuple[int, int]]]:
    """Bounds on every coordinate from the minimum and maximum of each feature, without a scan of the points."""
    lo, hi = np.array(lows, object), np.array(highs, object)
    out = []
    for trial in directions.coef:
        out.append([(int(sum(a * (l if a > 0 else h) for a, l, h in zip(row.tolist(), lo, hi))), int(sum(a * (h if a > 0 else l) for a, l, h in zip(row.tolist(), lo, hi)))) for row in trial])
    return out


def collected_ranges(ranges: DataFrame, trials: int, dims: int) -> list[list[tuple[int, int]]]:
    """trials x dims pairs on the driver; a range of no points is (0, 0)."""
    out = [[(0, 0)] * dims for _ in range(trials)]
    for r in ranges.collect():
        out[r["trial"]][r["dim"]] = (r["lo"], r["hi"])
    return out


def assign_bins(projected: DataFrame, ranges: list[list[tuple[int, int]]], depth: int, keep: str = "point_id site truth") -> DataFrame:
    """Add ``b``: leaf bins over all trials and dims, as small integers; points and coordinates are dropped."""
    flat = [r for trial in ranges for r in trial]
    lo, hi = long_array([r[0] for r in flat]), long_array([r[1] for r in flat])
    bins = F.transform("p", lambda v, k: leaf_bin(v, F.get(lo, k), F.get(hi, k), depth).cast("smallint"))
    return projected.select(*keep.split(), bins.alias("b"))


def measured_ranges(points: DataFrame, directions: Directions, engine: str = "sql") -> DataFrame:
    """(trial, dim, lo, hi, m): exact ranges with the number of points, from one scan.

    ``arrow`` takes minima and maxima of whole batches, so a task sends one row for each coordinate and
    no row is made for each point and coordinate.
    """
    dims = directions.dims
    if engine == "arrow":
        rows = points.select("q").mapInArrow(partial(_batch_ranges, flat=directions.flat()), "k int, lo long, hi long, m long")
        out = rows.groupBy("k").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("m").alias("m"))
    else:
        each = project(points, directions).select(F.posexplode("p").alias("k", "v"))
        out = each.groupBy("k").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.count("*").alias("m"))
    return out.select(F.call_function("div", F.col("k"), F.lit(dims)).cast("int").alias("trial"), (F.col("k") % dims).alias("dim"), "lo", "hi", "m")


def _batch_ranges(batches: Iterator[pa.RecordBatch], flat: np.ndarray) -> Iterator[pa.RecordBatch]:
    lo = hi = None
    m = 0
    for batch in batches:
        if batch.num_rows:
            p = _products(batch.column(0), flat)
            lo = p.min(0) if lo is None else np.minimum(lo, p.min(0))
            hi = p.max(0) if hi is None else np.maximum(hi, p.max(0))
            m += len(p)
    if m:
        k = np.arange(len(flat), dtype=np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(lo), pa.array(hi), pa.array(np.full(len(k), m))], names=["k", "lo", "hi", "m"])


def binned(points: DataFrame, directions: Directions, ranges: list[list[tuple[int, int]]], depth: int, engine: str = "sql", keep: str = "point_id site truth") -> DataFrame:
    """Project and bin in one step; with ``arrow`` coordinates never leave the batch, only small bins do."""
    if engine == "sql":
        return assign_bins(project(points, directions), ranges, depth, keep)
    flat = np.array([r for trial in ranges for r in trial], np.int64).reshape(-1, 2)
    rows = points.select(*keep.split(), "q")
    schema = rows.drop("q").withColumn("b", F.array(F.lit(0).cast("smallint"))).schema
    return rows.mapInArrow(partial(_batch_bins, flat=directions.flat(), ranges=flat, depth=depth), schema)


def _batch_bins(batches: Iterator[pa.RecordBatch], flat: np.ndarray, ranges: np.ndarray, depth: int) -> Iterator[pa.RecordBatch]:
    lo, hi = ranges[:, 0], ranges[:, 1]
    for batch in batches:
        if batch.num_rows:
            p = np.clip(_products(batch.column(batch.schema.get_field_index("q")), flat), lo, hi) - lo
            b = np.minimum((p << depth) // (hi - lo + 1), (1 << depth) - 1).astype(np.int16)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(b) + 1, dtype=np.int32) * b.shape[1]), pa.array(b.ravel()))
            names = [n for n in batch.schema.names if n != "q"]
            yield pa.RecordBatch.from_arrays([*[batch.column(batch.schema.get_field_index(n)) for n in names], lists], names=[*names, "b"])
