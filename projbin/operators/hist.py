"""Histograms of leaf bins: built map-side, merged by addition, rolled up by shifts."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import settled


def histogram(binned: DataFrame, dims: int, by: tuple[str, ...] = (), engine: str = "sql", depth: int | None = None) -> DataFrame:
    """(by..., trial, dim, bin, n) of leaf bins ``b``.

    ``sql`` explodes the bins into a partial aggregate. ``arrow`` counts a batch at a time, so a task sends a
    row for each bin it saw and no row is made for each point and dimension; it needs ``depth`` and has no ``by``.
    """
    if engine == "arrow":
        rows = binned.select("b").mapInArrow(partial(_counted, bins=1 << depth), "k int, bin int, n long")
        counts = rows.groupBy("k", "bin").agg(F.sum("n").alias("n"))
    else:
        rows = binned.select(*by, F.posexplode("b").alias("k", "bin"))
        counts = rows.groupBy(*by, "k", "bin").agg(F.count("*").alias("n"))
    trial, dim = F.call_function("div", F.col("k"), F.lit(dims)).cast("int"), F.col("k") % dims
    return counts.select(*by, trial.alias("trial"), dim.alias("dim"), F.col("bin").cast("int").alias("bin"), "n")


def _counted(batches: Iterator[pa.RecordBatch], bins: int) -> Iterator[pa.RecordBatch]:
    total = None
    for batch in batches:
        if batch.num_rows:
            b = batch.column(0).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1).astype(np.int64)
            width = b.shape[1]
            own = np.bincount((b + np.arange(width) * bins).ravel(), minlength=width * bins)
            total = own if total is None else total + own
    if total is not None:
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array((at // bins).astype(np.int32)), pa.array((at % bins).astype(np.int32)), pa.array(total[at])], names=["k", "bin", "n"])


def merge(parts: list[DataFrame], how: str = "shuffle", fan_in: int = 4) -> DataFrame:
    """Sum histograms of several sites. ``ring`` adds one after the other, ``tree`` a few at a time; all give the same."""
    add = lambda xs: _summed(_union(xs))
    if how == "shuffle":
        return add(parts)
    step = 2 if how == "ring" else fan_in
    while len(parts) > 1:
        parts = [add(parts[:step]), *parts[step:]] if how == "ring" else [add(parts[k : k + step]) for k in range(0, len(parts), step)]
    return _summed(parts[0])


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0].select("trial", "dim", "bin", "n")
    for p in parts[1:]:
        out = out.unionByName(p.select("trial", "dim", "bin", "n"))
    return out


def _summed(hist: DataFrame) -> DataFrame:
    return hist.groupBy("trial", "dim", "bin").agg(F.sum("n").alias("n"))


def merge_sites(by_site: DataFrame) -> DataFrame:
    return _summed(by_site)


def rollup_depths(hist: DataFrame, leaf_depth: int, depths: list[int]) -> DataFrame:
    """(trial, dim, depth, bin, n): only the leaf level is counted, coarser ones are exact sums of it."""
    each = hist.withColumn("depth", F.explode(F.array(*[F.lit(d) for d in depths])))
    coarse = each.withColumn("bin", F.call_function("shiftright", F.col("bin"), F.lit(leaf_depth) - F.col("depth")))
    return coarse.groupBy("trial", "dim", "depth", "bin").agg(F.sum("n").cast("bigint").alias("n"))


def zoom(hist: DataFrame, wide_depth: int, depth: int) -> DataFrame:
    """Re-bin a fine histogram over a wide range to 2**depth bins of the occupied part: no second scan of the points.

    Adds lo_bin and hi_bin, the occupied part in wide bins, which place points later.
    """
    ends = hist.groupBy("trial", "dim").agg(F.min("bin").alias("lo_bin"), F.max("bin").alias("hi_bin"))
    width = (F.col("hi_bin") - F.col("lo_bin") + 1).cast("bigint")
    bin_ = F.call_function("div", (F.col("bin") - F.col("lo_bin")).cast("bigint") * (1 << depth), width).cast("int")
    near = hist.join(ends, ["trial", "dim"])
    return near.withColumn("bin", bin_).groupBy("trial", "dim", "lo_bin", "hi_bin", "bin").agg(F.sum("n").alias("n"))


def densify(hist: DataFrame, depth: int) -> DataFrame:
    """Every bin of every (trial, dim), absent ones with zero."""
    keys = hist.select("trial", "dim").distinct()
    every = keys.select("trial", "dim", F.explode(F.sequence(F.lit(0), F.lit((1 << depth) - 1))).alias("bin"))
    return every.join(hist, ["trial", "dim", "bin"], "left").select("trial", "dim", "bin", F.coalesce("n", F.lit(0)).cast("bigint").alias("n"))


def pack(hist: DataFrame, depth: int) -> DataFrame:
    """One row for each (trial, dim) with the dense counts as an array ``n`` of 2**depth."""
    entries = hist.groupBy("trial", "dim").agg(F.map_from_entries(F.collect_list(F.struct("bin", "n"))).alias("m"))
    counts = F.transform(F.sequence(F.lit(0), F.lit((1 << depth) - 1)), lambda b: F.coalesce(F.element_at("m", b), F.lit(0)).cast("bigint"))
    return settled(entries, n=counts).select("trial", "dim", "n")


def suppress(hist: DataFrame, min_count: int) -> DataFrame:
    """Leave out bins that would tell of fewer than ``min_count`` points."""
    return hist.where(F.col("n") >= min_count)


def comm_measured(by_site: DataFrame) -> DataFrame:
    """(site, cells): histogram cells that a site sends, which are its occupied bins."""
    return by_site.groupBy("site").agg(F.count("*").alias("cells"), F.sum("n").alias("points_times_dims"))


def grouping_totals(binned: DataFrame, dims: int) -> DataFrame:
    """Counts by (site, trial, dim, bin) with totals over sites and over bins, in one pass."""
    rows = binned.select("site", F.posexplode("b").alias("k", "bin"))
    rows = rows.select("site", F.call_function("div", F.col("k"), F.lit(dims)).cast("int").alias("trial"), (F.col("k") % dims).alias("dim"), F.col("bin").cast("int").alias("bin"))
    sets = [[F.col("site"), F.col("trial"), F.col("dim"), F.col("bin")], [F.col("trial"), F.col("dim"), F.col("bin")], [F.col("site"), F.col("trial"), F.col("dim")]]
    return rows.groupingSets(sets, "site", "trial", "dim", "bin").agg(F.count("*").alias("n"))
