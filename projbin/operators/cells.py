"""Intervals and cells of binned points; sizes, dense labels, outliers."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import interval_of
from ..functions.matrix import int_array

#: cuts[trial][dim]: bins at which a dim is cut; a dim without cuts doesn't count.
Cuts = list[list[list[int]]]

#: Cells that may be collected or joined by broadcast.
MAX_CELLS = 1_000_000


def collected_cuts(cuts: DataFrame, trials: int, dims: int) -> Cuts:
    """Kilobytes: a short list for each (trial, dim)."""
    out: Cuts = [[[] for _ in range(dims)] for _ in range(trials)]
    for r in cuts.collect():
        out[r["trial"]][r["dim"]] = sorted(r["cuts"] or [])
    return out


def cell_code(bins: Column, trial_cuts: list[list[int]], first: int) -> Column:
    """Mixed-radix code of the intervals of one trial, whose bins begin at ``first``; a hash where 62 bits don't suffice."""
    if overflows(trial_cuts):
        return F.xxhash64(*[interval_of(F.get(bins, F.lit(first + k)), int_array(c)) for k, c in enumerate(trial_cuts) if c])
    code, radix = F.lit(0).cast("bigint"), 1
    for k, cuts in enumerate(trial_cuts):
        if cuts:
            code = code + interval_of(F.get(bins, F.lit(first + k)), int_array(cuts)).cast("bigint") * F.lit(radix).cast("bigint")
            radix *= len(cuts) + 1
    return code


def overflows(trial_cuts: list[list[int]]) -> bool:
    return math.prod(len(c) + 1 for c in trial_cuts) >= 1 << 62


def _intervals(bins: Column, trial_cuts: list[list[int]], first: int) -> Column:
    found = [interval_of(F.get(bins, F.lit(first + k)), int_array(c)) for k, c in enumerate(trial_cuts) if c]
    return F.array(*found).cast("array<int>")


def with_cells(binned: DataFrame, cuts: Cuts) -> DataFrame:
    """(..., trial, cell): one row for each point and trial; rows never move between machines here.

    Where a code would not fit in 62 bits the cell is a hash, and ``us`` has its intervals.
    """
    dims, wide = len(cuts[0]), any(map(overflows, cuts))
    us = lambda t, c: [_intervals(F.col("b"), c, t * dims).alias("us")] if wide else []
    cells = F.array(*[F.struct(F.lit(t).alias("trial"), cell_code(F.col("b"), c, t * dims).alias("cell"), *us(t, c)) for t, c in enumerate(cuts)])
    return binned.select(*[c for c in binned.columns if c != "b"], F.inline(cells))


def label(binned: DataFrame, cuts: list[list[int]], trial: int = 0) -> DataFrame:
    """Points with the ``cell`` of one trial: a stateless projection, also for streams and for archived bins."""
    return binned.select(*[c for c in binned.columns if c != "b"], cell_code(F.col("b"), cuts, trial * len(cuts)).alias("cell"))


def cell_sizes(celled: DataFrame) -> DataFrame:
    us = [F.any_value("us").alias("us")] if "us" in celled.columns else []
    return celled.groupBy("trial", "cell").agg(F.count("*").alias("n"), *us)


def dense_labels(sizes: DataFrame) -> DataFrame:
    """Labels from 1, the largest cell first, equal ones by cell."""
    order = Window.partitionBy("trial").orderBy(F.col("n").desc(), "cell")
    return sizes.withColumn("label", F.row_number().over(order))


def mark_outliers(sizes: DataFrame, min_percent: int = 1) -> DataFrame:
    total = F.sum("n").over(Window.partitionBy("trial"))
    return sizes.withColumn("outlier", 100 * F.col("n") < min_percent * total)


def decoded(sizes: DataFrame, cuts: Cuts) -> DataFrame:
    """(trial, cell, n, dim, u): the interval of each cell in each dim that is cut, from the code or from ``us``."""
    if "us" in sizes.columns:
        places = [(t, k, d) for t, trial in enumerate(cuts) for k, d in enumerate(d for d, c in enumerate(trial) if c)]
        dims = F.broadcast(sizes.sparkSession.createDataFrame(places, "trial int, k int, dim int"))
        return sizes.select("trial", "cell", "n", F.posexplode("us").alias("k", "u")).join(dims, ["trial", "k"]).select("trial", "cell", "n", "dim", "u")
    rows = []
    for t, trial in enumerate(cuts):
        radix = 1
        for d, c in enumerate(trial):
            if c:
                rows.append((t, d, radix, len(c) + 1))
                radix *= len(c) + 1
    spark = sizes.sparkSession
    digits = spark.createDataFrame(rows, "trial int, dim int, radix long, base int")
    # one row for each dim of each trial
    joined = sizes.join(F.broadcast(digits), "trial")
    return joined.select("trial", "cell", "n", "dim", (F.call_function("div", F.col("cell"), F.col("radix")) % F.col("base")).cast("int").alias("u"))


def absorb_outliers(sizes: DataFrame, cuts: Cuts, min_percent: int = 1) -> DataFrame:
    """(trial, cell, into): small cells go to the large cell at the least sum of interval steps, ties to the larger, then by cell."""
    if sizes.count() > MAX_CELLS:
        raise ValueError("too many cells; raise the floor or cut fewer dims")
    marked = mark_outliers(sizes, min_percent)
    at = decoded(sizes, cuts).groupBy("trial", "cell").agg(F.transform(F.array_sort(F.collect_list(F.struct("dim", "u"))), lambda x: x["u"]).alias("us"))
    own = marked.join(at, ["trial", "cell"], "left")
    small = own.where("outlier").select("trial", "cell", "us")
    large = own.where("NOT outlier").select("trial", F.col("cell").alias("into"), F.col("us").alias("vs"), F.col("n").alias("m"))
    steps = F.aggregate(F.zip_with("us", "vs", lambda a, b: F.abs(a - b)), F.lit(0), lambda a, v: a + v)
    near = small.join(large, "trial").groupBy("trial", "cell").agg(F.min_by("into", F.struct(steps, -F.col("m"), F.col("into"))).alias("into"))
    kept = own.where("NOT outlier").select("trial", "cell", F.col("cell").alias("into"))
    return near.unionByName(kept)
