"""Smoothed histograms, their derivatives, and cuts; everything in whole numbers over packed counts."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import settled
from ..functions.matrix import long_array
from ..functions.numbers import slope_reach, window_of


def _at(values: Column, i: Column) -> Column:
    """The value of a bin; beyond an end it is the edge bin's."""
    return F.get(values, F.greatest(F.lit(0), F.least(F.size(values) - 1, i)))


def _positions(values: Column) -> Column:
    return F.sequence(F.lit(0), F.size(values) - 1)


def moving_sum(values: Column, half: int, weights: list[int] | None = None) -> Column:
    """Sum over 2*half+1 bins, weighted where weights are given; edges repeat."""
    steps = F.sequence(F.lit(-half), F.lit(half))
    kernel = None if weights is None else long_array(weights)
    term = lambda i, k: _at(values, i + k) if kernel is None else _at(values, i + k) * F.get(kernel, k + half)
    return F.transform(_positions(values), lambda i: F.aggregate(steps, F.lit(0).cast("bigint"), lambda a, k: a + term(i, k)))


def tricube(reach: int) -> list[int]:
    return [round(1000 * (1 - (abs(k) / (reach + 1)) ** 3) ** 3) for k in range(-reach, reach + 1)]


def slope(values: Column, reach: int, weights: str = "flat") -> Column:
    """Numerator of the slope of a straight line fitted around each bin."""
    w = [1] * (2 * reach + 1) if weights == "flat" else tricube(reach)
    return moving_sum(values, reach, [k * w[k + reach] for k in range(-reach, reach + 1)])


def curves(packed: DataFrame, depth: int, weights: str = "flat", half: int | None = None) -> DataFrame:
    """(trial, dim, n, s, g, h): counts, moving sums, slope numerators and their differences."""
    bins = 1 << depth
    half = (window_of(bins) - 1) // 2 if half is None else half
    rise = F.transform("g", lambda v, i: _at(F.col("g"), i + 1) - v)
    return settled(packed, s=moving_sum(F.col("n"), half), g=slope(F.col("s"), slope_reach(bins), weights), h=rise)


def prominent(s: Column, i: Column) -> Column:
    """The moving sum is higher by a tenth at least on either side of a cut at bin i."""
    left = F.array_max(F.slice(s, F.lit(1), F.greatest(i, F.lit(1))))
    right = F.array_max(F.slice(s, i + 1, F.greatest(F.size(s) - i, F.lit(1))))
    return (10 * left > 11 * F.get(s, i)) & (10 * right > 11 * F.get(s, i))


def cuts_minima(curve: DataFrame) -> DataFrame:
    """(trial, dim, cuts): bins where the slope turns from falling to not falling, where prominent."""
    g, s = F.col("g"), F.col("s")
    inner = F.sequence(F.lit(1), F.size(g) - 1)
    found = F.filter(inner, lambda i: (F.get(g, i - 1) < 0) & (F.get(g, i) >= 0) & prominent(s, i))
    return settled(curve, cuts=found).select("trial", "dim", "cuts")


def inflections(curve: DataFrame) -> DataFrame:
    """(trial, dim, bins) where the curvature changes its sign."""
    h = F.col("h")
    found = F.filter(F.sequence(F.lit(1), F.size(h) - 1), lambda i: F.signum(F.get(h, i - 1)) != F.signum(F.get(h, i)))
    return settled(curve, bins=found).select("trial", "dim", "bins")


def cuts_inflection(curve: DataFrame) -> DataFrame:
    """Convex stretches between inflections that hold a turn of the slope, each cut at its lowest bin (the first of equals)."""
    g, h, s = F.col("g"), F.col("h"), F.col("s")
    at = _positions(h)
    starts = F.filter(at, lambda i: (F.get(h, i) > 0) & ((i == 0) | (F.coalesce(F.get(h, i - 1), F.lit(0).cast("bigint")) <= 0)))
    ends = F.filter(at, lambda i: (F.get(h, i) > 0) & (F.coalesce(F.get(h, i + 1), F.lit(0).cast("bigint")) <= 0))
    spans = F.zip_with(starts, ends, lambda a, b: F.struct(a.alias("a"), b.alias("b")))
    turns = lambda x: F.exists(F.sequence(x["a"], x["b"] + 1), lambda i: (F.get(g, i - 1) < 0) & (F.get(g, i) >= 0))
    lowest = lambda x: (F.array_position(F.slice(s, x["a"] + 1, x["b"] - x["a"] + 1), F.array_min(F.slice(s, x["a"] + 1, x["b"] - x["a"] + 1))) - 1 + x["a"]).cast("int")
    rows = settled(curve, found=F.transform(F.filter(spans, turns), lowest))
    return settled(rows, cuts=F.filter("found", lambda i: (i >= 1) & prominent(s, i))).select("trial", "dim", "cuts")


def cuts_threshold(packed: DataFrame, tau_percent: int = 50) -> DataFrame:
    """The predecessor's rule: bins below a share of the even count are gaps; each inner run of gaps is cut in its middle."""
    n = F.col("n")
    total = F.aggregate(n, F.lit(0).cast("bigint"), lambda a, v: a + v)
    sparse = settled(packed, total=total)
    sparse = settled(sparse, gap=F.transform(n, lambda v: 100 * v * F.size(n) < tau_percent * F.col("total")))
    gap = F.col("gap")
    at = _positions(gap)
    starts = F.filter(at, lambda i: F.get(gap, i) & ~F.coalesce(F.get(gap, i - 1), F.lit(False)))
    ends = F.filter(at, lambda i: F.get(gap, i) & ~F.coalesce(F.get(gap, i + 1), F.lit(False)))
    runs = F.zip_with(starts, ends, lambda a, b: F.struct(a.alias("a"), b.alias("b")))
    inner = F.filter(runs, lambda r: (r["a"] > 0) & (r["b"] < F.size(gap) - 1))
    middle = F.transform(inner, lambda r: F.call_function("div", r["a"] + r["b"] + 1, F.lit(2)).cast("int"))
    return settled(sparse, cuts=middle).select("trial", "dim", "cuts")


def gaussian_kernel(bandwidth: float) -> list[int]:
    reach = max(1, math.ceil(3 * bandwidth))
    return [round(1000 * math.exp(-0.5 * (k / bandwidth) ** 2)) for k in range(-reach, reach + 1)]


def silverman(packed: DataFrame) -> float:
    """Mean of the rule-of-thumb bandwidths of all (trial, dim), in bins."""
    n = F.col("n")
    total = F.aggregate(n, F.lit(0.0), lambda a, v: a + v)
    mean = F.aggregate(F.transform(n, lambda v, i: v * i), F.lit(0.0), lambda a, v: a + v) / total
    var = F.aggregate(F.transform(n, lambda v, i: v * (i - mean) * (i - mean)), F.lit(0.0), lambda a, v: a + v) / total
    got = packed.select((1.06 * F.sqrt(var) * F.pow(total, F.lit(-0.2))).alias("w")).agg(F.avg("w")).first()[0]
    return max(0.5, got or 0.5)


def cuts_kde(packed: DataFrame, depth: int, bandwidth: float) -> DataFrame:
    """Kernel density on the bins instead of the moving sum; then the same rule for minima."""
    kernel = gaussian_kernel(bandwidth)
    return cuts_minima(settled(packed, s=moving_sum(F.col("n"), len(kernel) // 2, kernel), g=slope(F.col("s"), 1)))


def optimal_subset(counts: list[int], candidates: list[int], max_cuts: int = 8, penalty: float = 0.02) -> list[int]:
    """Cuts among ``candidates`` that leave the least squared distance of bins to the means of their intervals.

    Exact dynamic programme over candidates; each cut costs ``penalty`` of the total dispersion.
    """
    edges = [0, *sorted(candidates), len(counts)]
    pre = [[0.0, 0.0, 0.0]]
    for b, n in enumerate(counts):
        pre.append([pre[-1][0] + n, pre[-1][1] + n * b, pre[-1][2] + n * b * b])

    def loss(i: int, j: int) -> float:
        m, s, q = (pre[edges[j]][k] - pre[edges[i]][k] for k in range(3))
        return q - s * s / m if m else 0.0

    last = len(edges) - 1
    fee = penalty * loss(0, last)
    best: list[dict[int, tuple[float, int]]] = [{0: (0.0, -1)}]
    for _ in range(min(max_cuts, len(candidates)) + 1):
        step: dict[int, tuple[float, int]] = {}
        for i, (value, _) in best[-1].items():
            for j in range(i + 1, last + 1):
                got = value + loss(i, j)
                if j not in step or got < step[j][0] - 1e-12:
                    step[j] = (got, i)
        best.append(step)
    rounds = min((k for k in range(1, len(best)) if last in best[k]), key=lambda k: (best[k][last][0] + fee * (k - 1), k))
    out, at = [], last
    for k in range(rounds, 0, -1):
        at = best[k][at][1]
        if at > 0:
            out.append(edges[at])
    return sorted(out)


def cuts_optimal(curve: DataFrame, max_cuts: int = 8, penalty: float = 0.02) -> DataFrame:
    """Keep the subset of the minima's cuts of best dispersion: one row for each (trial, dim), in Arrow batches."""
    rows = cuts_minima(curve).join(curve.select("trial", "dim", "n"), ["trial", "dim"])

    @F.pandas_udf("array<int>")
    def subset(n: pd.Series, cuts: pd.Series) -> pd.Series:
        return pd.Series([optimal_subset(list(a), list(b), max_cuts, penalty) for a, b in zip(n, cuts)], dtype=object)

    return rows.select("trial", "dim", subset("n", "cuts").alias("cuts"))


def vote_cuts(cuts: DataFrame, coarse: DataFrame, leaf_depth: int, depth: int) -> DataFrame:
    """Keep leaf cuts that a coarser depth has too, within one of its bins."""
    width = 1 << (leaf_depth - depth)
    other = coarse.select("trial", "dim", F.col("cuts").alias("coarse"))
    near = F.filter("cuts", lambda c: F.exists("coarse", lambda k: F.abs(k * width - c) <= width))
    return cuts.join(other, ["trial", "dim"], "left").select("trial", "dim", F.coalesce(near, F.array().cast("array<int>")).alias("cuts"))


def normal_cdf(x: Column) -> Column:
    """Standard normal distribution function by a rational approximation of the error function (seven digits)."""
    z = F.abs(x) / math.sqrt(2)
    t = 1 / (1 + 0.3275911 * z)
    poly = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429))))
    erf = 1 - poly * F.exp(-z * z)
    return F.when(x >= 0, (1 + erf) / 2).otherwise((1 - erf) / 2)


def ks_collapse(packed: DataFrame, alpha: float = 0.05, min_effect: float = 0.02, reference: str = "normal") -> DataFrame:
    """(trial, dim, d, crit, keep): distance of a histogram's distribution from a reference one.

    ``normal`` has the mean and deviation of the bins' middles, taken at their upper edges; ``uniform`` is even over the bins, ``pooled`` is that of all dims of
    the trial together. Dims nearer than the critical value are taken as without structure; the farthest of a
    trial always stays.
    """
    n = F.col("n")
    real = F.lit(0.0)
    total = F.aggregate(n, real, lambda a, v: a + v)
    rows = settled(packed, m=total)
    if reference == "pooled":
        pooled = packed.select("trial", F.posexplode("n").alias("b", "v")).groupBy("trial", "b").agg(F.sum("v").alias("v"))
        pooled = pooled.groupBy("trial").agg(F.transform(F.array_sort(F.collect_list(F.struct("b", "v"))), lambda x: x["v"]).alias("ref"))
        rows = rows.join(pooled, "trial")
    mean = F.aggregate(F.transform(n, lambda v, i: (v * i).cast("double")), real, lambda a, v: a + v) / F.col("m")
    rows = settled(rows, mu=mean)
    var = F.aggregate(F.transform(n, lambda v, i: v * (i - F.col("mu")) * (i - F.col("mu"))), real, lambda a, v: a + v) / F.col("m")
    rows = settled(rows, sd=F.greatest(F.sqrt(var), F.lit(1e-9)))
    at = _positions(n)
    own = lambda i: F.aggregate(F.slice(n, F.lit(1), i + 1), F.lit(0).cast("bigint"), lambda a, v: a + v) / F.col("m")
    if reference == "normal":
        ref = lambda i: normal_cdf((i + F.lit(0.5) - F.col("mu")) / F.col("sd"))
    elif reference == "uniform":
        ref = lambda i: (i + 1) / F.size(n)
    else:
        whole = F.aggregate("ref", real, lambda a, v: a + v)
        ref = lambda i: F.aggregate(F.slice("ref", F.lit(1), i + 1), real, lambda a, v: a + v) / whole
    rows = settled(rows, d=F.array_max(F.transform(at, lambda i: F.abs(own(i) - ref(i)))))
    rows = rows.withColumn("crit", F.greatest(F.sqrt(-F.log(F.lit(alpha / 2)) / (2 * F.col("m"))), F.lit(min_effect)))
    top = rows.groupBy("trial").agg(F.max("d").alias("top"))
    return rows.join(top, "trial").select("trial", "dim", F.round("d", 6).alias("d"), F.round("crit", 6).alias("crit"), ((F.col("d") >= F.col("crit")) | (F.col("d") == F.col("top"))).alias("keep"))
