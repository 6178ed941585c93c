"""Driver-side numbers: how many directions, how likely they help, what a trial costs."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def target_dims(n: int, factor: float = 1.5, base: str = "e", min_dims: int = 2, rounding: str = "ceil") -> int:
    """Directions for ``n`` dimensions: a multiple of their logarithm, small on purpose."""
    log = {"e": math.log, "2": math.log2, "10": math.log10}[base]
    return max(min_dims, {"ceil": math.ceil, "floor": math.floor, "round": round}[rounding](factor * log(n)))


def target_dims_column(n: Column) -> Column:
    return F.greatest(F.lit(2), F.ceil(F.lit(1.5) * F.log(n)).cast("int"))


def min_dims_for_one_useful(n: int, intrinsic: int) -> int:
    """Least number of picks whose expected number of useful dimensions is one or more."""
    return -(-n // intrinsic)


def useful_dims_pmf(z: int, n: int, intrinsic: int, r: int) -> float:
    """Probability that ``z`` of ``r`` picked dimensions are among the ``intrinsic`` of ``n``."""
    if z < 0 or z > min(r, intrinsic) or r - z > n - intrinsic:
        return 0.0
    return math.comb(intrinsic, z) * math.comb(n - intrinsic, r - z) / math.comb(n, r)


def projection_hit_prob(n: int, intrinsic: int, r: int, mode: str = "printed") -> float:
    """``printed``: all picks useful (r < intrinsic) or all useful dimensions picked; ``any``: at least one useful pick."""
    if mode == "any":
        return 1.0 - useful_dims_pmf(0, n, intrinsic, r)
    return useful_dims_pmf(min(r, intrinsic), n, intrinsic, r)


def choose_column(n: Column, k: Column) -> Column:
    """Binomial coefficient as a double: a product over 1..k."""
    return F.when(k < 0, F.lit(0.0)).when(k == 0, F.lit(1.0)).otherwise(
        F.aggregate(F.sequence(F.lit(1), F.greatest(k, F.lit(1))), F.lit(1.0), lambda a, i: a * (n - k + i).cast("double") / i.cast("double"))
    )


def distance_preserving_dims(n_or_m: int, eps: float, form: str = "textbook") -> int:
    """Directions that keep distances within 1 +- eps: in the textbook form of the number of points, in the printed one of dimensions."""
    shrink = eps**2 / 2 - eps**3 / 3 if form == "textbook" else eps**2 / 3 - eps**3
    if shrink <= 0:
        raise ValueError("eps is too large for this form")
    return math.ceil(4 * math.log(n_or_m) / shrink)


def choose_depth(m: int, rule: str = "auto") -> int:
    """Leaf depth for ``m`` points: ``log`` or ``logsq`` bins, or ``auto`` with about 64 points a bin at least."""
    lg = math.log2(max(m, 2))
    if rule == "log":
        return max(1, round(math.log2(max(lg, 2))))
    if rule == "logsq":
        return max(1, round(math.log2(lg * lg)))
    return min(10, max(3, min(round(math.log2(lg * lg)), round(math.log2(max(m, 128) / 64)))))


def window_of(bins: int) -> int:
    """Odd width of the moving sum."""
    return 2 * (math.isqrt(bins) // 2) + 1


def slope_reach(bins: int) -> int:
    return max(1, math.isqrt(bins) // 2)


def comm_cost(sites: int, dims: int, bins: int, trials: int = 1) -> dict[str, int]:
    """Cells that histograms up and results down take, and their bytes at eight a cell."""
    cells = 2 * sites * dims * bins * trials
    return {"cells": cells, "bytes": 8 * cells, "bytes_per_site": 8 * cells // max(1, sites)}


def predicted_ops(m: int, n: int, trials: int = 1) -> dict[str, float]:
    """Operation counts of each term of the cost model."""
    lm, ln = math.log2(max(m, 2)), math.log2(max(n, 2))
    return {
        "projection": trials * m * n * ln, "keys": trials * m * ln * lm * math.log2(max(lm, 2)), "histograms": trials * m * ln * ln,
        "cuts": trials * ln * lm * lm, "labels": trials * m * ln,
    }


def predicted_ops_columns(m: Column, n: Column) -> dict[str, Column]:
    """The same of one trial for columns."""
    log = lambda c: F.log2(F.greatest(c, F.lit(2)).cast("double"))
    lm, ln = log(m), log(n)
    return {"projection": m * n * ln, "keys": m * ln * lm * F.log2(F.greatest(lm, F.lit(2.0))), "histograms": m * ln * ln, "cuts": ln * lm * lm, "labels": m * ln}


#: Two-sided 95 % points of Student's t for 1 to 30 degrees of freedom.
T95 = [
    12.706, 4.303, 3.182, 2.776, 2.571, 2.447, 2.365, 2.306, 2.262, 2.228, 2.201, 2.179, 2.160, 2.145, 2.131,
    2.120, 2.110, 2.101, 2.093, 2.086, 2.080, 2.074, 2.069, 2.064, 2.060, 2.056, 2.052, 2.048, 2.045, 2.042,
]


def t95(df: int) -> float:
    return T95[df - 1] if 1 <= df <= 30 else 1.960


def mean_ci(values: list[float]) -> tuple[float, float]:
    """Mean and half width of its 95 % interval."""
    n = len(values)
    mean = sum(values) / n
    if n < 2:
        return mean, 0.0
    sd = math.sqrt(sum((v - mean) ** 2 for v in values) / (n - 1))
    return mean, t95(n - 1) * sd / math.sqrt(n)


def scaling_slope(sizes: list[float], seconds: list[float]) -> float:
    """Slope of log time over log size."""
    x, y = [math.log(s) for s in sizes], [math.log(s) for s in seconds]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y)) / sum((a - mx) ** 2 for a in x)
