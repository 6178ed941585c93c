"""Functions for SQL users: tables ``pbc_cuts`` over histograms and ``fingerprint_runs`` over labels, and ``pbc_cell`` of a point's bins."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="trial int, dim int, cut int")
class PbcCuts:
    """Rows (trial, dim, bin, n) of one (trial, dim), ordered by bin: SELECT * FROM pbc_cuts(TABLE(h) PARTITION BY (trial, dim) ORDER BY bin).

    The rule of the minima in plain Python over at most some thousand bins; absent bins are empty up to the next power of two.
    """

    def __init__(self):
        self.key, self.counts = None, {}

    def eval(self, row):
        self.key = (row["trial"], row["dim"])
        self.counts[row["bin"]] = row["n"]

    def terminate(self):
        if self.key is None:
            return
        import math

        bins = 1 << max(1, max(self.counts).bit_length())
        n = [self.counts.get(b, 0) for b in range(bins)]
        at = lambda v, i: v[max(0, min(bins - 1, i))]
        half, reach = math.isqrt(bins) // 2, max(1, math.isqrt(bins) // 2)
        s = [sum(at(n, i + k) for k in range(-half, half + 1)) for i in range(bins)]
        g = [sum(k * at(s, i + k) for k in range(-reach, reach + 1)) for i in range(bins)]
        for i in range(1, bins):
            if g[i - 1] < 0 <= g[i] and 10 * max(s[:i]) > 11 * s[i] and 10 * max(s[i:]) > 11 * s[i]:
                yield (*self.key, i)


@udtf(returnType="traj_id int, first_frame bigint, last_frame bigint, label int")
class FingerprintRuns:
    """Runs of equal labels of one trajectory: fingerprint_runs(TABLE(l) PARTITION BY traj_id ORDER BY frame); holds one run at a time."""

    def __init__(self):
        self.run = None

    def eval(self, row):
        if self.run and self.run[3] == row["label"]:
            self.run[2] = row["frame"]
            return
        if self.run:
            yield tuple(self.run)
        self.run = [row["traj_id"], row["frame"], row["frame"], row["label"]]

    def terminate(self):
        if self.run:
            yield tuple(self.run)


def register(spark: SparkSession) -> None:
    spark.udtf.register("pbc_cuts", PbcCuts)
    spark.udtf.register("fingerprint_runs", FingerprintRuns)
    # the mixed-radix code of the intervals that the bins fall in, for cuts whose cells fit in 62 bits
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION pbc_cell(b ARRAY<INT>, cuts ARRAY<ARRAY<INT>>) RETURNS BIGINT RETURN
        aggregate(transform(cuts, (c, i) -> named_struct('u', size(filter(c, x -> x <= get(b, i))), 'r', size(c) + 1)),
          named_struct('code', 0L, 'radix', 1L), (s, v) -> named_struct('code', s.code + v.u * s.radix, 'radix', s.radix * v.r), s -> s.code)"""
    )
