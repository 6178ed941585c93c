"""Column expressions for bins, keys, intervals, cells and torsion codes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def settled(df: DataFrame, **columns: Column) -> DataFrame:
    """Add columns that are computed once a row.

    The optimizer writes an expression of a projection into all that use it, lambdas and filters included, where it would
    run again for every element. A generator of one row stops that; it moves nothing.
    """
    for name, column in columns.items():
        df = df.select(*[c for c in df.columns if c != name], F.explode(F.array(column)).alias(name))
    return df


def quantised(x: Column, scale: int = 1_000_000) -> Column:
    """An array of reals in integer units."""
    return F.transform(x, lambda v: F.floor(v.cast("double") * F.lit(float(scale)) + F.lit(0.5)))


def leaf_bin(p: Column, lo: Column, hi: Column, depth: int) -> Column:
    """Bin of an integer coordinate among 2**depth equal cells from lo to hi; what lies outside goes to the edge bins."""
    inside = F.greatest(F.least(p, hi), lo) - lo
    # ``div`` stays in integers, where ``/`` would go through doubles
    return F.least(F.call_function("div", inside * F.lit(1 << depth).cast("bigint"), hi - lo + 1), F.lit((1 << depth) - 1).cast("bigint")).cast("int")


def real_bin(x: Column, lo: Column, hi: Column, depth: int) -> Column:
    """The same for reals; a range without width has one bin."""
    n = 1 << depth
    return F.when(hi > lo, F.greatest(F.lit(0), F.least(F.lit(n - 1), F.floor((x - lo) * n / (hi - lo))))).otherwise(F.lit(0)).cast("int")


def key_hierarchy(leaf: Column, depth: int) -> Column:
    """Bins of depth 1 to ``depth`` of a leaf bin: each is the prefix of the next."""
    return F.transform(F.sequence(F.lit(1), F.lit(depth)), lambda d: F.call_function("shiftright", leaf, F.lit(depth) - d))


def key_text(bins: Column, width: int) -> Column:
    """Bins as digits of a fixed width, put together."""
    return F.array_join(F.transform(bins, lambda b: F.lpad(b.cast("string"), width, "0")), "")


def has_prefix(leaf: Column, leaf_depth: int, prefix: Column, depth: int) -> Column:
    return F.shiftright(leaf, leaf_depth - depth) == prefix


def shared_depth(a: Column, b: Column, depth: int) -> Column:
    """Depth down to which two leaf bins have the same ancestors."""
    return F.aggregate(
        F.sequence(F.lit(1), F.lit(depth)), F.lit(0),
        lambda acc, d: F.when(F.call_function("shiftright", a, F.lit(depth) - d) == F.call_function("shiftright", b, F.lit(depth) - d), F.greatest(acc, d)).otherwise(acc),
    )


def interval_of(bin_: Column, cuts: Column) -> Column:
    """Cuts at or below a bin."""
    return F.size(F.filter(cuts, lambda c: c <= bin_))


#: Boxes of (phi, psi) in degrees for five of six codes; cis peptide bonds go by omega alone. Code 6 is the rest.
TORSION_BOXES = [
    (1, "alpha-helix", -100, -30, -80, -5), (2, "beta-strand", -180, -100, 90, 180), (3, "polyproline", -100, -40, 100, 180),
    (4, "gamma-prime-turn", -110, -50, 40, 100), (5, "gamma-turn", 50, 110, -100, -20),
]
CIS_CODE, REST_CODE, CIS_OMEGA = 0, 6, 30


def structure_code(phi: Column, psi: Column, omega: Column, boxes=TORSION_BOXES) -> Column:
    """Structure code of a residue from its three torsion angles in degrees."""
    out = F.when(F.abs(omega) < CIS_OMEGA, F.lit(CIS_CODE))
    for code, _, a, b, c, d in boxes:
        out = out.when((phi >= a) & (phi < b) & (psi >= c) & (psi < d), F.lit(code))
    return out.otherwise(F.lit(REST_CODE))


def structure_codes(angles: Column, boxes=TORSION_BOXES) -> Column:
    """The same over an array of (phi, psi, omega)."""
    return F.transform(angles, lambda t: structure_code(t["phi"], t["psi"], t["omega"], boxes))


def register_sql_functions(spark: SparkSession) -> None:
    """``pbc_bin``, ``pbc_key`` and ``pbc_interval`` for SQL users, as SQL expressions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pbc_bin(p BIGINT, lo BIGINT, hi BIGINT, depth INT) RETURNS INT "
              "RETURN CAST(least((greatest(least(p, hi), lo) - lo) * shiftleft(1L, depth) div (hi - lo + 1), shiftleft(1L, depth) - 1) AS INT)")  # fmt: skip
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pbc_key(bins ARRAY<INT>, width INT) RETURNS STRING "
              "RETURN array_join(transform(bins, b -> lpad(CAST(b AS STRING), width, '0')), '')")  # fmt: skip
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pbc_interval(bin INT, cuts ARRAY<INT>) RETURNS INT RETURN size(filter(cuts, c -> c <= bin))")
