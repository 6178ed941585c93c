"""Scores of trials from histograms alone, and the exact and point-based forms they are held against."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import settled
from .cells import Cuts, decoded


def cuts_frame(spark, cuts: Cuts) -> DataFrame:
    """(trial, dim, cuts) of the dims that are cut."""
    rows = [(t, d, c) for t, trial in enumerate(cuts) for d, c in enumerate(trial) if c]
    return spark.createDataFrame(rows, "trial int, dim int, cuts array<int>")


def intervals(packed: DataFrame, cuts_df: DataFrame) -> DataFrame:
    """(trial, dim, u, lo, hi, mass, mode): the bins of each interval, its points and its fullest bin, the lowest of equals."""
    rows = packed.join(F.broadcast(cuts_df), ["trial", "dim"])
    n, cuts = F.col("n"), F.col("cuts")
    edge = lambda u: F.when(u == 0, F.lit(0)).otherwise(F.get(cuts, u - 1))
    end = lambda u: F.when(u == F.size(cuts), F.size(n)).otherwise(F.get(cuts, u))
    each = F.transform(F.sequence(F.lit(0), F.size(cuts)), lambda u: F.struct(u.alias("u"), edge(u).alias("lo"), (end(u) - 1).alias("hi"), F.slice(n, edge(u) + 1, end(u) - edge(u)).alias("part")))
    out = rows.select("trial", "dim", F.inline(each))
    out = settled(out, part=F.col("part"))
    part = F.col("part")
    mass = F.aggregate(part, F.lit(0).cast("bigint"), lambda a, v: a + v)
    mode = (F.array_position(part, F.array_max(part)) - 1 + F.col("lo")).cast("int")
    out = settled(out, mass=mass, mode=mode)
    within = F.aggregate(F.transform(part, lambda v, i: v * (i + F.col("lo") - F.col("mode")) * (i + F.col("lo") - F.col("mode"))), F.lit(0).cast("bigint"), lambda a, v: a + v)
    return settled(out, w=within).drop("part")


def median_bins(packed: DataFrame) -> DataFrame:
    """(trial, dim, median): the first bin at which half of the points are reached."""
    n = F.col("n")
    total = F.aggregate(n, F.lit(0).cast("bigint"), lambda a, v: a + v)
    upto = lambda i: F.aggregate(F.slice(n, F.lit(1), i + 1), F.lit(0).cast("bigint"), lambda a, v: a + v)
    rows = settled(packed, total=total)
    return rows.select("trial", "dim", F.array_min(F.filter(F.sequence(F.lit(0), F.size(n) - 1), lambda i: 2 * upto(i) >= F.col("total"))).alias("median"))


def dispersions(packed: DataFrame, sizes: DataFrame, cuts: Cuts) -> DataFrame:
    """(trial, q, n_bins, w, b): cells, occupied bins over the dims that are cut, dispersion within and between cells.

    Cells that share an interval share its terms, so each interval's terms count once for every occupied cell in it:
    the histograms of single dims suffice.
    """
    spark = packed.sparkSession
    own = intervals(packed, cuts_frame(spark, cuts)).join(median_bins(packed), ["trial", "dim"])
    occupied = decoded(sizes, cuts).groupBy("trial", "dim", "u").agg(F.count("*").alias("occ"))
    gap = (F.col("mode") - F.col("median")).cast("bigint")
    terms = own.join(occupied, ["trial", "dim", "u"]).groupBy("trial").agg(F.sum(F.col("occ") * F.col("w")).alias("w"), F.sum(F.col("occ") * gap * gap * F.col("mass")).alias("b"))
    q = sizes.groupBy("trial").agg(F.count("*").alias("q"))
    full = packed.join(F.broadcast(cuts_frame(spark, cuts).select("trial", "dim")), ["trial", "dim"]).groupBy("trial").agg(F.sum(F.size(F.filter("n", lambda v: v > 0))).cast("bigint").alias("n_bins"))
    return q.join(terms, "trial", "left").join(full, "trial", "left").select("trial", "q", F.coalesce("n_bins", F.lit(0)).cast("bigint").alias("n_bins"), F.coalesce("w", F.lit(0)).cast("bigint").alias("w"), F.coalesce("b", F.lit(0)).cast("bigint").alias("b"))


def hch(w: Column, b: Column, n_bins: Column, q: Column, form: str = "printed") -> Column:
    """The histogram form of the variance ratio. Null for one cell, for no dispersion within, and with as many cells as bins."""
    ratio = b / F.nullif(w, F.lit(0))
    plain = ratio * (n_bins - q) / F.nullif(q - 1, F.lit(0))
    log = F.log2((q - 1).cast("double")) if form == "printed" else F.log2(q.cast("double"))
    out = {"printed": plain * log, "shifted": plain * log, "plain": plain, "no-bins": ratio * log}[form]
    return F.when((q >= 2) & (q < n_bins), out)


def hch_scores(dispersed: DataFrame) -> DataFrame:
    forms = {f.replace("-", "_"): F.round(hch(F.col("w"), F.col("b"), F.col("n_bins"), F.col("q"), f), 6) for f in ("printed", "shifted", "plain", "no-bins")}
    return dispersed.select("trial", "q", "n_bins", "w", "b", *[c.alias(k) for k, c in forms.items()])


def best_trial(scores: DataFrame, form: str = "printed") -> DataFrame:
    """The one row of the best score; null scores come last, equal ones go by fewer cells, then by trial.

    Two cells have a printed score of zero; among zeros the plain form decides.
    """
    return scores.orderBy(F.col(form).desc_nulls_last(), F.col("plain").desc_nulls_last(), "q", "trial").limit(1)


def dispersion_by_cell(celled_bins: DataFrame) -> DataFrame:
    """(trial, w, b) with each cell's own densities: rows (trial, cell, dim, bin, n) of all points.

    The reading of the score in which cells have histograms of their own; it needs one more count of the points.
    """
    key = ["trial", "cell", "dim"]
    best = Window.partitionBy(*key).orderBy(F.col("n").desc(), "bin")
    modes = celled_bins.withColumn("k", F.row_number().over(best)).where("k = 1").select(*key, F.col("bin").alias("mode"))
    whole = celled_bins.groupBy("trial", "dim", "bin").agg(F.sum("n").alias("m"))
    run = Window.partitionBy("trial", "dim").orderBy("bin")
    cum = whole.withColumn("c", F.sum("m").over(run)).withColumn("t", F.sum("m").over(Window.partitionBy("trial", "dim")))
    median = cum.where(2 * F.col("c") >= F.col("t")).groupBy("trial", "dim").agg(F.min("bin").alias("median"))
    gap, off = F.col("mode") - F.col("median"), F.col("bin") - F.col("mode")
    rows = celled_bins.join(modes, key).join(median, ["trial", "dim"])
    return rows.groupBy("trial").agg(F.sum(off * off * F.col("n")).alias("w"), F.sum(gap * gap * F.col("n")).alias("b"))


def ch_classic(points: DataFrame, labels: DataFrame) -> DataFrame:
    """The point-based variance ratio (one row: k, n, ch): features in millions as doubles, one mean a cluster, no pairs."""
    rows = points.join(labels, "point_id").select("label", F.posexplode("q").alias("j", "v"))
    each = rows.groupBy("label", "j").agg(F.count("*").alias("n"), F.sum("v").alias("s"), F.sum((F.col("v") / 1e6) * (F.col("v") / 1e6)).alias("sq"))
    x = F.col("s") / 1e6
    whole = Window.partitionBy("j")
    mean = F.sum(x).over(whole) / F.sum("n").over(whole)
    parts = each.select("label", "n", "j", (F.col("sq") - x * x / F.col("n")).alias("inner"), (F.col("n") * (x / F.col("n") - mean) * (x / F.col("n") - mean)).alias("outer"))
    got = parts.agg(F.sum("inner").alias("w"), F.sum("outer").alias("b"), F.count_distinct("label").alias("k"), F.sum(F.when(F.col("j") == 0, F.col("n"))).alias("n"))
    return got.select("k", "n", F.round((F.col("b") / F.nullif(F.col("k") - 1, F.lit(0))) / F.nullif(F.col("w") / F.nullif(F.col("n") - F.col("k"), F.lit(0)), F.lit(0.0)), 4).alias("ch"))
