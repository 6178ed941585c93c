"""Accuracy from the contingency of truth and labels; no pairs are made, but in the brute-force form."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.numbers import T95
from ..session import cut_lineage


def contingency(rows: DataFrame, truth: str = "truth", label: str = "label") -> DataFrame:
    return rows.groupBy(F.col(truth).alias("truth"), F.col(label).alias("label")).agg(F.count("*").alias("n"))


def _pairs(n: Column) -> Column:
    big = n.cast("decimal(38,0)")
    return F.floor(big * (big - 1) / 2).cast("decimal(38,0)")


def pair_prf(table: DataFrame) -> DataFrame:
    """(clusters, tp, predicted, actual, precision, recall, f1) over unordered pairs of points, from a contingency."""
    tp = table.agg(F.sum(_pairs(F.col("n"))).alias("tp"))
    by = lambda c, name: table.groupBy(c).agg(F.sum("n").alias("n")).agg(F.sum(_pairs(F.col("n"))).alias(name), F.count("*").alias(f"{name}_groups"))
    # three single rows
    one = tp.withColumn("one", F.lit(1)).join(by("label", "predicted").withColumn("one", F.lit(1)), "one").join(by("truth", "actual").withColumn("one", F.lit(1)), "one")
    real = lambda c: F.col(c).cast("double")
    out = one.select(
        F.col("predicted_groups").alias("clusters"), F.col("tp").cast("long").alias("tp"), F.col("predicted").cast("long").alias("predicted"), F.col("actual").cast("long").alias("actual"),
        F.try_divide(real("tp"), real("predicted")).alias("p"), F.try_divide(real("tp"), real("actual")).alias("r"),
    )
    f1 = F.try_divide(2 * F.col("p") * F.col("r"), F.col("p") + F.col("r"))
    return out.select("clusters", "tp", "predicted", "actual", F.round("p", 6).alias("precision"), F.round("r", 6).alias("recall"), F.round(f1, 6).alias("f1"))


def pair_prf_bruteforce(rows: DataFrame, max_points: int | None = None) -> DataFrame:
    """(tp, predicted, actual) by listing pairs: a test of the other form.

    Points alike in truth and label are one class; classes are listed in pairs and each pair counts for the pairs of points that
    it holds, so the cost is quadratic in the classes. ``max_points`` refuses more points.
    """
    if max_points is not None and rows.count() > max_points:
        raise ValueError(f"all pairs of more than {max_points} points; use pair_prf")
    alike = cut_lineage(rows.groupBy("truth", "label").agg(F.count("*").alias("n")).withColumn("i", F.monotonically_increasing_id()))
    a = alike.select("i", F.col("truth").alias("ti"), F.col("label").alias("li"), F.col("n").alias("ni"))
    b = alike.select(F.col("i").alias("j"), F.col("truth").alias("tj"), F.col("label").alias("lj"), F.col("n").alias("nj"))
    own = F.call_function("div", F.col("ni") * (F.col("ni") - 1), F.lit(2).cast("bigint"))
    both = a.join(b, F.col("i") <= F.col("j")).withColumn("pairs", F.when(F.col("i") == F.col("j"), own).otherwise(F.col("ni") * F.col("nj")))
    total = lambda alike, name: F.coalesce(F.sum(F.when(alike, F.col("pairs"))), F.lit(0)).cast("long").alias(name)
    truth, label = F.col("ti") == F.col("tj"), F.col("li") == F.col("lj")
    return both.agg(total(truth & label, "tp"), total(label, "predicted"), total(truth, "actual"))


def purity_ari(table: DataFrame) -> DataFrame:
    """(purity, ari, nmi), rounded to 6 places."""
    total = table.agg(F.sum("n").alias("m"), F.sum(F.col("n") * (F.col("n") - 1) / 2).alias("cells"), F.sum(F.col("n") * F.log(F.col("n"))).alias("joint")).withColumn("one", F.lit(1))
    rows = table.groupBy("label").agg(F.sum("n").alias("s"), F.max("n").alias("top")).agg(F.sum("top").alias("top"), F.sum(F.col("s") * (F.col("s") - 1) / 2).alias("a"), F.sum(F.col("s") * F.log(F.col("s"))).alias("hl")).withColumn("one", F.lit(1))
    cols = table.groupBy("truth").agg(F.sum("n").alias("s")).agg(F.sum(F.col("s") * (F.col("s") - 1) / 2).alias("b"), F.sum(F.col("s") * F.log(F.col("s"))).alias("ht")).withColumn("one", F.lit(1))
    one = total.join(rows, "one").join(cols, "one")
    m = F.col("m").cast("double")
    expected = F.col("a") * F.col("b") / (m * (m - 1) / 2)
    ari = (F.col("cells") - expected) / F.nullif((F.col("a") + F.col("b")) / 2 - expected, F.lit(0.0))
    mutual = F.log(m) + (F.col("joint") - F.col("hl") - F.col("ht")) / m
    entropy = lambda h: F.log(m) - F.col(h) / m
    nmi = 2 * mutual / F.nullif(entropy("hl") + entropy("ht"), F.lit(0.0))
    return one.select(F.round(F.col("top") / m, 6).alias("purity"), F.round(ari, 6).alias("ari"), F.round(nmi, 6).alias("nmi"))


def summary_of_runs(runs: DataFrame) -> DataFrame:
    """(design, runs, mean, half) of ``value``: half the 95 % interval by Student's t for up to 30 runs."""
    table = F.array(*[F.lit(t) for t in T95])
    each = runs.groupBy("design").agg(F.count("*").alias("runs"), F.avg("value").alias("mean"), F.stddev_samp("value").alias("sd"))
    t = F.coalesce(F.get(table, (F.col("runs") - 2).cast("int")), F.lit(1.96))
    return each.select("design", "runs", F.round("mean", 6).alias("mean"), F.round(t * F.col("sd") / F.sqrt("runs"), 6).alias("half"))


def log_slope(runs: DataFrame) -> DataFrame:
    """Slope of log ``seconds`` over log ``size``."""
    return runs.agg(F.round(F.regr_slope(F.log("seconds"), F.log("size")), 6).alias("slope"))
