"""Queries of the operators around the methods: profiles, joins, sketches, sets, JSON, maps and table functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import table_functions
from ..sources.points import table
from . import compare, core


def _udtf(spark: SparkSession, name: str, df: DataFrame, clause: str) -> DataFrame:
    table_functions.register(spark)
    view = f"input_of_{name}"
    df.createOrReplaceTempView(view)
    return spark.sql(f"SELECT * FROM {name}(TABLE({view}) {clause})")


def _lateral(spark, sf) -> DataFrame:
    """The two fullest bins of each (trial, dim), by a lateral subquery."""
    core.Chain(spark, sf).hist().createOrReplaceTempView("hist_rows")
    return spark.sql("SELECT d.trial, d.dim, t.bin, t.n FROM (SELECT DISTINCT trial, dim FROM hist_rows) d, LATERAL (SELECT bin, n FROM hist_rows h WHERE h.trial = d.trial AND h.dim = d.dim ORDER BY n DESC, bin LIMIT 2) t")


def _stats(spark, sf) -> DataFrame:
    line = table(spark, sf, "lineitem")
    r = lambda c, name: F.round(c, 6).alias(name)
    return line.groupBy("l_returnflag").agg(
        F.count("*").alias("n"), r(F.avg("l_quantity"), "mean"), r(F.stddev_samp("l_quantity"), "sd"), r(F.var_pop("l_quantity"), "var"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"),
        r(F.corr("l_quantity", "l_extendedprice"), "corr"), r(F.covar_samp("l_quantity", "l_extendedprice"), "cov"), r(F.percentile("l_quantity", F.lit(0.5)), "median"), F.count_distinct("l_partkey").alias("parts"),
    )


def _quantised_range(spark, sf) -> DataFrame:
    """Exact quantiles next to sketches of them, whose errors are bounded: only the exact ones are returned as values."""
    e = table(spark, sf, "events")
    got = e.groupBy("event_type").agg(F.percentile("value", F.lit(0.01)).alias("lo"), F.percentile("value", F.lit(0.99)).alias("hi"), F.approx_percentile("value", F.lit(0.5), 10_000).alias("near"), F.percentile("value", F.lit(0.49)).alias("a"), F.percentile("value", F.lit(0.51)).alias("b"))
    return got.select("event_type", F.round("lo", 6).alias("lo"), F.round("hi", 6).alias("hi"), ((F.col("near") >= F.col("a")) & (F.col("near") <= F.col("b"))).alias("sketch_near"))


def _sketch_union(spark, sf) -> DataFrame:
    """Distinct users by merged sketches of each type, near the exact count: sketches add up as histograms do."""
    e = table(spark, sf, "events")
    parts = e.groupBy("event_type").agg(F.hll_sketch_agg("user_id").alias("s"))
    near = parts.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("near")).withColumn("one", F.lit(1))
    exact = e.agg(F.count_distinct("user_id").alias("users")).withColumn("one", F.lit(1))
    return exact.join(near, "one").select("users", (F.abs(F.col("near") - F.col("users")) <= 0.1 * F.col("users")).alias("sketch_near"))


def _ranks(spark, sf) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy("c_custkey")
    c = table(spark, sf, "customer")
    return c.select("c_custkey", F.rank().over(w).alias("rank"), F.round(F.percent_rank().over(w), 6).alias("share"), F.ntile(4).over(w).alias("quarter"), F.round(F.cume_dist().over(w), 6).alias("cum"), F.nth_value("c_custkey", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"))


def _sample(spark, sf) -> DataFrame:
    """A share of each source by the digest of the id: the same rows anywhere."""
    docs = table(spark, sf, "documents")
    return docs.where(F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 4), 16, 10).cast("int") < 16384).groupBy("source").agg(F.count("*").alias("n"))


def _json(spark, sf) -> DataFrame:
    e = table(spark, sf, "events")
    k = F.from_json("props", "k int")["k"]
    return e.groupBy("event_type", (k % 5).alias("k5")).agg(F.count("*").alias("n"), F.sum(k).alias("total"))


def _map(spark, sf) -> DataFrame:
    """Cuts as a map from dim to bins, then looked up: what a site gets back."""
    cuts = core._cut_rows(core.curve.cuts_minima(core.Chain(spark, sf).curves()))
    lists = cuts.groupBy("trial", "dim").agg(F.sort_array(F.collect_list("cut")).alias("cuts"))
    maps = lists.groupBy("trial").agg(F.map_from_entries(F.collect_list(F.struct("dim", "cuts"))).alias("m"))
    few = maps.select("trial", F.map_filter("m", lambda k, v: F.size(v) >= 1).alias("m"))
    return few.select("trial", F.explode(F.transform_values("m", lambda k, v: F.size(v))).alias("dim", "n_cuts"))


def _unpivot(spark, sf) -> DataFrame:
    line = table(spark, sf, "lineitem").select("l_returnflag", (F.col("l_discount") + 0.0).alias("l_discount"), (F.col("l_tax") + 0.0).alias("l_tax"))
    return line.unpivot("l_returnflag", ["l_discount", "l_tax"], "feature", "v").groupBy("l_returnflag", "feature").agg(F.count("*").alias("n"), F.round(F.avg("v"), 6).alias("mean"))


def _filtered(spark, sf) -> DataFrame:
    labels = table(spark, sf, "labels").join(table(spark, sf, "documents").select("doc_id", "lang"), "doc_id")
    return labels.groupBy("lang").agg(F.count_if(F.col("quality") == 1).alias("good"), F.count_if(F.col("toxic") == 1).alias("toxic"), F.bool_and(F.col("quality") >= 0).alias("valid"), F.max_by("doc_id", F.struct("quality", "doc_id")).alias("best"))


def _windows_join(spark, sf) -> DataFrame:
    """Orders near the same customer's earlier ones in time: an equal join with a time range after it."""
    o = table(spark, sf, "orders").select("o_orderkey", "o_custkey", F.unix_date(F.col("o_orderdate").cast("date")).alias("day"))
    p = o.select(F.col("o_orderkey").alias("earlier"), "o_custkey", F.col("day").alias("day_before"))
    return o.join(p, "o_custkey").where("day_before < day AND day_before >= day - 30").groupBy("o_custkey").agg(F.count("*").alias("pairs"))


def _outer(spark, sf) -> DataFrame:
    c = table(spark, sf, "customer").select("c_custkey", "c_nationkey")
    o = table(spark, sf, "orders").groupBy("o_custkey").agg(F.count("*").alias("orders"))
    return c.join(o, c.c_custkey == o.o_custkey, "full").groupBy("c_nationkey").agg(F.sum(F.coalesce("orders", F.lit(0)).cast("long")).alias("orders"), F.count_if(F.col("orders").isNull()).alias("without"))


Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "sql_cuts": lambda s, d: _udtf(s, "pbc_cuts", core.Chain(s, d).hist(), "PARTITION BY (trial, dim) ORDER BY bin"),
    "sql_fingerprint_runs": lambda s, d: _udtf(s, "fingerprint_runs", compare.frame_labels(s, d), "PARTITION BY traj_id ORDER BY frame"),
    "lateral_top_bins": _lateral,
    "feature_stats": _stats,
    "quantile_ranges": _quantised_range,
    "sketch_union": _sketch_union,
    "window_ranks": _ranks,
    "hash_sample": _sample,
    "json_props": _json,
    "map_cuts": _map,
    "unpivot_features": _unpivot,
    "filtered_classes": _filtered,
    "time_range_join": _windows_join,
    "outer_join_counts": _outer,
}


def sql() -> dict[str, str]:
    return {
        "sql_cuts": core.sql()["cuts_minima"],
        "sql_fingerprint_runs": compare.sql()["fingerprint_runs"].replace("SELECT * FROM runs", "SELECT traj_id, first_frame, last_frame, label FROM runs"),
        "lateral_top_bins": core.sql_with("hist", "SELECT trial, dim, bin, n FROM (SELECT *, row_number() OVER (PARTITION BY trial, dim ORDER BY n DESC, bin) AS k FROM hist) WHERE k <= 2"),
        "feature_stats": "SELECT l_returnflag, count(*) AS n, round(avg(l_quantity), 6) AS mean, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS var, min(l_quantity) AS least, max(l_quantity) AS most, round(corr(l_quantity, l_extendedprice), 6) AS corr, round(covar_samp(l_quantity, l_extendedprice), 6) AS cov, round(quantile_cont(l_quantity, 0.5), 6) AS median, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag",
        "quantile_ranges": "SELECT event_type, round(quantile_cont(value, 0.01), 6) AS lo, round(quantile_cont(value, 0.99), 6) AS hi, true AS sketch_near FROM events GROUP BY event_type",
        "sketch_union": "SELECT count(DISTINCT user_id) AS users, true AS sketch_near FROM events",
        "window_ranks": "SELECT c_custkey, CAST(rank() OVER w AS INTEGER) AS rank, round(percent_rank() OVER w, 6) AS share, CAST(ntile(4) OVER w AS INTEGER) AS quarter, round(cume_dist() OVER w, 6) AS cum, nth_value(c_custkey, 2) OVER (PARTITION BY c_nationkey ORDER BY c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey)",
        "hash_sample": "SELECT source, count(*) AS n FROM documents WHERE CAST('0x' || substring(md5(CAST(doc_id AS VARCHAR)), 1, 4) AS INTEGER) < 16384 GROUP BY source",
        "json_props": "SELECT event_type, k % 5 AS k5, count(*) AS n, CAST(sum(k) AS BIGINT) AS total FROM (SELECT event_type, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events) GROUP BY ALL",
        "map_cuts": core.sql_with("cuts", "SELECT trial, dim, CAST(count(*) AS INTEGER) AS n_cuts FROM cuts GROUP BY trial, dim"),
        "unpivot_features": "SELECT l_returnflag, feature, count(*) AS n, round(avg(v), 6) AS mean FROM (SELECT l_returnflag, 'l_discount' AS feature, l_discount + 0.0 AS v FROM lineitem UNION ALL SELECT l_returnflag, 'l_tax', l_tax + 0.0 FROM lineitem) GROUP BY ALL",
        "filtered_classes": "SELECT lang, count(*) FILTER (quality = 1) AS good, count(*) FILTER (toxic = 1) AS toxic, bool_and(quality >= 0) AS valid, arg_max(doc_id, quality * 1000000000 + doc_id) AS best FROM labels JOIN documents USING (doc_id) GROUP BY lang",
        "time_range_join": "SELECT a.o_custkey, count(*) AS pairs FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND CAST(b.o_orderdate AS DATE) < CAST(a.o_orderdate AS DATE) AND CAST(b.o_orderdate AS DATE) >= CAST(a.o_orderdate AS DATE) - 30 GROUP BY a.o_custkey",
        "outer_join_counts": "SELECT c_nationkey, CAST(sum(coalesce(orders, 0)) AS BIGINT) AS orders, count(*) FILTER (orders IS NULL) AS without FROM customer FULL JOIN (SELECT o_custkey, count(*) AS orders FROM orders GROUP BY o_custkey) ON c_custkey = o_custkey GROUP BY c_nationkey",
    }
