"""Points (point_id, site, truth, q) from tables; q is an array of integers in units of 1/SCALE."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import quantised
from ..functions.matrix import SCALE, long_array


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def centres(n: int, groups: int, strength: float, seed: int = 11) -> np.ndarray:
    """Seeded unit vectors, so far apart that a random direction sees the same gap for every ``n``."""
    c = np.random.default_rng(seed).standard_normal((groups, n))
    c /= np.linalg.norm(c, axis=1, keepdims=True)
    return np.rint(c * strength * np.sqrt(n / 64) * SCALE).astype(np.int64)


def _noise(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(id, q): the first ``n`` coordinates of the embedding of an id and of those after it, round to the first again."""
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), quantised(F.col("embedding"), SCALE).alias("q"))
    parts = -(-n // 64)
    if parts > 1:
        m = rows.count()
        spread = rows.select(F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(parts - 1)), lambda k: F.pmod(F.col("id") - k, F.lit(m)))).alias("k", "id"), "q")
        rows = spread.groupBy("id").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("k", "q"))), lambda x: x["q"])).alias("q"))
    return rows.select("id", F.slice("q", 1, n).alias("q"))


def planted(spark: SparkSession, sf_dir: str, n: int = 64, groups: int = 4, strength: float = 4.0, sites: int = 4) -> DataFrame:
    """A mixture of ``groups`` equal groups: noise from the embeddings plus the group's centre; group = id mod groups."""
    moved = F.element_at(F.array(*[long_array(c) for c in centres(n, groups, strength)]), (F.col("id") % groups).cast("int") + 1)
    return _noise(spark, sf_dir, n).select(
        F.col("id").alias("point_id"), F.pmod(F.floor(F.col("id") / groups), F.lit(sites)).cast("int").alias("site"),
        (F.col("id") % groups).cast("int").alias("truth"), F.zip_with("q", moved, lambda a, b: a + b).alias("q"),
    )


def planted_large(spark: SparkSession, sf_dir: str, n: int = 20, groups: int = 4, strength: float = 4.0, sites: int = 16, stretch: int = 1) -> DataFrame:
    """One point for each row of lineitem: the sum of two embeddings picked by mixing the row's digest, plus a centre.

    ``stretch``: each group widens each coordinate of its noise by a seeded factor of 1 to ``stretch``, a diagonal covariance.

    The embeddings are the small side of two equal joins, which Spark broadcasts or shuffles by their size.
    """
    noise = _noise(spark, sf_dir, n)
    m = noise.count()
    line = table(spark, sf_dir, "lineitem")
    mix = F.xxhash64(*[F.col(c) for c in line.columns])
    rows = line.select(mix.alias("point_id"))
    rows = rows.select("point_id", F.pmod("point_id", F.lit(m)).alias("i"), F.pmod(F.shiftright("point_id", 20), F.lit(m)).alias("j"), F.pmod(F.shiftright("point_id", 40), F.lit(groups)).cast("int").alias("truth"))
    both = rows.join(noise.select(F.col("id").alias("i"), F.col("q").alias("a")), "i").join(noise.select(F.col("id").alias("j"), F.col("q").alias("b")), "j")
    moved = F.element_at(F.array(*[long_array(c) for c in centres(n, groups, strength)]), F.col("truth") + 1)
    noise = F.zip_with("a", "b", lambda x, y: x + y)
    if stretch > 1:
        factors = np.random.default_rng(17).integers(1, stretch + 1, (groups, n))
        noise = F.zip_with(noise, F.element_at(F.array(*[long_array(f) for f in factors]), F.col("truth") + 1), lambda x, y: x * y)
    q = F.zip_with(noise, moved, lambda x, y: x + y)
    return both.select("point_id", F.pmod("point_id", F.lit(sites)).cast("int").alias("site"), "truth", q.alias("q"))


def grid_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six groups on a 3 x 2 grid in two dimensions."""
    g = (F.col("id") % 6).cast("int")
    q = F.array(F.get("q", F.lit(0)) + (g % 3).cast("bigint") * 2_000_000, F.get("q", F.lit(1)) + F.floor(g / 3) * 2_000_000)
    return _noise(spark, sf_dir, 2).select(F.col("id").alias("point_id"), F.lit(0).alias("site"), g.alias("truth"), q.alias("q"))


def elongated_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two long parallel groups across the diagonal: each axis alone mixes them, some rotations part them."""
    g = (F.col("id") % 2).cast("int")
    long_, short = F.get("q", F.lit(0)) * 12, F.get("q", F.lit(1))
    q = F.array(long_ + short + g.cast("bigint") * 900_000, long_ - short - g.cast("bigint") * 900_000)
    return _noise(spark, sf_dir, 2).select(F.col("id").alias("point_id"), F.lit(0).alias("site"), g.alias("truth"), q.alias("q"))


#: The 26 letters and ten accented ones whose shares make a document's vector.
LETTERS = "abcdefghijklmnopqrstuvwxyzäöüßéèêçñó"


def letter_shares(text: Column) -> Column:
    """Parts per million of each of LETTERS among all characters of a text."""
    low = F.lower(text)
    n = F.char_length(low)
    return F.array(*[F.call_function("div", (n - F.char_length(F.replace(low, F.lit(c), F.lit("")))).cast("bigint") * SCALE, F.greatest(n, F.lit(1)).cast("bigint")) for c in LETTERS])


def document_points(spark: SparkSession, sf_dir: str, min_chars: int = 0) -> DataFrame:
    """Letter shares of the documents of at least ``min_chars``; truth is the language, the site the source. A null text reads as empty, whose shares are zero."""
    text = F.coalesce("text", F.lit(""))
    rows = table(spark, sf_dir, "documents").where(F.char_length(text) >= min_chars)
    return rows.select(F.col("doc_id").alias("point_id"), F.col("source").alias("site"), F.col("lang").alias("truth"), letter_shares(text).alias("q"))


def column_points(df: DataFrame, point_id: Column, columns: list[Column], site: Column | None = None) -> DataFrame:
    """Points from scalar columns; rows with a null or NaN feature are left out (count them with ``rejected``)."""
    site = F.lit(0) if site is None else site
    q = quantised(F.array(*[c.cast("double") for c in columns]), SCALE)
    rows = df.select(point_id.alias("point_id"), site.alias("site"), F.lit(None).cast("int").alias("truth"), F.array(*[c.cast("double") for c in columns]).alias("x"), q.alias("q"))
    return rows.where(~F.exists("x", lambda v: v.isNull() | F.isnan(v))).drop("x")


def rejected(df: DataFrame, x: str, n: int) -> DataFrame:
    """Counts of vectors that are null, of another length, or hold null or NaN; what ``accepted`` leaves out."""
    bad = F.exists(x, lambda v: v.isNull() | F.isnan(v.cast("double")))
    return df.select(
        F.count_if(F.col(x).isNull()).alias("n_null"), F.count_if(F.size(x) != n).alias("n_wrong_length"), F.count_if((F.size(x) == n) & bad).alias("n_bad_value"),
    )


def accepted(df: DataFrame, x: str, n: int) -> DataFrame:
    return df.where(F.col(x).isNotNull() & (F.size(x) == n) & ~F.exists(x, lambda v: v.isNull() | F.isnan(v.cast("double"))))


def lineitem_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity, price in hundreds, discount, tax (times 100) and ship day; the id is a digest, as no column is unique."""
    line = table(spark, sf_dir, "lineitem")
    columns = [F.col("l_quantity"), F.col("l_extendedprice") / 1000, F.col("l_discount") * 100 + 0.0, F.col("l_tax") * 100 + 0.0, F.datediff(F.col("l_shipdate").cast("date"), F.lit("1992-01-01").cast("date"))]
    return column_points(line, F.xxhash64(*[F.col(c) for c in line.columns]), columns, F.col("l_returnflag"))


def order_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders")
    days = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))
    return column_points(orders, F.col("o_orderkey"), [F.col("o_totalprice") / 1000, days, F.substring("o_orderpriority", 1, 1).cast("int")], F.col("o_orderstatus"))


def customer_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recency, number and value of a customer's orders."""
    orders = table(spark, sf_dir, "orders")
    days = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))
    each = orders.groupBy("o_custkey").agg(F.max(days).alias("last"), F.count("*").alias("n"), F.sum(F.floor(F.col("o_totalprice") * 100 + 0.5)).alias("cents"))
    return column_points(each, F.col("o_custkey"), [F.col("last"), F.col("n"), F.call_function("div", F.col("cents"), F.lit(100_000).cast("bigint"))])


def page_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts of tags, links and thousands of characters of a page."""
    pages = table(spark, sf_dir, "pages").where("html IS NOT NULL")
    count = lambda s: F.call_function("div", (F.char_length("html") - F.char_length(F.replace("html", F.lit(s), F.lit("")))).cast("bigint"), F.lit(len(s)).cast("bigint"))
    return column_points(pages, F.col("page_id"), [count("<"), count("<a "), count("<p>"), F.call_function("div", F.char_length("html").cast("bigint"), F.lit(100).cast("bigint"))])


def event_points(events: DataFrame) -> DataFrame:
    """Value, hour and k of an event; the time is cast to a zoned timestamp, as watermarks need."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    k = F.get_json_object("props", "$.k").cast("int")
    return rows.select("event_id", "ts", "user_id", "event_type", quantised(F.array(F.col("value"), F.hour("ts").cast("double"), F.coalesce(k, F.lit(0)).cast("double")), SCALE).alias("q"))
