"""Rivals on the same points as the fits, growth in sites, cells of the unlabelled tables, one long trajectory, typed streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import columns as C
from ..functions import table_functions
from ..functions.matrix import Directions, int_array, random_directions
from ..operators import baselines as B
from ..operators import metrics
from ..operators import trajectory as T
from ..session import cut_lineage, shared_folder
from ..sources import points as P
from ..streaming import histograms as S
from . import core
from .compare import _RUNS, _fit_rows, _units
from .pbc import PBC, abc
from .workloads import Workload, _letters_sql, _mixture

# rivals


def _rivals(points: DataFrame, k: int, methods: tuple[str, ...], options: PBC = PBC(depth=5), stored: bool = False) -> DataFrame:
    """(method, clusters, tp, predicted, actual, precision, recall, f1) of each method over the same points, stored once."""
    pts = points if stored else cut_lineage(points)
    ways: dict[str, Callable[[], DataFrame]] = {
        "projected bins": lambda: _fit_rows(pts, options),
        "seeded k-means": lambda: _pair_rows(B.kmeans_pp(pts, k)),
        "parallel k-means": lambda: _pair_rows(B.kmeans_parallel(pts, k)),
    }
    out = None
    for m in methods:
        rows = ways[m]().select(F.lit(m).alias("method"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


def _pair_rows(clustered: DataFrame) -> DataFrame:
    return metrics.pair_prf(metrics.contingency(clustered.select("truth", F.col("cluster").alias("label"))))


K_MEANS = ("seeded k-means", "parallel k-means")
#: Sites of the growth in processes; each holds the same number of points.
SITES = (1, 2, 4, 8, 16)


def _growth(spark: SparkSession, sf: str, n: int = 1280) -> DataFrame:
    """(sites, method, clusters, ...): fits over the points of 1 to 16 sites at ``n`` dims; density clustering at one site alone.

    Two points of a group of the mixture are nearer than half the gap of two centres, which is the radius of the density clustering.
    """
    pts = cut_lineage(P.planted(spark, sf, n, sites=SITES[-1]))
    out = None
    for k in SITES:
        own = pts.where(F.col("site") < k)
        rows = _rivals(own, 4, ("projected bins", "parallel k-means"), stored=True)
        if k == 1:
            eps = int(1000 * 4.0 * (n / 64) ** 0.5 * 2**0.5 / 2)
            found = own.join(B.dbscan(own, eps, 4), "point_id").where("cluster IS NOT NULL")
            rows = rows.unionByName(_pair_rows(found).select(F.lit("density").alias("method"), "*"))
        rows = rows.select(F.lit(k).alias("sites"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


# cells of tables without classes


def _pts_sql(select: str) -> str:
    """pts from a select of q alone; ids are made, as only their being different matters."""
    return f"pts AS MATERIALIZED (SELECT row_number() OVER () AS point_id, 0 AS site, NULL::INTEGER AS truth, q FROM ({select}))"


_DAYS = "date_diff('day', DATE '1992-01-01', CAST({} AS DATE))"
_TAGS = "(length(html) - length(replace(html, '{0}', ''))) // length('{0}')"
TABLE_FITS: dict[str, Workload] = {
    "w8_lineitem_cells": Workload(P.lineitem_points, 5, PBC(trials=2, depth=5), _pts_sql(f"SELECT {_units('l_quantity', 'l_extendedprice / 1000', 'l_discount * 100 + 0.0', 'l_tax * 100 + 0.0', _DAYS.format('l_shipdate'))} AS q FROM lineitem")),
    "w8_orders_cells": Workload(P.order_points, 3, PBC(trials=2, depth=5), _pts_sql(f"SELECT {_units('o_totalprice / 1000', _DAYS.format('o_orderdate'), 'CAST(substring(o_orderpriority, 1, 1) AS INTEGER)')} AS q FROM orders")),
    "w8_customer_cells": Workload(P.customer_points, 3, PBC(trials=2, depth=5), _pts_sql(
        f"SELECT {_units('last', 'n', 'cents // 100000')} AS q FROM (SELECT max({_DAYS.format('o_orderdate')}) AS last, count(*) AS n, CAST(sum(floor(o_totalprice * 100 + 0.5)) AS BIGINT) AS cents FROM orders GROUP BY o_custkey)")),
    "w8_page_cells": Workload(P.page_points, 4, PBC(trials=2, depth=5), _pts_sql(f"SELECT {_units(_TAGS.format('<'), _TAGS.format('<a '), _TAGS.format('<p>'), 'length(html) // 100')} AS q FROM pages WHERE html IS NOT NULL")),
}


def _cells(w: Workload, spark: SparkSession, sf: str) -> DataFrame:
    """(cell, n) of the winning trial."""
    model = w.options.fit(w.points(spark, sf))
    return model.sizes.where(F.col("trial") == model.trial).select("cell", "n")


# one long trajectory

WIDTH, PHASES = 16, 6
#: A frame's coordinate is an event's value over this, which spreads like a coordinate of the mixtures' noise.
SPREAD = 400


def long_trajectory(spark: SparkSession, sf: str) -> DataFrame:
    """All events in order as one trajectory with six planted phases, as points (point_id the frame, truth the phase).

    A frame is the value of its event and of the 15 before it, round to the last again, moved by the phase's centre. Event ids
    number the frames from 0; an event without a value counts as 0.
    """
    rows = P.table(spark, sf, "events").select(F.col("event_id").alias("id"), F.floor(F.coalesce("value", F.lit(0.0)) / SPREAD * P.SCALE + 0.5).alias("v"))
    m = rows.count()
    spread = rows.select(F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(WIDTH - 1)), lambda k: F.pmod(F.col("id") + k, F.lit(m)))).alias("k", "id"), "v")
    q = F.transform(F.array_sort(F.collect_list(F.struct("k", "v"))), lambda x: x["v"])
    phase = F.call_function("div", F.col("id") * PHASES, F.lit(max(m, 1)).cast("bigint")).cast("int")
    moved = F.element_at(F.array(*[P.long_array(c) for c in P.centres(WIDTH, PHASES, 4.0)]), F.col("truth") + 1)
    pts = spread.groupBy("id").agg(q.alias("q")).select("id", phase.alias("truth"), "q")
    return pts.select(F.col("id").alias("point_id"), F.lit(0).alias("site"), "truth", F.zip_with("q", moved, lambda a, b: a + b).alias("q"))


def _long_sql() -> str:
    centre = ", ".join(f"({g}, {core._list(c.tolist())})" for g, c in enumerate(P.centres(WIDTH, PHASES, 4.0)))
    return f"""mixed(g, c) AS (VALUES {centre}),
base AS (SELECT event_id AS id, CAST(floor(coalesce(value, 0.0) / {SPREAD} * {P.SCALE} + 0.5) AS BIGINT) AS v, (SELECT count(*) FROM events) AS m FROM events),
lagged AS (SELECT (id + k) % m AS id, any_value(m) AS m, list(v ORDER BY k) AS q FROM base CROSS JOIN (SELECT unnest(range({WIDTH})) AS k) GROUP BY 1),
pts AS (SELECT id AS point_id, 0 AS site, g AS truth, list_transform(range(1, {WIDTH + 1}), lambda j: q[j] + c[j]) AS q FROM (SELECT *, CAST(id * {PHASES} // m AS INTEGER) AS p FROM lagged) JOIN mixed ON g = p)"""


LONG = Workload(long_trajectory, WIDTH, PBC(trials=4, depth=5), _long_sql())


def long_labels(spark: SparkSession, sf: str) -> DataFrame:
    """(traj_id, frame, label): the cell of each frame of the long trajectory in the model fitted over all of them."""
    model = LONG.options.fit(LONG.points(spark, sf))
    return model.label_archive(model.binned).select(F.col("site").alias("traj_id"), F.col("point_id").alias("frame"), F.col("cell").alias("label"))


# streams

#: The kinds of events that a stream of them declares; other kinds have no coordinate of their own.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
TYPED_WAY, TYPED_RANGE = random_directions(3 + len(EVENT_TYPES), 2, 1), 10**15


def typed_points(events: DataFrame) -> DataFrame:
    """Value, hour, k and one coordinate for each kind of event."""
    rows = P.event_points(events)
    kinds = F.array(*[F.when(F.col("event_type") == t, F.lit(P.SCALE)).otherwise(F.lit(0)).cast("bigint") for t in EVENT_TYPES])
    return rows.withColumn("q", F.concat("q", kinds))


def _event_stream(spark: SparkSession, sf: str) -> DataFrame:
    return spark.readStream.schema(spark.read.parquet(f"{sf}/events.parquet").schema).parquet(f"{sf}/events.parque[t]")


def _typed_stream(spark: SparkSession, sf: str) -> DataFrame:
    """Counts of the typed stream's bins after all events have come."""
    folder = shared_folder(spark, "typed_stream")
    stream = S.HistogramStream(spark, folder, TYPED_WAY, [[(-TYPED_RANGE, TYPED_RANGE)] * 2], 6)
    stream.start(typed_points(_event_stream(spark, sf)).select(F.col("event_id").alias("point_id"), "q"), f"{folder}/checkpoint").awaitTermination()
    return stream.hist()


def _typed_sql() -> str:
    kinds = ", ".join(f"CASE WHEN event_type = '{t}' THEN {P.SCALE}::BIGINT ELSE 0::BIGINT END" for t in EVENT_TYPES)
    dots = ", ".join(" + ".join(f"q[{j + 1}] * {c}" for j, c in enumerate(d)) for d in TYPED_WAY.coef[0].tolist())
    k = "coalesce(CAST(json_extract(props, '$.k') AS INTEGER), 0)"
    return f"""WITH ev AS (SELECT [{core._UNIT.format('value')}, {core._UNIT.format('hour(ts)')}, {core._UNIT.format(k)}, {kinds}] AS q FROM events),
p AS (SELECT unnest([{dots}]) AS v, unnest([0, 1]) AS dim FROM ev)
SELECT 0::INTEGER AS trial, CAST(dim AS INTEGER) AS dim, CAST(least(((greatest(least(v, {TYPED_RANGE}), -{TYPED_RANGE}) + {TYPED_RANGE}) * 64) // {2 * TYPED_RANGE + 1}, 63) AS INTEGER) AS bin, count(*) AS n FROM p GROUP BY ALL"""


def _stream_once(spark: SparkSession, sf: str) -> DataFrame:
    """(event_type, n): a stream in which every event comes twice, each counted once; ids are kept as long as the watermark allows."""
    folder = shared_folder(spark, "stream_once")
    rows = P.event_points(_event_stream(spark, sf)).unionByName(P.event_points(_event_stream(spark, sf)))
    once = rows.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")
    once.writeStream.format("parquet").option("path", f"{folder}/rows").option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("event_id long, event_type string").parquet(f"{folder}/rows").groupBy("event_type").agg(F.count("*").alias("n"))


# SQL users


def _sql_cells(spark: SparkSession, sf: str) -> DataFrame:
    """Cells of the first trial by the SQL function ``pbc_cell``."""
    chain = core.Chain(spark, sf)
    table_functions.register(spark)
    cuts = F.array(*[int_array(c) for c in chain.cuts()[0]])
    chain.binned().select("point_id", F.slice("b", 1, core.R).cast("array<int>").alias("b"), cuts.alias("cuts")).createOrReplaceTempView("binned_points")
    return spark.sql("SELECT point_id, pbc_cell(b, cuts) AS cell FROM binned_points")


def _hinted(spark: SparkSession, sf: str) -> DataFrame:
    """(how, rows, cents): one equal join by sorting, by hashing and by broadcast (of nations, at most a few hundred rows)."""
    orders = P.table(spark, sf, "orders").select("o_custkey", F.floor(F.col("o_totalprice") * 100 + 0.5).alias("cents"))
    customers = P.table(spark, sf, "customer").select("c_custkey", "c_nationkey")
    nations = P.table(spark, sf, "nation").select("n_nationkey")
    out = None
    for how in ("merge", "shuffle_hash"):
        joined = orders.join(customers.hint(how), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))
        rows = joined.agg(F.count("*").alias("rows"), F.sum("cents").alias("cents")).select(F.lit(how).alias("how"), "rows", "cents")
        out = rows if out is None else out.unionByName(rows)
    return out


def _lateral_bins(spark: SparkSession, sf: str) -> DataFrame:
    """The fullest bin of each (trial, dim), by the DataFrame form of a lateral join."""
    h = cut_lineage(core.Chain(spark, sf).hist())
    # names of its own on the outer side: references by shared names bind to the inner one
    dims = h.select(F.col("trial").alias("of_trial"), F.col("dim").alias("of_dim")).distinct()
    own = (F.col("trial") == F.col("of_trial").outer()) & (F.col("dim") == F.col("of_dim").outer())
    top = h.where(own).orderBy(F.col("n").desc(), "bin").limit(1).select("bin", "n")
    return dims.lateralJoin(top).select(F.col("of_trial").alias("trial"), F.col("of_dim").alias("dim"), "bin", "n")


FITS: dict[str, Workload] = {
    "w7_abc": Workload(P.document_points, 36, abc(depth=5), _letters_sql()),
    "w6_long_trajectory": LONG,
}

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    **{name: w.prf for name, w in FITS.items()},
    **{name: (lambda s, d, w=w: _cells(w, s, d)) for name, w in TABLE_FITS.items()},
    # its cells' codes are hashes, which SQL has not
    "w1_abc_80": _mixture(80, abc(depth=5)).prf,
    "w1_kmeans_80": lambda s, d: _rivals(P.planted(s, d, 80, sites=16), 4, K_MEANS),
    "w1_kmeans_320": lambda s, d: _rivals(P.planted(s, d, 320, sites=16), 4, K_MEANS),
    "w7_kmeans": lambda s, d: _rivals(P.document_points(s, d), 4, K_MEANS),
    "w2_growth": _growth,
    "w6_long_runs": lambda s, d: T.fingerprint_runs(long_labels(s, d)).select("traj_id", "first_frame", "last_frame", "label"),
    "stream_typed": _typed_stream,
    "stream_once": _stream_once,
    "sql_pbc_cell": _sql_cells,
    "hinted_joins": _hinted,
    "lateral_join_bins": _lateral_bins,
}


def sql() -> dict[str, str]:
    labels = "longl AS (SELECT 0 AS traj_id, p.point_id AS frame, p.cell AS label FROM pcells p JOIN best b ON b.trial = p.trial)"
    totals = "SELECT count(*) AS rows, CAST(sum(CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT)) AS BIGINT) AS cents FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"
    return {
        **{name: w.prf_sql() for name, w in FITS.items()},
        **{name: w.steps("best", "SELECT s.cell, s.n FROM sizes s JOIN best b ON b.trial = s.trial") for name, w in TABLE_FITS.items()},
        "w6_long_runs": LONG.steps("best", f",\n{labels},\n{_RUNS.format(src='longl')}\nSELECT traj_id, first_frame, last_frame, label FROM runs").replace("\n,\nlongl", ",\nlongl", 1),
        "stream_typed": _typed_sql(),
        "stream_once": "SELECT event_type, count(*) AS n FROM events GROUP BY event_type",
        "sql_pbc_cell": core.sql_with("pcells", "SELECT point_id, cell FROM pcells WHERE trial = 0"),
        "hinted_joins": f"WITH t AS ({totals}) SELECT how, rows, cents FROM t CROSS JOIN (VALUES ('merge'), ('shuffle_hash')) h(how)",
        "lateral_join_bins": core.sql_with("hist", "SELECT trial, dim, bin, n FROM (SELECT *, row_number() OVER (PARTITION BY trial, dim ORDER BY n DESC, bin) AS k FROM hist) WHERE k = 1"),
    }
