"""Queries over planted points, step by step, and their SQL: the same integers by joins instead of packed arrays."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import columns as C
from ..functions import numbers as N
from ..functions.matrix import Directions, random_directions
from ..operators import cells, curve, hist, score
from ..operators.project import assign_bins, collected_ranges, exact_ranges, project
from ..sources.points import centres, planted, table
from .pbc import PBC, PBCModel

DIMS, TRIALS, DEPTH = 64, 3, 5
R = N.target_dims(DIMS)
BINS = 1 << DEPTH
HALF = (N.window_of(BINS) - 1) // 2
REACH = N.slope_reach(BINS)
TAU = 50
BANDWIDTH = 1.5


def directions() -> Directions:
    return random_directions(DIMS, R, TRIALS)


class Chain:
    """The steps of a fit over planted points; each is made when asked for."""

    def __init__(self, spark: SparkSession, sf_dir: str) -> None:
        self.points = planted(spark, sf_dir, DIMS)
        self.projected = project(self.points, directions())

    def ranges(self):
        return exact_ranges(self.projected, R)

    def binned(self) -> DataFrame:
        return assign_bins(self.projected, collected_ranges(self.ranges(), TRIALS, R), DEPTH)

    def hist(self) -> DataFrame:
        return hist.histogram(self.binned(), R)

    def packed(self) -> DataFrame:
        return hist.pack(self.hist(), DEPTH)

    def curves(self) -> DataFrame:
        return curve.curves(self.packed(), DEPTH)

    def cuts(self) -> cells.Cuts:
        return cells.collected_cuts(curve.cuts_minima(self.curves()), TRIALS, R)

    def celled(self) -> DataFrame:
        return cells.with_cells(self.binned(), self.cuts())

    def sizes(self) -> DataFrame:
        return cells.cell_sizes(self.celled())

    def dispersions(self) -> DataFrame:
        return score.dispersions(self.packed(), self.sizes(), self.cuts())

    def scores(self) -> DataFrame:
        return score.hch_scores(self.dispersions())


def _curve_rows(c: Chain, *names: str) -> DataFrame:
    rows = c.curves().select("trial", "dim", F.posexplode(F.arrays_zip(*names)).alias("bin", "v"))
    return rows.select("trial", "dim", "bin", *[F.col("v")[n].alias(n) for n in names])


def _cut_rows(cuts: DataFrame) -> DataFrame:
    return cuts.select("trial", "dim", F.explode("cuts").alias("cut"))


def fitted(points: DataFrame) -> PBCModel:
    """The model that the SQL below describes: three trials, all dims kept."""
    return PBC(trials=TRIALS, depth=DEPTH, collapse=False).fit(points)


def pbc_labels(spark, sf) -> DataFrame:
    model = fitted(planted(spark, sf, DIMS))
    return model.label_archive(model.binned).select("point_id", "truth", F.lit(model.trial).alias("trial"), "cell")


def _abc_cuts(spark, sf) -> tuple[DataFrame, cells.Cuts]:
    projected = planted(spark, sf, DIMS).withColumn("p", F.slice("q", 1, 8))
    binned = assign_bins(projected, collected_ranges(exact_ranges(projected, 8), 1, 8), DEPTH)
    return binned, cells.collected_cuts(curve.cuts_threshold(hist.pack(hist.histogram(binned, 8), DEPTH), TAU), 1, 8)


def abc_labels(spark, sf) -> DataFrame:
    binned, cuts = _abc_cuts(spark, sf)
    return cells.label(binned, cuts[0]).select("point_id", "cell")


def _outliers(spark, sf) -> DataFrame:
    return cells.mark_outliers(Chain(spark, sf).sizes(), 2).select("trial", "cell", "n", "outlier")


def _cell_exact(spark, sf) -> DataFrame:
    c = Chain(spark, sf)
    cuts = c.cuts()
    wide = c.binned().select("point_id", "b", F.inline(F.array(*[F.struct(F.lit(t).alias("trial"), cells.cell_code(F.col("b"), x, t * R).alias("cell")) for t, x in enumerate(cuts)])))
    rows = wide.select("trial", "cell", F.posexplode(F.slice("b", F.col("trial") * R + 1, R)).alias("dim", "bin"))
    cut = score.cuts_frame(spark, cuts).select("trial", "dim")
    counts = rows.groupBy("trial", "cell", "dim", F.col("bin").cast("int").alias("bin")).agg(F.count("*").alias("n")).join(F.broadcast(cut), ["trial", "dim"])
    return score.dispersion_by_cell(counts).select("trial", F.col("w").cast("long").alias("w"), F.col("b").cast("long").alias("b"))


def _ch(spark, sf) -> DataFrame:
    c = Chain(spark, sf)
    labels = c.points.select("point_id", F.col("truth").alias("label"))
    return score.ch_classic(c.points, labels)


def _comm(spark, sf) -> DataFrame:
    by_site = hist.histogram(Chain(spark, sf).binned(), R, ("site",))
    return hist.comm_measured(by_site).withColumn("worst", F.lit(R * BINS * TRIALS).cast("long"))


def _grouping(spark, sf) -> DataFrame:
    return hist.grouping_totals(Chain(spark, sf).binned(), R)


def _zoom(spark, sf) -> DataFrame:
    c = Chain(spark, sf)
    wide = assign_bins(c.projected, [[(-(1 << 45), 1 << 45)] * R] * TRIALS, 14)
    return hist.zoom(hist.histogram(wide, R), 14, DEPTH).select("trial", "dim", "lo_bin", "hi_bin", "bin", F.col("n").cast("long").alias("n"))


def _dims(spark, sf) -> DataFrame:
    """(n, r0) found among suppliers: the parts that one ships as its dims, those of them that came back as the useful ones."""
    parts = table(spark, sf, "lineitem").groupBy("l_suppkey", "l_partkey").agg(F.max((F.col("l_returnflag") == "R").cast("int")).alias("back"))
    each = parts.groupBy("l_suppkey").agg(F.count("*").cast("int").alias("n"), F.sum("back").cast("int").alias("r0"))
    return each.where("r0 > 0").select("n", "r0").distinct()


def _target_dims(spark, sf) -> DataFrame:
    return _dims(spark, sf).select("n").distinct().select("n", N.target_dims_column(F.col("n")).alias("r"))


def _hypergeom(spark, sf) -> DataFrame:
    n, r0, r = F.col("n"), F.col("r0"), F.col("r")
    rows = _dims(spark, sf).select("n", "r0", F.explode(F.sequence(F.lit(1), F.least(n, N.target_dims_column(n)))).alias("r"))
    pick = N.choose_column(n, r)
    printed = F.when(r < r0, N.choose_column(r0, r)).otherwise(N.choose_column(n - r0, r - r0)) / pick
    return rows.select("n", "r0", "r", F.round(printed, 6).alias("printed"), F.round(1 - N.choose_column(n - r0, r) / pick, 6).alias("any_useful"))


def _dim_bound(spark, sf) -> DataFrame:
    return _dims(spark, sf).select("n", "r0", F.ceil(F.col("n") / F.col("r0")).cast("int").alias("bound"))


def _overlap(spark, sf) -> DataFrame:
    """(trial, a, b, inseparable): of each two groups the product over dims of the mass that their histograms share.

    The mass shared in a dim is the sum over its bins of the smaller of the two groups' shares; the product is the part of
    points that no dim tells apart.
    """
    rows = Chain(spark, sf).binned().select("truth", F.posexplode("b").alias("k", "bin")).groupBy("truth", "k", "bin").agg(F.count("*").alias("n"))
    total = F.sum("n").over(Window.partitionBy("truth", "k"))
    shares = rows.select("truth", "k", "bin", (F.col("n") / total).alias("share"))
    a, b = (shares.select(F.col("truth").alias(x), "k", "bin", F.col("share").alias(f"s{x}")) for x in "ab")
    dims = shares.select("truth", "k").distinct()
    pairs = dims.select(F.col("truth").alias("a"), "k").join(dims.select(F.col("truth").alias("b"), "k"), "k").where("a < b")
    shared = a.join(b, ["k", "bin"]).where("a < b").groupBy("a", "b", "k").agg(F.sum(F.least("sa", "sb")).alias("p"))
    each = pairs.join(shared, ["a", "b", "k"], "left").withColumn("trial", F.call_function("div", F.col("k"), F.lit(R)).cast("int"))
    log = F.sum(F.log("p"))
    return each.groupBy("trial", "a", "b").agg(F.when(F.count("p") < R, F.lit(0.0)).otherwise(F.round(F.exp(log), 9)).alias("inseparable"))


Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "vec_profile": lambda s, d: table(s, d, "embeddings").select(F.size("embedding").alias("n")).groupBy("n").agg(F.count("*").alias("points")),
    "planted_points": lambda s, d: planted(s, d, DIMS).select("point_id", "site", "truth", F.get("q", F.lit(0)).alias("q0"), F.get("q", F.lit(63)).alias("q63"), F.aggregate("q", F.lit(0).cast("bigint"), lambda a, v: a + v).alias("total")),
    "project_fixed": lambda s, d: Chain(s, d).projected.select("point_id", F.posexplode(F.slice("p", 1, R)).alias("dim", "p")),
    "project_multi_trial": lambda s, d: Chain(s, d).projected.select("point_id", F.posexplode("p").alias("k", "p")),
    "project_arrow": lambda s, d: project(planted(s, d, DIMS), directions(), "arrow").select("point_id", F.posexplode("p").alias("k", "p")),
    "range_exact": lambda s, d: Chain(s, d).ranges(),
    "leaf_bins": lambda s, d: Chain(s, d).binned().select("point_id", F.posexplode("b").alias("k", "bin")).withColumn("bin", F.col("bin").cast("int")),
    "key_hierarchy": lambda s, d: Chain(s, d).binned().select("point_id", F.posexplode(C.key_hierarchy(F.get("b", F.lit(0)).cast("int"), DEPTH)).alias("d", "bin")).select("point_id", (F.col("d") + 1).alias("depth"), "bin"),
    "key_text": lambda s, d: Chain(s, d).binned().select("point_id", C.key_text(F.slice("b", 1, R), 2).alias("key")),
    "hist_leaf": lambda s, d: Chain(s, d).hist(),
    "hist_arrow": lambda s, d: hist.histogram(Chain(s, d).binned(), R, engine="arrow", depth=DEPTH),
    "hist_all_depths": lambda s, d: hist.rollup_depths(Chain(s, d).hist(), DEPTH, [2, 3, 4, 5]),
    "hist_by_site": lambda s, d: hist.histogram(Chain(s, d).binned(), R, ("site",)),
    "hist_merged": lambda s, d: hist.merge_sites(hist.histogram(Chain(s, d).binned(), R, ("site",))),
    "hist_merged_tree": lambda s, d: hist.merge([hist.histogram(Chain(s, d).binned().where(F.col("site") == k), R) for k in range(4)], "tree", 2),
    "hist_merged_ring": lambda s, d: hist.merge([hist.histogram(Chain(s, d).binned().where(F.col("site") == k), R) for k in range(4)], "ring"),
    "hist_grouping_sets": _grouping,
    "hist_densified": lambda s, d: hist.densify(Chain(s, d).hist(), DEPTH),
    "hist_zoomed": _zoom,
    "hist_suppressed": lambda s, d: hist.suppress(Chain(s, d).hist(), 5),
    "ks_collapse": lambda s, d: curve.ks_collapse(Chain(s, d).packed()),
    "smooth_sum": lambda s, d: _curve_rows(Chain(s, d), "s"),
    "local_slope": lambda s, d: _curve_rows(Chain(s, d), "g"),
    "curvature_flags": lambda s, d: _curve_rows(Chain(s, d), "h"),
    "inflections": lambda s, d: curve.inflections(Chain(s, d).curves()).select("trial", "dim", F.explode("bins").alias("bin")),
    "cuts_minima": lambda s, d: _cut_rows(curve.cuts_minima(Chain(s, d).curves())),
    "cuts_inflection": lambda s, d: _cut_rows(curve.cuts_inflection(Chain(s, d).curves())),
    "cuts_threshold": lambda s, d: _cut_rows(curve.cuts_threshold(Chain(s, d).packed(), TAU)),
    "cuts_kde": lambda s, d: _cut_rows(curve.cuts_kde(Chain(s, d).packed(), DEPTH, BANDWIDTH)),
    "cuts_optimal": lambda s, d: _cut_rows(curve.cuts_optimal(Chain(s, d).curves())),
    "intervals": lambda s, d: score.intervals(Chain(s, d).packed(), score.cuts_frame(s, Chain(s, d).cuts())).select("trial", "dim", "u", "lo", "hi", "mass"),
    "interval_modes": lambda s, d: score.intervals(Chain(s, d).packed(), score.cuts_frame(s, Chain(s, d).cuts())).select("trial", "dim", "u", "mode", "w"),
    "median_bins": lambda s, d: score.median_bins(Chain(s, d).packed()),
    "point_cells": lambda s, d: Chain(s, d).celled().select("point_id", "trial", "cell"),
    "cell_sizes": lambda s, d: Chain(s, d).sizes(),
    "cell_labels": lambda s, d: cells.dense_labels(Chain(s, d).sizes()),
    "outlier_cells": _outliers,
    "dispersion_within": lambda s, d: Chain(s, d).dispersions().select("trial", "w"),
    "dispersion_between": lambda s, d: Chain(s, d).dispersions().select("trial", "b"),
    "hch_scores": lambda s, d: Chain(s, d).scores(),
    "best_trial": lambda s, d: score.best_trial(Chain(s, d).scores()).select("trial", "q"),
    "pbc_labels": pbc_labels,
    "abc_labels": abc_labels,
    "dispersion_cell_exact": _cell_exact,
    "ch_classic": _ch,
    "comm_cost": _comm,
    "target_dims_table": _target_dims,
    "hypergeom_table": _hypergeom,
    "dim_bound_table": _dim_bound,
    "overlap_product": _overlap,
}


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pbc_labels(spark, sf_dir).groupBy("cell").agg(F.count("*").alias("n"))


# SQL: each name is a common table expression over those before it.

_UNIT = "CAST(floor(CAST({} AS DOUBLE) * 1000000 + 0.5) AS BIGINT)"


def _list(values) -> str:
    return "[" + ", ".join(map(str, values)) + "]"


def _ctes(points: str | None = None, way: Directions | None = None, collapse: bool = False, rule: str = "minima") -> dict[str, str]:
    """Expressions in order; ``points`` replaces the planted points by another definition of pts (point_id, site, truth, q).

    ``way``: the directions; ``collapse``: only dims that the KS test keeps have cuts; ``rule``: minima or threshold.
    """
    way = way or directions()
    n = way.coef.shape[2]
    centre = ", ".join(f"({g}, {_list(c.tolist())})" for g, c in enumerate(centres(DIMS, 4, 4.0)))
    matrix = ", ".join(f"({t}, {d}, {_list(row.tolist())})" for t, trial in enumerate(way.coef) for d, row in enumerate(trial))
    kernel = curve.gaussian_kernel(BANDWIDTH)
    reach = len(kernel) // 2
    clamp = lambda x: f"greatest(0, least({BINS - 1}, {x}))"
    kept = f" AND (trial, dim) IN (SELECT (trial, dim) FROM ({_kept()}) WHERE keep)" if collapse else ""
    gaps = {
        "gaps": f"gaps AS (SELECT *, 100 * n * {BINS} < {TAU} * sum(n) OVER (PARTITION BY trial, dim) AS gap FROM dense)",
        "gapruns": f"""gapruns AS (SELECT trial, dim, min(bin) AS a, max(bin) AS b FROM (SELECT *, sum(CASE WHEN gap THEN 0 ELSE 1 END) OVER (PARTITION BY trial, dim ORDER BY bin) AS island FROM gaps) WHERE gap
  GROUP BY trial, dim, island HAVING min(bin) > 0 AND max(bin) < {BINS - 1})""",
    }
    cuts = {
        "minima": f"cuts AS (SELECT trial, dim, bin AS cut FROM peaks WHERE bin >= 1 AND g_before < 0 AND g >= 0 AND 10 * left_top > 11 * s AND 10 * right_top > 11 * s{kept})",
        "threshold": f"cuts AS (SELECT trial, dim, CAST((a + b + 1) // 2 AS INTEGER) AS cut FROM gapruns WHERE true{kept})",
    }[rule]
    return {
        "centre": f"centre(g, c) AS (VALUES {centre})",
        "pts": points or f"""pts AS (SELECT vec_id AS point_id, CAST((vec_id // 4) % 4 AS INTEGER) AS site, CAST(vec_id % 4 AS INTEGER) AS truth,
  list_transform(range(1, 65), lambda j: {_UNIT.format('embedding[j]')} + c[j]) AS q FROM embeddings JOIN centre ON g = vec_id % 4)""",
        "matrix": f"matrix(trial, dim, a) AS (VALUES {matrix})",
        "proj": f"proj AS (SELECT point_id, site, truth, trial, dim, CAST(list_sum(list_transform(range(1, {n + 1}), lambda j: q[j] * a[j])) AS BIGINT) AS p FROM pts, matrix)",
        "rng": "rng AS (SELECT trial, dim, min(p) AS lo, max(p) AS hi FROM proj GROUP BY trial, dim)",
        "bins": f"bins AS (SELECT point_id, site, truth, trial, dim, CAST(least(((p - lo) * {BINS}) // (hi - lo + 1), {BINS - 1}) AS INTEGER) AS bin FROM proj JOIN rng USING (trial, dim))",
        "hist": "hist AS (SELECT trial, dim, bin, count(*) AS n FROM bins GROUP BY trial, dim, bin)",
        "dense": f"""dense AS (SELECT k.trial, k.dim, CAST(r.bin AS INTEGER) AS bin, coalesce(n, 0) AS n
  FROM (SELECT DISTINCT trial, dim FROM hist) k CROSS JOIN (SELECT unnest(range(0, {BINS})) AS bin) r LEFT JOIN hist h ON h.trial = k.trial AND h.dim = k.dim AND h.bin = r.bin)""",
        "smooth": f"""smooth AS (SELECT a.trial, a.dim, a.bin, CAST(sum(b.n) AS BIGINT) AS s FROM dense a CROSS JOIN (SELECT unnest(range({-HALF}, {HALF + 1})) AS k) o
  JOIN dense b ON b.trial = a.trial AND b.dim = a.dim AND b.bin = {clamp('a.bin + k')} GROUP BY ALL)""",
        "sloped": f"""sloped AS (SELECT a.trial, a.dim, a.bin, any_value(a.s) AS s, CAST(sum(k * b.s) AS BIGINT) AS g FROM smooth a CROSS JOIN (SELECT unnest(range({-REACH}, {REACH + 1})) AS k) o
  JOIN smooth b ON b.trial = a.trial AND b.dim = a.dim AND b.bin = {clamp('a.bin + k')} GROUP BY a.trial, a.dim, a.bin)""",
        "curved": "curved AS (SELECT *, coalesce(lead(g) OVER w, g) - g AS h, lag(g) OVER w AS g_before FROM sloped WINDOW w AS (PARTITION BY trial, dim ORDER BY bin))",
        "peaks": """peaks AS (SELECT *, max(s) OVER (PARTITION BY trial, dim ORDER BY bin ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS left_top,
  max(s) OVER (PARTITION BY trial, dim ORDER BY bin ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS right_top FROM curved)""",
        **gaps,
        "cuts": cuts,
        "convex": """convex AS (SELECT *, sum(CASE WHEN h > 0 THEN 0 ELSE 1 END) OVER (PARTITION BY trial, dim ORDER BY bin) AS island FROM peaks)""",
        "stretches": """stretches AS (SELECT trial, dim, island, min(bin) AS a, max(bin) AS b, arg_min(bin, s * 1000 + bin) AS low FROM convex WHERE h > 0 GROUP BY trial, dim, island)""",
        "icuts": """icuts AS (SELECT DISTINCT t.trial, t.dim, t.low AS cut FROM stretches t JOIN peaks p ON p.trial = t.trial AND p.dim = t.dim AND p.bin BETWEEN t.a AND t.b + 1 AND p.g_before < 0 AND p.g >= 0
  JOIN peaks m ON m.trial = t.trial AND m.dim = t.dim AND m.bin = t.low WHERE t.low >= 1 AND 10 * m.left_top > 11 * m.s AND 10 * m.right_top > 11 * m.s)""",
        "kernel": "kernel(k, v) AS (VALUES " + ", ".join(f"({k - reach}, {v})" for k, v in enumerate(kernel)) + ")",
        "ksmooth": f"""ksmooth AS (SELECT a.trial, a.dim, a.bin, CAST(sum(v * b.n) AS BIGINT) AS s FROM dense a CROSS JOIN kernel
  JOIN dense b ON b.trial = a.trial AND b.dim = a.dim AND b.bin = {clamp('a.bin + k')} GROUP BY a.trial, a.dim, a.bin)""",
        "kslope": """kslope AS (SELECT *, coalesce(lead(s) OVER w, s) - coalesce(lag(s) OVER w, s) AS g FROM ksmooth WINDOW w AS (PARTITION BY trial, dim ORDER BY bin))""",
        "kpeaks": """kpeaks AS (SELECT *, lag(g) OVER (PARTITION BY trial, dim ORDER BY bin) AS g_before, max(s) OVER (PARTITION BY trial, dim ORDER BY bin ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS left_top,
  max(s) OVER (PARTITION BY trial, dim ORDER BY bin ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS right_top FROM kslope)""",
        "edges": f"""edges AS (SELECT trial, dim, 0 AS lo FROM cuts UNION SELECT trial, dim, cut FROM cuts)""",
        "spans": f"""spans AS (SELECT trial, dim, CAST(row_number() OVER w - 1 AS INTEGER) AS u, CAST(lo AS INTEGER) AS lo, CAST(coalesce(lead(lo) OVER w, {BINS}) - 1 AS INTEGER) AS hi FROM edges WINDOW w AS (PARTITION BY trial, dim ORDER BY lo))""",
        "ivals": """ivals AS (SELECT s.trial, s.dim, s.u, s.lo, s.hi, CAST(sum(n) AS BIGINT) AS mass, arg_max(d.bin, n * 1000 - d.bin) AS mode FROM spans s JOIN dense d ON d.trial = s.trial AND d.dim = s.dim AND d.bin BETWEEN s.lo AND s.hi GROUP BY s.trial, s.dim, s.u, s.lo, s.hi)""",
        "modes": """modes AS (SELECT i.trial, i.dim, i.u, i.mode, i.mass, CAST(sum((d.bin - i.mode) * (d.bin - i.mode) * n) AS BIGINT) AS w FROM ivals i JOIN dense d ON d.trial = i.trial AND d.dim = i.dim AND d.bin BETWEEN i.lo AND i.hi GROUP BY i.trial, i.dim, i.u, i.mode, i.mass)""",
        "medians": """medians AS (SELECT trial, dim, min(bin) AS median FROM (SELECT trial, dim, bin, sum(n) OVER (PARTITION BY trial, dim ORDER BY bin) AS c, sum(n) OVER (PARTITION BY trial, dim) AS t FROM dense) WHERE 2 * c >= t GROUP BY trial, dim)""",
        "radix": """radix AS (SELECT trial, dim, base, CAST(coalesce(exp(sum(ln(base)) OVER (PARTITION BY trial ORDER BY dim ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)), 1) AS BIGINT) AS place FROM (SELECT trial, dim, count(*) + 1 AS base FROM cuts GROUP BY trial, dim))""",
        "us": """us AS (SELECT b.point_id, b.trial, b.dim, b.bin, count(c.cut) AS u FROM bins b LEFT JOIN cuts c ON c.trial = b.trial AND c.dim = b.dim AND c.cut <= b.bin GROUP BY b.point_id, b.trial, b.dim, b.bin)""",
        "pcells": """pcells AS (SELECT point_id, us.trial, CAST(coalesce(sum(u * place), 0) AS BIGINT) AS cell FROM us LEFT JOIN radix r ON r.trial = us.trial AND r.dim = us.dim GROUP BY point_id, us.trial)""",
        "sizes": "sizes AS (SELECT trial, cell, count(*) AS n FROM pcells GROUP BY trial, cell)",
        "occ": "occ AS (SELECT r.trial, r.dim, (s.cell // r.place) % r.base AS u, count(*) AS occ FROM sizes s JOIN radix r ON r.trial = s.trial GROUP BY ALL)",
        "disp": """disp AS (SELECT q.trial, q.q, coalesce(f.n_bins, 0) AS n_bins, coalesce(t.w, 0) AS w, coalesce(t.b, 0) AS b
  FROM (SELECT trial, count(*) AS q FROM sizes GROUP BY trial) q
  LEFT JOIN (SELECT m.trial, CAST(sum(occ * w) AS BIGINT) AS w, CAST(sum(occ * (mode - median) * (mode - median) * mass) AS BIGINT) AS b FROM modes m JOIN occ o ON o.trial = m.trial AND o.dim = m.dim AND o.u = m.u JOIN medians d ON d.trial = m.trial AND d.dim = m.dim GROUP BY m.trial) t ON t.trial = q.trial
  LEFT JOIN (SELECT trial, count(*) AS n_bins FROM hist WHERE (trial, dim) IN (SELECT (trial, dim) FROM radix) GROUP BY trial) f ON f.trial = q.trial)""",
        "scored": """scored AS (SELECT trial, q, n_bins, w, b,
  CASE WHEN q >= 2 AND q < n_bins THEN CAST(b AS DOUBLE) / nullif(w, 0) * (n_bins - q) / (q - 1) END AS plain,
  CASE WHEN q >= 2 AND q < n_bins THEN CAST(b AS DOUBLE) / nullif(w, 0) END AS ratio FROM disp)""",
        "best": "best AS (SELECT trial, q FROM scored ORDER BY round(plain * log2(q - 1), 6) DESC NULLS LAST, round(plain, 6) DESC NULLS LAST, q, trial LIMIT 1)",
        "cellbins": "cellbins AS (SELECT us.trial, cell, us.dim, bin, count(*) AS n FROM us JOIN pcells USING (point_id, trial) JOIN radix r ON r.trial = us.trial AND r.dim = us.dim GROUP BY ALL)",
        "cellmodes": "cellmodes AS (SELECT trial, cell, dim, arg_max(bin, n * 1000 - bin) AS mode FROM cellbins GROUP BY ALL)",
        "apts": "apts AS (SELECT point_id, CAST(j AS INTEGER) - 1 AS dim, q[j] AS p FROM (SELECT point_id, q, unnest(range(1, 9)) AS j FROM pts))",
        "abins": f"abins AS (SELECT point_id, dim, least(((p - lo) * {BINS}) // (hi - lo + 1), {BINS - 1}) AS bin FROM apts JOIN (SELECT dim, min(p) AS lo, max(p) AS hi FROM apts GROUP BY dim) USING (dim))",
        "adense": f"adense AS (SELECT k.dim, k.bin, count(b.point_id) AS n FROM (SELECT d.dim, r.bin FROM (SELECT unnest(range(0, 8)) AS dim) d CROSS JOIN (SELECT unnest(range(0, {BINS})) AS bin) r) k LEFT JOIN abins b ON b.dim = k.dim AND b.bin = k.bin GROUP BY k.dim, k.bin)",
        "acuts": f"""acuts AS (SELECT dim, (min(bin) + max(bin) + 1) // 2 AS cut FROM (SELECT *, sum(CASE WHEN gap THEN 0 ELSE 1 END) OVER (PARTITION BY dim ORDER BY bin) AS island
  FROM (SELECT *, 100 * n * {BINS} < {TAU} * sum(n) OVER (PARTITION BY dim) AS gap FROM adense)) WHERE gap GROUP BY dim, island HAVING min(bin) > 0 AND max(bin) < {BINS - 1})""",
        "aradix": """aradix AS (SELECT dim, CAST(coalesce(exp(sum(ln(base)) OVER (ORDER BY dim ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)), 1) AS BIGINT) AS place FROM (SELECT dim, count(*) + 1 AS base FROM acuts GROUP BY dim))""",
        "wide": f"wide AS (SELECT trial, dim, ((p + (1::BIGINT << 45)) * 16384) // ((1::BIGINT << 46) + 1) AS wbin FROM proj)",
        "wends": "wends AS (SELECT trial, dim, min(wbin) AS lo_bin, max(wbin) AS hi_bin FROM wide GROUP BY trial, dim)",
    }


def _kept() -> str:
    """The test of each dim's histogram against the normal law: (trial, dim, d, crit, keep)."""
    phi = "CASE WHEN x >= 0 THEN (1 + e) / 2 ELSE (1 - e) / 2 END"
    erf = "1 - t * (0.254829592::DOUBLE + t * (-0.284496736::DOUBLE + t * (1.421413741::DOUBLE + t * (-1.453152027::DOUBLE + t * 1.061405429::DOUBLE)))) * exp(-z * z)"
    return f"""SELECT trial, dim, round(d, 6) AS d, round(crit, 6) AS crit, d >= crit OR d = top AS keep FROM (SELECT *, max(d) OVER (PARTITION BY trial) AS top FROM (
  SELECT trial, dim, max(abs(c / m - {phi})) AS d, any_value(greatest(sqrt(-ln(0.025::DOUBLE) / (2 * m)), 0.02)) AS crit FROM (
  SELECT *, {erf} AS e FROM (SELECT *, 1 / (1 + 0.3275911::DOUBLE * z) AS t FROM (SELECT *, abs(x) / sqrt(2) AS z FROM (
  SELECT trial, dim, bin, CAST(m AS DOUBLE) AS m, CAST(sum(n) OVER (PARTITION BY trial, dim ORDER BY bin) AS DOUBLE) AS c, (bin + 0.5::DOUBLE - mu) / greatest(sqrt(sq), 1e-9) AS x FROM dense JOIN (
  SELECT trial, dim, m, mu, sum(n * (bin - mu) * (bin - mu)) / m AS sq FROM dense JOIN (SELECT trial, dim, sum(n) AS m, CAST(sum(n * bin) AS DOUBLE) / sum(n) AS mu FROM dense GROUP BY trial, dim) USING (trial, dim) GROUP BY trial, dim, m, mu) USING (trial, dim)))))
  GROUP BY trial, dim))"""


def sql_with(last: str, final: str, points: str | None = None, way: Directions | None = None, collapse: bool = False, rule: str = "minima") -> str:
    """``final`` after all expressions up to ``last``."""
    parts = _ctes(points, way, collapse, rule)
    names = list(parts)
    return "WITH " + ",\n".join(parts[n] for n in names[: names.index(last) + 1]) + "\n" + final


def _sql() -> dict[str, str]:
    k = f"CAST(trial * {R} + dim AS INTEGER) AS k"
    forms = {
        "printed": "round(plain * log2(q - 1), 6)", "shifted": "round(plain * log2(q), 6)", "plain": "round(plain, 6)", "no_bins": "round(ratio * log2(q), 6)",
    }
    dims = """sold AS (SELECT l_suppkey, l_partkey, max(CAST(l_returnflag = 'R' AS INTEGER)) AS back FROM lineitem GROUP BY l_suppkey, l_partkey),
dims AS (SELECT DISTINCT n, r0 FROM (SELECT CAST(count(*) AS INTEGER) AS n, CAST(sum(back) AS INTEGER) AS r0 FROM sold GROUP BY l_suppkey) WHERE r0 > 0)"""
    choose = lambda n, kk: f"(CASE WHEN {kk} < 0 THEN 0.0 WHEN {kk} = 0 THEN 1.0 ELSE list_product(list_transform(range(1, {kk} + 1), lambda i: CAST({n} - {kk} + i AS DOUBLE) / i)) END)"
    return {
        "vec_profile": "SELECT CAST(len(embedding) AS INTEGER) AS n, count(*) AS points FROM embeddings GROUP BY 1",
        "planted_points": sql_with("pts", "SELECT point_id, site, truth, q[1] AS q0, q[64] AS q63, CAST(list_sum(q) AS BIGINT) AS total FROM pts"),
        "project_fixed": sql_with("proj", "SELECT point_id, dim, p FROM proj WHERE trial = 0"),
        "project_multi_trial": sql_with("proj", f"SELECT point_id, {k}, p FROM proj"),
        "project_arrow": sql_with("proj", f"SELECT point_id, {k}, p FROM proj"),
        "range_exact": sql_with("rng", "SELECT trial, dim, lo, hi FROM rng"),
        "leaf_bins": sql_with("bins", f"SELECT point_id, {k}, bin FROM bins"),
        "key_hierarchy": sql_with("bins", f"SELECT point_id, CAST(d AS INTEGER) AS depth, CAST(bin >> ({DEPTH} - d) AS INTEGER) AS bin FROM bins CROSS JOIN (SELECT unnest(range(1, {DEPTH + 1})) AS d) WHERE trial = 0 AND dim = 0"),
        "key_text": sql_with("bins", "SELECT point_id, string_agg(lpad(CAST(bin AS VARCHAR), 2, '0'), '' ORDER BY dim) AS key FROM bins WHERE trial = 0 GROUP BY point_id"),
        "hist_leaf": sql_with("hist", "SELECT * FROM hist"),
        "hist_arrow": sql_with("hist", "SELECT * FROM hist"),
        "hist_all_depths": sql_with("hist", f"SELECT trial, dim, CAST(d AS INTEGER) AS depth, CAST(bin >> ({DEPTH} - d) AS INTEGER) AS bin, CAST(sum(n) AS BIGINT) AS n FROM hist CROSS JOIN (SELECT unnest([2, 3, 4, 5]) AS d) GROUP BY ALL"),
        "hist_by_site": sql_with("bins", "SELECT site, trial, dim, bin, count(*) AS n FROM bins GROUP BY ALL"),
        "hist_merged": sql_with("hist", "SELECT * FROM hist"),
        "hist_merged_tree": sql_with("hist", "SELECT * FROM hist"),
        "hist_merged_ring": sql_with("hist", "SELECT * FROM hist"),
        "hist_grouping_sets": sql_with("bins", "SELECT site, trial, dim, bin, count(*) AS n FROM bins GROUP BY GROUPING SETS ((site, trial, dim, bin), (trial, dim, bin), (site, trial, dim))"),
        "hist_densified": sql_with("dense", "SELECT * FROM dense"),
        "hist_zoomed": sql_with("wends", f"SELECT trial, dim, CAST(lo_bin AS INTEGER) AS lo_bin, CAST(hi_bin AS INTEGER) AS hi_bin, CAST(((wbin - lo_bin) * {BINS}) // (hi_bin - lo_bin + 1) AS INTEGER) AS bin, count(*) AS n FROM wide JOIN wends USING (trial, dim) GROUP BY ALL"),
        "hist_suppressed": sql_with("hist", "SELECT * FROM hist WHERE n >= 5"),
        "ks_collapse": sql_with("dense", _kept()),
        "smooth_sum": sql_with("smooth", "SELECT * FROM smooth"),
        "local_slope": sql_with("sloped", "SELECT trial, dim, bin, g FROM sloped"),
        "curvature_flags": sql_with("curved", "SELECT trial, dim, bin, h FROM curved"),
        "inflections": sql_with("curved", "SELECT trial, dim, bin FROM (SELECT *, lag(h) OVER (PARTITION BY trial, dim ORDER BY bin) AS before FROM curved) WHERE before IS NOT NULL AND sign(before) <> sign(h)"),
        "cuts_minima": sql_with("cuts", "SELECT trial, dim, cut FROM cuts"),
        "cuts_inflection": sql_with("icuts", "SELECT trial, dim, cut FROM icuts"),
        "cuts_threshold": sql_with("gapruns", "SELECT trial, dim, CAST((a + b + 1) // 2 AS INTEGER) AS cut FROM gapruns"),
        "cuts_kde": sql_with("kpeaks", "SELECT trial, dim, bin AS cut FROM kpeaks WHERE bin >= 1 AND g_before < 0 AND g >= 0 AND 10 * left_top > 11 * s AND 10 * right_top > 11 * s"),
        "intervals": sql_with("ivals", "SELECT trial, dim, u, lo, hi, mass FROM ivals"),
        "interval_modes": sql_with("modes", "SELECT trial, dim, u, mode, w FROM modes"),
        "median_bins": sql_with("medians", "SELECT * FROM medians"),
        "point_cells": sql_with("pcells", "SELECT * FROM pcells"),
        "cell_sizes": sql_with("sizes", "SELECT * FROM sizes"),
        "cell_labels": sql_with("sizes", "SELECT trial, cell, n, CAST(row_number() OVER (PARTITION BY trial ORDER BY n DESC, cell) AS INTEGER) AS label FROM sizes"),
        "outlier_cells": sql_with("sizes", "SELECT trial, cell, n, 100 * n < 2 * sum(n) OVER (PARTITION BY trial) AS outlier FROM sizes"),
        "dispersion_within": sql_with("disp", "SELECT trial, w FROM disp"),
        "dispersion_between": sql_with("disp", "SELECT trial, b FROM disp"),
        "hch_scores": sql_with("scored", "SELECT trial, q, n_bins, w, b, " + ", ".join(f"{v} AS {n}" for n, v in forms.items()) + " FROM scored"),
        "best_trial": sql_with("best", "SELECT trial, q FROM best"),
        "pbc_labels": sql_with("best", "SELECT p.point_id, t.truth, p.trial, p.cell FROM pcells p JOIN best b ON b.trial = p.trial JOIN pts t ON t.point_id = p.point_id"),
        "abc_labels": sql_with("aradix", "SELECT b.point_id, CAST(coalesce(sum(u * place), 0) AS BIGINT) AS cell FROM (SELECT b.point_id, b.dim, count(c.cut) AS u FROM abins b LEFT JOIN acuts c ON c.dim = b.dim AND c.cut <= b.bin GROUP BY b.point_id, b.dim) b LEFT JOIN aradix r ON r.dim = b.dim GROUP BY b.point_id"),
        "dispersion_cell_exact": sql_with("cellmodes", "SELECT c.trial, CAST(sum((bin - mode) * (bin - mode) * n) AS BIGINT) AS w, CAST(sum((mode - median) * (mode - median) * n) AS BIGINT) AS b FROM cellbins c JOIN cellmodes m ON m.trial = c.trial AND m.cell = c.cell AND m.dim = c.dim JOIN medians d ON d.trial = c.trial AND d.dim = c.dim GROUP BY c.trial"),
        "ch_classic": sql_with("pts", """, v AS (SELECT truth, unnest(range(1, 65)) AS j, unnest(q) / 1e6 AS x FROM pts), c AS (SELECT truth, j, count(*) AS n, avg(x) AS a FROM v GROUP BY truth, j), o AS (SELECT j, avg(x) AS a FROM v GROUP BY j)
SELECT 4::BIGINT AS k, (SELECT count(*) FROM pts) AS n, round(((SELECT sum(c.n * (c.a - o.a) * (c.a - o.a)) FROM c JOIN o USING (j)) / 3) / ((SELECT sum((x - a) * (x - a)) FROM v JOIN c USING (truth, j)) / ((SELECT count(*) FROM pts) - 4)), 4) AS ch""".lstrip()).replace("\n, v AS", ",\nv AS"),
        "comm_cost": sql_with("bins", f"SELECT site, count(*) AS cells, CAST(sum(n) AS BIGINT) AS points_times_dims, {R * BINS * TRIALS}::BIGINT AS worst FROM (SELECT site, trial, dim, bin, count(*) AS n FROM bins GROUP BY ALL) GROUP BY site"),
        "target_dims_table": f"WITH {dims}\nSELECT DISTINCT n, greatest(2, CAST(ceil(1.5 * ln(n)) AS INTEGER)) AS r FROM dims",
        "hypergeom_table": f"""WITH {dims},
picks AS (SELECT n, r0, CAST(unnest(range(1, least(n, greatest(2, CAST(ceil(1.5 * ln(n)) AS INTEGER))) + 1)) AS INTEGER) AS r FROM dims)
SELECT n, r0, r, round((CASE WHEN r < r0 THEN {choose('r0', 'r')} ELSE {choose('(n - r0)', '(r - r0)')} END) / {choose('n', 'r')}, 6) AS printed, round(1 - {choose('(n - r0)', 'r')} / {choose('n', 'r')}, 6) AS any_useful FROM picks""",
        "dim_bound_table": f"WITH {dims}\nSELECT n, r0, CAST(ceil(n / r0) AS INTEGER) AS bound FROM dims",
        "overlap_product": sql_with("bins", f""", gs AS (SELECT truth, trial, dim, bin, n / CAST(sum(n) OVER (PARTITION BY truth, trial, dim) AS DOUBLE) AS share FROM (SELECT truth, trial, dim, bin, count(*) AS n FROM bins GROUP BY ALL)),
gp AS (SELECT x.truth AS a, y.truth AS b, x.trial, x.dim, sum(least(x.share, y.share)) AS p FROM gs x JOIN gs y ON x.trial = y.trial AND x.dim = y.dim AND x.bin = y.bin AND x.truth < y.truth GROUP BY ALL),
gd AS (SELECT t.trial, x.truth AS a, y.truth AS b FROM (SELECT DISTINCT trial FROM bins) t, (SELECT DISTINCT truth FROM bins) x, (SELECT DISTINCT truth FROM bins) y WHERE x.truth < y.truth)
SELECT gd.trial, gd.a, gd.b, CASE WHEN count(p) < {R} THEN 0.0 ELSE round(exp(sum(ln(p))), 9) END AS inseparable FROM gd LEFT JOIN gp ON gp.trial = gd.trial AND gp.a = gd.a AND gp.b = gd.b GROUP BY gd.trial, gd.a, gd.b""").replace("\n, gs", ",\ngs", 1),
    }


def sql() -> dict[str, str]:
    return _sql()


