"""Workloads of the comparison as whole fits, each with SQL that makes the same cells from the same points by joins."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import columns as C
from ..functions import numbers as N
from ..operators import hist, metrics
from ..operators import trajectory as T
from ..operators.cells import label as label_cells
from ..operators.cells import with_cells
from ..operators.project import assign_bins, collected_ranges, exact_ranges, project
from ..session import cut_lineage
from ..sources import points as P
from . import core
from .compare import _fit_rows, _frames_sql, _prf, frame_points, frames
from .pbc import PBC, abc


def planted_sql(n: int, groups: int = 4, strength: float = 4.0) -> str:
    """pts of the planted mixture with ``n`` dims: the embedding of an id and of those after it, plus the group's centre."""
    parts = -(-n // 64)
    centre = ", ".join(f"({g}, {core._list(c.tolist())})" for g, c in enumerate(P.centres(n, groups, strength)))
    joins = " ".join(f"JOIN base b{k} ON b{k}.id = (b0.id + {k}) % b0.m" for k in range(1, parts))
    whole = "flatten([" + ", ".join(f"b{k}.q" for k in range(parts)) + "])"
    return f"""mixed(g, c) AS (VALUES {centre}),
base AS (SELECT vec_id AS id, list_transform(embedding, lambda e: {core._UNIT.format('e')}) AS q, (SELECT count(*) FROM embeddings) AS m FROM embeddings),
pts AS (SELECT id AS point_id, 0 AS site, CAST(id % {groups} AS INTEGER) AS truth, list_transform(range(1, {n + 1}), lambda j: q[j] + c[j]) AS q FROM (SELECT b0.id, {whole} AS q FROM base b0 {joins}) JOIN mixed ON g = id % {groups})"""


GRID_SQL = f"""pts AS (SELECT vec_id AS point_id, 0 AS site, CAST(vec_id % 6 AS INTEGER) AS truth,
  [{core._UNIT.format('embedding[1]')} + (vec_id % 6 % 3) * 2000000, {core._UNIT.format('embedding[2]')} + (vec_id % 6 // 3) * 2000000] AS q FROM embeddings)"""
LONG_SQL = f"""pts AS (SELECT vec_id AS point_id, 0 AS site, CAST(vec_id % 2 AS INTEGER) AS truth, [12 * a + b + (vec_id % 2) * 900000, 12 * a - b - (vec_id % 2) * 900000] AS q
  FROM (SELECT vec_id, {core._UNIT.format('embedding[1]')} AS a, {core._UNIT.format('embedding[2]')} AS b FROM embeddings))"""
CONTROL_SQL = f"pts AS (SELECT vec_id AS point_id, 0 AS site, label AS truth, list_transform(embedding, lambda e: {core._UNIT.format('e')}) AS q FROM embeddings)"


def _letters_sql() -> str:
    shares = ", ".join(f"((length(l) - length(replace(l, '{c}', ''))) * 1000000) // greatest(length(l), 1)" for c in P.LETTERS)
    return f"pts AS (SELECT doc_id AS point_id, source AS site, lang AS truth, [{shares}] AS q FROM (SELECT *, lower(coalesce(text, '')) AS l FROM documents))"


def _control(spark, sf) -> DataFrame:
    return P.table(spark, sf, "embeddings").select(F.col("vec_id").alias("point_id"), F.lit(0).alias("site"), F.col("label").alias("truth"), C.quantised(F.col("embedding")).alias("q"))


def _code_points(spark, sf, how: str = "ordinal") -> DataFrame:
    every = frames(spark, sf)
    return frame_points(every.withColumn("q", T.encode_frames(F.col("codes"), how)))


def _frame_pts(q: str) -> str:
    return _frames_sql() + f",\npts AS (SELECT frame * 4 + traj_id AS point_id, traj_id AS site, phase AS truth, {q} AS q FROM frames)"


@dataclass(frozen=True)
class Workload:
    """Points, their number of dims, the settings of the fit, and the SQL of the points."""

    points: Callable[[SparkSession, str], DataFrame]
    n: int
    options: PBC
    sql: str

    def prf(self, spark: SparkSession, sf: str) -> DataFrame:
        return _fit_rows(self.points(spark, sf), self.options)

    def steps(self, last: str, final: str) -> str:
        rule = "threshold" if self.options.cut_rule == "threshold" else "minima"
        return core.sql_with(last, final, self.sql, self.options.directions(self.n), self.options.collapse, rule)

    def prf_sql(self) -> str:
        best = "br AS (SELECT t.point_id, t.truth, p.cell AS label FROM pcells p JOIN best b ON b.trial = p.trial JOIN pts t ON t.point_id = p.point_id)"
        return self.steps("best", f",\n{best},\n" + _prf("SELECT truth, label FROM br")).replace("\n,\nbr", ",\nbr", 1)


def _mixture(n: int, options: PBC, strength: float = 4.0) -> Workload:
    return Workload(lambda s, d: P.planted(s, d, n, strength=strength, sites=16), n, options, planted_sql(n, strength=strength))


WORKLOADS: dict[str, Workload] = {
    "w1_pbc_20": _mixture(20, PBC(depth=5)),
    "w1_pbc_80": _mixture(80, PBC(depth=5)),
    "w1_pbc_320": _mixture(320, PBC(depth=5)),
    "w1_pbc_20_hard": _mixture(20, PBC(depth=5), 2.0),
    "w1_pbc_80_hard": _mixture(80, PBC(depth=5), 2.0),
    "w1_abc_20": _mixture(20, abc(depth=5)),
    "w3_rotations": Workload(P.elongated_2d, 2, PBC(dims=2, trials=5, depth=5, collapse=False), LONG_SQL),
    "w4_grid": Workload(P.grid_2d, 2, PBC(kind="identity", depth=5), GRID_SQL),
    "w5_code_frames": Workload(_code_points, 21, PBC(trials=2, depth=5), _frame_pts("list_transform(codes, lambda x: CAST(x AS BIGINT) * 1000000)")),
    "w5_one_hot_frames": Workload(lambda s, d: _code_points(s, d, "one-hot"), 147, PBC(trials=2, depth=5), _frame_pts("flatten(list_transform(codes, lambda x: list_transform(range(0, 7), lambda k: CASE WHEN k = x THEN 1000000::BIGINT ELSE 0::BIGINT END)))")),
    "w6_phases": Workload(lambda s, d: frame_points(frames(s, d)), 64, PBC(trials=4, depth=5), _frame_pts("q")),
    "doc_lang_prf": Workload(P.document_points, 36, PBC(trials=4, depth=5, dims=6), _letters_sql()),
    "w11_one_trial": _mixture(64, PBC(trials=1, depth=5)),
    "w11_no_collapse": _mixture(64, PBC(trials=4, depth=5, collapse=False)),
    "w11_threshold": _mixture(64, PBC(trials=4, depth=5, cut_rule="threshold")),
    "w13_control": Workload(_control, 64, PBC(trials=2, depth=5), CONTROL_SQL),
}


def _federated(spark, sf) -> DataFrame:
    """Fit from merged site histograms alone, then label: sites are the documents' sources."""
    pts = cut_lineage(P.document_points(spark, sf))
    options = FEDERATED
    d = options.directions(len(P.LETTERS))
    projected = project(pts, d)
    ranges = collected_ranges(exact_ranges(projected, d.dims), d.trials, d.dims)
    binned = cut_lineage(assign_bins(projected, ranges, 5))
    merged = hist.merge_sites(hist.histogram(binned, d.dims, ("site",)))
    model = options.fit_from_histograms(merged, d, ranges, 5)
    return label_cells(binned, model.cuts[0]).groupBy("cell").agg(F.count("*").alias("n"))


FEDERATED = PBC(trials=2, depth=5)


def _gallery(spark, sf) -> DataFrame:
    """(trial, cells, part): for each rotation its cells and the part of points in the majority class of their cell."""
    w = WORKLOADS["w3_rotations"]
    model = w.options.fit(w.points(spark, sf))
    counts = with_cells(model.binned, model.cuts).groupBy("trial", "cell", "truth").agg(F.count("*").alias("n"))
    cells = counts.groupBy("trial", "cell").agg(F.max("n").alias("top"), F.sum("n").alias("n"))
    return cells.groupBy("trial").agg(F.count("*").alias("cells"), F.round(F.sum("top") / F.sum("n"), 6).alias("part"))


def _grid_report(spark, sf) -> DataFrame:
    """(u0, u1, lo0, lo1, n, top, pure): the cells of the plane by their intervals' first bins, with the class that most points have."""
    w = WORKLOADS["w4_grid"]
    model = w.options.fit(w.points(spark, sf))
    at = lambda dim: F.aggregate(F.array(F.lit(0), *[F.lit(c) for c in model.cuts[0][dim]]), F.lit(0), lambda a, c: F.when(F.get("b", F.lit(dim)) >= c, c).otherwise(a))
    place = lambda dim: F.size(F.filter(F.array(F.lit(0), *[F.lit(c) for c in model.cuts[0][dim]]), lambda c: F.get("b", F.lit(dim)) >= c)) - 1
    rows = model.binned.select("truth", place(0).alias("u0"), place(1).alias("u1"), at(0).alias("lo0"), at(1).alias("lo1"))
    counts = rows.groupBy("u0", "u1", "lo0", "lo1", "truth").agg(F.count("*").alias("n"))
    best = counts.groupBy("u0", "u1", "lo0", "lo1").agg(F.sum("n").alias("n"), F.min_by("truth", F.struct(-F.col("n"), "truth")).alias("top"), F.max("n").alias("most"))
    return best.select("u0", "u1", "lo0", "lo1", "n", "top", F.round(F.col("most") / F.col("n"), 6).alias("pure"))


EPSILONS = (0.1, 0.25, 0.5)


def _distance_bound(spark, sf) -> DataFrame:
    """(m, eps, r): directions that would keep all distances of ``m`` points, the lines of a supplier: more than the method draws."""
    sizes = P.table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("m")).select("m").distinct()
    rows = sizes.select("m", F.explode(F.array(*[F.lit(e) for e in EPSILONS])).alias("eps"))
    eps = F.col("eps")
    return rows.select("m", "eps", F.ceil(4 * F.log("m") / (eps * eps / 2 - eps * eps * eps / 3)).cast("int").alias("r"))


def _operation_counts(spark, sf) -> DataFrame:
    """(m, n, term, ops): the cost model's terms for each supplier's number of lines and of parts in them."""
    parts = P.table(spark, sf, "lineitem").groupBy("l_suppkey", "l_partkey").agg(F.count("*").alias("lines"))
    rows = parts.groupBy("l_suppkey").agg(F.sum("lines").alias("m"), F.count("*").alias("n")).select("m", "n").distinct()
    terms = [F.struct(F.lit(t).alias("term"), F.round(v, 3).alias("ops")) for t, v in N.predicted_ops_columns(F.col("m"), F.col("n")).items()]
    return rows.select("m", "n", F.inline(F.array(*terms)))


def _useful_picks(spark, sf) -> DataFrame:
    """(n, intrinsic, picks): a user's events as dims, one of each kind of theirs as the useful ones."""
    kinds = P.table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    rows = kinds.groupBy("user_id").agg(F.sum("n").cast("int").alias("n"), F.count("*").cast("int").alias("intrinsic")).select("n", "intrinsic").distinct()
    return rows.select("n", "intrinsic", F.ceil(F.col("n") / F.col("intrinsic")).cast("int").alias("picks"))


Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    **{name: w.prf for name, w in WORKLOADS.items()},
    "w1_pbc_1280": lambda s, d: _fit_rows(P.planted(s, d, 1280, sites=16), PBC(depth=5)),
    "w1_pbc_large_20": lambda s, d: _fit_rows(P.planted_large(s, d, 20), PBC(trials=4)),
    "w9_federated": _federated,
    "w3_gallery": _gallery,
    "w4_grid_report": _grid_report,
    "distance_bound_table": _distance_bound,
    "operation_counts": _operation_counts,
    "useful_picks_table": _useful_picks,
}


def sql() -> dict[str, str]:
    grid, turned = WORKLOADS["w4_grid"], WORKLOADS["w3_rotations"]
    federated = core.sql_with("sizes", "SELECT cell, n FROM sizes WHERE trial = 0", _letters_sql(), FEDERATED.directions(36), FEDERATED.collapse)
    log = "log2(CAST(greatest({}, 2) AS DOUBLE))"
    m, n = log.format("m"), log.format("n")
    terms = {"projection": f"m * n * {n}", "keys": f"m * {n} * {m} * log2(greatest({m}, 2))", "histograms": f"m * {n} * {n}", "cuts": f"{n} * {m} * {m}", "labels": f"m * {n}"}
    return {
        **{name: w.prf_sql() for name, w in WORKLOADS.items()},
        "w9_federated": federated,
        "w3_gallery": turned.steps("sizes", "SELECT trial, count(*) AS cells, round(CAST(sum(top) AS DOUBLE) / sum(n), 6) AS part FROM (SELECT trial, cell, max(n) AS top, sum(n) AS n FROM (SELECT trial, cell, truth, count(*) AS n FROM pcells JOIN pts USING (point_id) GROUP BY ALL) GROUP BY trial, cell) GROUP BY trial"),
        "w4_grid_report": grid.steps("cuts", """, spots AS (SELECT b.point_id, b.truth, b.dim, CAST(count(c.cut) AS INTEGER) AS u, CAST(coalesce(max(c.cut), 0) AS INTEGER) AS lo FROM bins b LEFT JOIN cuts c ON c.dim = b.dim AND c.cut <= b.bin GROUP BY ALL),
gc AS (SELECT x.u AS u0, y.u AS u1, x.lo AS lo0, y.lo AS lo1, x.truth, count(*) AS n FROM spots x JOIN spots y ON x.point_id = y.point_id AND x.dim = 0 AND y.dim = 1 GROUP BY ALL)
SELECT u0, u1, lo0, lo1, CAST(sum(n) AS BIGINT) AS n, arg_min(truth, -n * 100 + truth) AS top, round(CAST(max(n) AS DOUBLE) / sum(n), 6) AS pure FROM gc GROUP BY ALL""").replace("\n, spots AS", ",\nspots AS", 1),
        "distance_bound_table": f"SELECT m, eps, CAST(ceil(4 * ln(m) / (eps * eps / 2 - eps * eps * eps / 3)) AS INTEGER) AS r FROM (SELECT DISTINCT m FROM (SELECT count(*) AS m FROM lineitem GROUP BY l_suppkey)), (VALUES {', '.join(f'({e}::DOUBLE)' for e in EPSILONS)}) e(eps)",
        "operation_counts": "WITH sizes AS (SELECT DISTINCT m, n FROM (SELECT count(*) AS m, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY l_suppkey))\n" + " UNION ALL ".join(f"SELECT m, n, '{t}' AS term, round({e}, 3) AS ops FROM sizes" for t, e in terms.items()),
        "useful_picks_table": "SELECT DISTINCT n, intrinsic, CAST(ceil(n / intrinsic) AS INTEGER) AS picks FROM (SELECT CAST(count(*) AS INTEGER) AS n, CAST(count(DISTINCT event_type) AS INTEGER) AS intrinsic FROM events GROUP BY user_id)",
    }
