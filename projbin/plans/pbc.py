"""Fit and apply projected-bin clustering, its federated form, and its axis-bin predecessor."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.matrix import Directions, random_directions
from ..functions.numbers import choose_depth, target_dims
from ..operators import curve as curve_ops
from ..operators import hist as hist_ops
from ..operators.cells import Cuts, absorb_outliers, cell_sizes, collected_cuts, dense_labels, label, with_cells
from ..operators.project import binned as project_and_bin
from ..operators.project import assign_bins, collected_ranges, measured_ranges, project, quantile_ranges, ranges_from_stats
from ..operators.score import dispersions, hch_scores
from ..session import cut_lineage

Ranges = list[list[tuple[int, int]]]

#: Coefficients (trials x dims x features) beyond which ``auto`` multiplies batches: spelled out in the plan they run interpreted,
#: which took 16 s for 400 of them over 60,000 points where batches took 6 s for 2,240.
PLAN_COEFFICIENTS = 64
#: Depth of the bins over a declared wide range that ``zoom`` narrows afterwards; two bytes hold them.
WIDE_DEPTH = 14


@dataclass(frozen=True)
class PBC:
    """Settings of a fit.

    ``cut_rule``: minima, inflection, threshold, kde, optimal. ``ranges``: exact (a scan of its own), quantile, declared bounds of
    each trial and dim, ``features`` (bounds from the least and largest value of each feature in ``feature_bounds``, as Parquet
    footers hold them) or ``zoom`` (fine bins over -``wide`` to ``wide``, narrowed to those in use): the last three read each
    point once. ``engine``: sql, arrow, or auto, which takes arrow for more than PLAN_COEFFICIENTS coefficients.
    ``kind`` of directions: see ``random_directions``; ``identity`` leaves the axes (one trial).
    ``trial_mode`` sequential fits one trial after the other and stops after ``patience`` without a better score.
    """

    dims: int | str = "log"
    trials: int = 8
    depth: int | str = "auto"
    vote_depths: tuple[int, ...] = ()
    cut_rule: str = "minima"
    collapse: bool = True
    kind: str = "gaussian"
    engine: str = "auto"
    ranges: str | Ranges = "exact"
    feature_bounds: tuple[tuple[int, ...], tuple[int, ...]] | None = None
    wide: int = 1 << 45
    form: str = "printed"
    seed: int = 7
    tau_percent: int = 50
    trial_mode: str = "simultaneous"
    patience: int = 3

    def directions(self, n: int) -> Directions:
        if self.kind == "identity":
            return random_directions(n, n, 1, kind="identity")
        return random_directions(n, target_dims(n) if self.dims == "log" else self.dims, self.trials, self.seed, self.kind)

    def fit(self, points: DataFrame) -> PBCModel:
        """Fit on points (point_id, site, truth, q). An empty table gives a model of one cell."""
        first = points.select(F.size("q").alias("n")).first()
        n = first["n"] if first else 1
        if self.trial_mode == "sequential" and self.kind != "identity":
            return self._fit_in_turn(points, n)
        return self.fit_with(points, self.directions(n))

    def _fit_in_turn(self, points: DataFrame, n: int) -> PBCModel:
        best, idle = None, 0
        whole = self.directions(n)
        for t in range(whole.trials):
            model = self.fit_with(points, Directions(whole.coef[t : t + 1]))
            score = model.scores[0].get(self.form) if model.scores else None
            if best is None or (score is not None and (best[0] is None or score > best[0])):
                best, idle = (score, model), 0
            else:
                idle += 1
            if idle >= self.patience:
                break
        return best[1]

    def engine_for(self, directions: Directions) -> str:
        if self.engine != "auto":
            return self.engine
        return "arrow" if directions.coef.size > PLAN_COEFFICIENTS else "sql"

    def fit_with(self, points: DataFrame, directions: Directions) -> PBCModel:
        trials, dims, engine = directions.trials, directions.dims, self.engine_for(directions)
        if self.ranges == "zoom":
            return self._fit_zoomed(points, directions, engine)
        m = None
        if self.ranges == "exact":
            rows = measured_ranges(points, directions, engine).collect()
            ranges, m = [[(0, 0)] * dims for _ in range(trials)], max((r["m"] for r in rows), default=0)
            for r in rows:
                ranges[r["trial"]][r["dim"]] = (r["lo"], r["hi"])
        elif self.ranges == "quantile":
            ranges = collected_ranges(quantile_ranges(project(points, directions, engine), dims), trials, dims)
        elif self.ranges == "features":
            if self.feature_bounds is None:
                raise ValueError("ranges by features need feature_bounds")
            ranges = ranges_from_stats(*map(list, self.feature_bounds), directions)
        else:
            ranges = self.ranges
        if self.depth == "auto":
            depth = choose_depth(points.count() if m is None else m)
        else:
            depth = self.depth
        # leaf bins are all that later steps need of the points
        binned = cut_lineage(project_and_bin(points, directions, ranges, depth, engine))
        hist = hist_ops.histogram(binned, directions.dims, engine=engine, depth=depth)
        model = self.fit_from_histograms(hist, directions, ranges, depth)
        return self.select(model, cell_sizes(with_cells(binned, model.cuts)), binned)

    def _fit_zoomed(self, points: DataFrame, directions: Directions, engine: str) -> PBCModel:
        """One scan: fine bins over the wide range are written, their ends found, and the leaf bins made of them alone."""
        trials, dims = directions.trials, directions.dims
        wide = [[(-self.wide, self.wide)] * dims for _ in range(trials)]
        fine = cut_lineage(project_and_bin(points, directions, wide, WIDE_DEPTH, engine))
        counts = cut_lineage(hist_ops.histogram(fine, dims, engine=engine, depth=WIDE_DEPTH))
        ends = counts.groupBy("trial", "dim").agg(F.min("bin").alias("lo"), F.max("bin").alias("hi"), F.sum("n").alias("m")).collect()
        zoom: Ranges = [[(0, (1 << WIDE_DEPTH) - 1)] * dims for _ in range(trials)]
        for r in ends:
            zoom[r["trial"]][r["dim"]] = (r["lo"], r["hi"])
        depth = choose_depth(max((r["m"] for r in ends), default=0)) if self.depth == "auto" else self.depth
        binned = cut_lineage(assign_bins(fine.withColumnRenamed("b", "p"), zoom, depth))
        model = replace(self.fit_from_histograms(hist_ops.histogram(binned, dims, engine=engine, depth=depth), directions, wide, depth), zoom=zoom)
        return self.select(model, cell_sizes(with_cells(binned, model.cuts)), binned)

    def fit_from_histograms(self, hist: DataFrame, directions: Directions, ranges: Ranges, depth: int) -> PBCModel:
        """Cuts of all trials from merged histograms, as sites send them; no point is needed."""
        packed = cut_lineage(hist_ops.pack(hist, depth))
        cuts = collected_cuts(self.find_cuts(packed, depth), directions.trials, directions.dims)
        for d in self.vote_depths:
            coarse = hist_ops.pack(hist_ops.rollup_depths(hist, depth, [d]), d)
            frame = packed.sparkSession.createDataFrame([(t, k, c) for t, trial in enumerate(cuts) for k, c in enumerate(trial)], "trial int, dim int, cuts array<int>")
            cuts = collected_cuts(curve_ops.vote_cuts(frame, self.find_cuts(coarse, d), depth, d), directions.trials, directions.dims)
        if self.collapse:
            keep = {(r["trial"], r["dim"]) for r in curve_ops.ks_collapse(packed).where("keep").collect()}
            cuts = [[c if (t, k) in keep else [] for k, c in enumerate(trial)] for t, trial in enumerate(cuts)]
        return PBCModel(directions, ranges, depth, cuts, packed=packed)

    def find_cuts(self, packed: DataFrame, depth: int) -> DataFrame:
        if self.cut_rule == "threshold":
            return curve_ops.cuts_threshold(packed, self.tau_percent)
        if self.cut_rule == "kde":
            return curve_ops.cuts_kde(packed, depth, curve_ops.silverman(packed))
        rule = {"minima": curve_ops.cuts_minima, "inflection": curve_ops.cuts_inflection, "optimal": curve_ops.cuts_optimal}[self.cut_rule]
        return rule(curve_ops.curves(packed, depth))

    def select(self, model: PBCModel, sizes: DataFrame, binned: DataFrame | None = None) -> PBCModel:
        """Score the trials from the histograms and the occupied cells, and take the best."""
        sizes = cut_lineage(sizes)
        scored = hch_scores(dispersions(model.packed, sizes, model.cuts))
        rows = [r.asDict() for r in scored.orderBy("trial").collect()]
        # the order of ``best_trial``, on the few rows at hand
        falling = lambda v: (v is None, -(v or 0.0))
        best = min(rows, key=lambda r: (falling(r[self.form.replace("-", "_")]), falling(r["plain"]), r["q"], r["trial"]), default=None)
        return replace(model, trial=best["trial"] if best else 0, scores=rows, sizes=sizes, binned=binned)


def abc(**options) -> PBC:
    """The predecessor: original axes, threshold cuts, one trial, no collapse."""
    return PBC(**({"kind": "identity", "cut_rule": "threshold", "collapse": False, "trials": 1} | options))


@dataclass(frozen=True)
class PBCModel:
    directions: Directions
    ranges: Ranges
    depth: int
    cuts: Cuts
    trial: int = 0
    scores: list[dict] = field(default_factory=list)
    packed: DataFrame | None = None
    sizes: DataFrame | None = None
    binned: DataFrame | None = None
    #: Where the ranges were narrowed after the scan: the fine bins in use of each trial and dim.
    zoom: Ranges | None = None

    def bins(self, points: DataFrame, engine: str = "sql", keep: str = "point_id site truth") -> DataFrame:
        """Leaf bins of the winning trial alone."""
        own = Directions(self.directions.coef[self.trial : self.trial + 1])
        if self.zoom:
            fine = project_and_bin(points, own, [self.ranges[self.trial]], WIDE_DEPTH, engine, keep)
            return assign_bins(fine.withColumnRenamed("b", "p"), [self.zoom[self.trial]], self.depth, keep)
        return project_and_bin(points, own, [self.ranges[self.trial]], self.depth, engine, keep)

    def transform(self, points: DataFrame, engine: str = "sql", keep: str = "point_id site truth") -> DataFrame:
        """(keep..., cell) of any points, batch or stream: nothing is shuffled."""
        return label(self.bins(points, engine, keep), self.cuts[self.trial])

    def label_archive(self, archive: DataFrame) -> DataFrame:
        """The same from stored leaf bins of all trials; the points can be gone."""
        return label(archive, self.cuts[self.trial], self.trial)

    def labels(self) -> DataFrame:
        """(trial, cell, n, label) of the winning trial."""
        return dense_labels(self.sizes.where(F.col("trial") == self.trial))

    def absorbed(self, min_percent: int = 1) -> DataFrame:
        return absorb_outliers(self.sizes.where(F.col("trial") == self.trial), self.cuts, min_percent)

    def save(self, spark: SparkSession, path: str) -> None:
        """One row of JSON in a Parquet folder, by Spark's writers, so any store will do."""
        doc = {"coef": self.directions.coef.tolist(), "ranges": self.ranges, "depth": self.depth, "cuts": self.cuts, "trial": self.trial, "scores": self.scores, "zoom": self.zoom}
        spark.createDataFrame([(json.dumps(doc),)], "model string").write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> PBCModel:
        doc = json.loads(spark.read.parquet(path).first()["model"])
        ranges = [[tuple(r) for r in trial] for trial in doc["ranges"]]
        return PBCModel(Directions(np.array(doc["coef"], np.int64)), ranges, doc["depth"], doc["cuts"], doc["trial"], doc["scores"], zoom=doc.get("zoom") and [[tuple(r) for r in trial] for trial in doc["zoom"]])
