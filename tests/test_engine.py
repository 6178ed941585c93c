"""Invariants of fits, small worked examples, and edge cases."""

import math

import pytest
from pyspark.sql import functions as F

from projbin.functions import columns as C
from projbin.functions.matrix import random_directions
from projbin.operators import curve, hist, metrics, score
from projbin.operators import baselines as B
from projbin.operators import trajectory as T
from projbin.operators.project import assign_bins, binned, collected_ranges, exact_ranges, measured_ranges, project, quantile_ranges, ranges_from_stats
from projbin.plans.pbc import PBC, PBCModel, abc
from projbin.sources.points import accepted, grid_2d, planted, planted_large, rejected


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


@pytest.fixture(scope="module")
def chain(spark, sf):
    pts = planted(spark, sf)
    d = random_directions(64, 7, 2)
    p = project(pts, d)
    ranges = collected_ranges(exact_ranges(p, 7), 2, 7)
    return pts, d, p, ranges, assign_bins(p, ranges, 5)


def test_bins_and_keys(spark):
    df = spark.createDataFrame([(0,), (7,), (9,), (-4,)], "p long")
    got = df.select(C.leaf_bin(F.col("p"), F.lit(0).cast("bigint"), F.lit(7).cast("bigint"), 2).alias("b")).collect()
    assert [r["b"] for r in got] == [0, 3, 3, 0]
    one = spark.range(1).select(
        C.key_hierarchy(F.lit(13), 4).alias("h"), C.key_text(F.array(F.lit(35), F.lit(64), F.lit(6)), 2).alias("t"),
        C.shared_depth(F.lit(13), F.lit(12), 4).alias("s"), C.has_prefix(F.lit(13), 4, F.lit(3), 2).alias("p"),
    ).first()
    assert one["h"] == [1, 3, 6, 13] and one["t"] == "356406" and one["s"] == 3 and one["p"]


def test_sql_functions(spark):
    C.register_sql_functions(spark)
    assert tuple(spark.sql("SELECT pbc_bin(9, 0, 7, 2), pbc_key(array(35, 64, 6), 2), pbc_interval(5, array(3, 5, 9))").first()) == (3, "356406", 2)


def test_engines_partitions_and_sites_agree(chain):
    pts, d, p, ranges, bins = chain
    native = rows(hist.histogram(bins, 7), "trial", "dim", "bin", "n")
    assert rows(project(pts, d, "arrow"), "point_id", "p") == rows(p, "point_id", "p")
    assert rows(hist.histogram(bins.repartition(7), 7, engine="arrow", depth=5), "trial", "dim", "bin", "n") == native
    by_site = hist.histogram(bins, 7, ("site",))
    parts = [by_site.where(F.col("site") == k) for k in range(4)]
    for how in ("shuffle", "ring", "tree"):
        assert rows(hist.merge(parts, how), "trial", "dim", "bin", "n") == native
    total = hist.histogram(bins, 7).groupBy("trial", "dim").agg(F.sum("n").alias("n")).select("n").distinct().collect()
    assert [r["n"] for r in total] == [pts.count()]


def test_fused_steps_agree(chain):
    pts, d, p, ranges, bins = chain
    want = rows(exact_ranges(p, 7), "trial", "dim", "lo", "hi")
    for engine in ("sql", "arrow"):
        got = measured_ranges(pts.repartition(3), d, engine)
        assert rows(got, "trial", "dim", "lo", "hi") == want and {r["m"] for r in got.collect()} == {pts.count()}
        assert rows(binned(pts, d, ranges, 5, engine), "point_id", "site", "truth", "b") == rows(bins, "point_id", "site", "truth", "b")


def test_rollup_is_coarser_binning(chain):
    _, _, p, ranges, bins = chain
    direct = {(t, k, b): n for t, k, b, n in rows(hist.histogram(assign_bins(p, ranges, 3), 7), "trial", "dim", "bin", "n")}
    rolled = {(t, k, b): n for t, k, b, n in rows(hist.rollup_depths(hist.histogram(bins, 7), 5, [3]), "trial", "dim", "bin", "n")}
    assert rolled == direct


def test_bounds_hold(chain):
    pts, d, p, ranges, _ = chain
    ends = pts.select(F.posexplode("q").alias("j", "v")).groupBy("j").agg(F.min("v"), F.max("v")).orderBy("j").collect()
    wide = ranges_from_stats([r[1] for r in ends], [r[2] for r in ends], d)
    assert all(w[0] <= r[0] and r[1] <= w[1] for ws, rs in zip(wide, ranges) for w, r in zip(ws, rs))
    near = collected_ranges(quantile_ranges(p, 7, 0.05), 2, 7)
    assert all(r[0] <= n[0] <= n[1] <= r[1] for ns, rs in zip(near, ranges) for n, r in zip(ns, rs))


def test_plan_moves_counts_not_points(chain):
    _, _, _, _, bins = chain
    plan = hist.histogram(bins, 7)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan and plan.count("Exchange hashpartitioning") == 1


SHAPES = {
    "flat": ([5] * 16, 0), "one mode": ([0, 0, 1, 3, 9, 20, 30, 33, 30, 20, 9, 3, 1, 0, 0, 0], 0),
    "two modes": ([0, 10, 30, 10, 1, 0, 0, 0, 0, 0, 0, 1, 10, 30, 10, 0], 1), "all in an edge bin": ([90] + [0] * 15, 0),
}


@pytest.mark.parametrize("name", SHAPES)
def test_cuts_of_known_shapes(spark, name):
    counts, n_cuts = SHAPES[name]
    packed = spark.createDataFrame([(0, 0, counts)], "trial int, dim int, n array<long>")
    for rule in (curve.cuts_minima, curve.cuts_inflection, curve.cuts_optimal):
        cuts = rule(curve.curves(packed, 4)).first()["cuts"]
        assert len(cuts) == n_cuts and all(0 < c < 16 for c in cuts)
    gaps = curve.cuts_threshold(packed).first()["cuts"]
    assert len(gaps) == n_cuts


def test_smoothing_repeats_edges(spark):
    counts = [7, 1, 4, 9, 2, 8, 3, 5]
    packed = spark.createDataFrame([(0, 0, counts)], "trial int, dim int, n array<long>")
    at = lambda v, i: v[max(0, min(len(v) - 1, i))]
    got = curve.curves(packed, 3, half=2).first()
    s = [sum(at(counts, i + k) for k in range(-2, 3)) for i in range(8)]
    g = [sum(k * at(s, i + k) for k in (-1, 0, 1)) for i in range(8)]
    assert got["s"] == s and got["g"] == g and got["h"] == [at(g, i + 1) - g[i] for i in range(8)]


def test_ks_keeps_one_dim_at_least(spark):
    bell = [round(1000 * math.exp(-0.5 * ((k - 15.5) / 4) ** 2)) for k in range(32)]
    two = [x + y for x, y in zip(bell[8:] + [0] * 8, [0] * 8 + bell[:-8])]
    packed = spark.createDataFrame([(0, 0, bell), (0, 1, two), (1, 0, bell)], "trial int, dim int, n array<long>")
    for reference in ("normal", "uniform", "pooled"):
        kept = {(r["trial"], r["dim"]) for r in curve.ks_collapse(packed, reference=reference).where("keep").collect()}
        assert (1, 0) in kept and {t for t, _ in kept} == {0, 1}
    assert {(r["trial"], r["dim"]) for r in curve.ks_collapse(packed).where("keep").collect()} == {(0, 1), (1, 0)}


def test_score_by_hand(spark):
    packed = spark.createDataFrame([(0, 0, [4, 0, 0, 2]), (0, 1, [3, 0, 3, 0])], "trial int, dim int, n array<long>")
    sizes = spark.createDataFrame([(0, 0, 3), (0, 1, 1), (0, 3, 2)], "trial int, cell long, n long")
    got = score.dispersions(packed, sizes, [[[2], [1]]]).first()
    # dim 0: modes 0 and 3, median 0, two cells in the upper interval; dim 1: modes 0 and 2, median 0, one cell in the upper one
    assert got["q"] == 3 and got["n_bins"] == 4 and got["w"] == 0
    assert got["b"] == (2 * 9 * 2) + (1 * 4 * 3)
    assert score.hch_scores(score.dispersions(packed, sizes, [[[2], [1]]])).first()["printed"] is None


@pytest.mark.parametrize("q", [1, 2, 3])
def test_score_of_few_cells(spark, q):
    got = spark.range(1).select(score.hch(F.lit(10), F.lit(40), F.lit(20), F.lit(q)).alias("v")).first()["v"]
    assert got == {1: None, 2: 0.0, 3: 4 * 17 / 2}[q]


def test_pairs_of_six_points(spark):
    six = spark.createDataFrame([(0, 0, 1), (1, 0, 1), (2, 0, 2), (3, 1, 2), (4, 1, 2), (5, 1, 3)], "point_id long, truth int, label int")
    got = metrics.pair_prf(metrics.contingency(six)).first()
    assert (got["tp"], got["predicted"], got["actual"], got["clusters"]) == (2, 4, 6, 3)
    assert (got["precision"], got["recall"], got["f1"]) == (0.5, 0.333333, 0.4)
    assert tuple(metrics.pair_prf_bruteforce(six).first()) == (2, 4, 6)
    with pytest.raises(ValueError, match="pairs"):
        metrics.pair_prf_bruteforce(six, 5)


def test_fit_label_save_and_archive(spark, chain, tmp_path):
    pts = chain[0]
    model = PBC(trials=2, depth=5).fit(pts)
    labels = rows(model.transform(pts), "point_id", "cell")
    assert rows(model.label_archive(model.binned), "point_id", "cell") == labels
    assert rows(PBC(trials=2, depth=5).fit(pts.orderBy(F.desc("point_id")).repartition(5)).transform(pts), "point_id", "cell") == labels
    model.save(spark, str(tmp_path / "model"))
    assert rows(PBCModel.load(spark, str(tmp_path / "model")).transform(pts, "arrow"), "point_id", "cell") == labels
    assert sum(r["n"] for r in model.labels().collect()) == pts.count()
    into = {r["cell"] for r in model.labels().collect()}
    assert {r["into"] for r in model.absorbed(5).collect()} <= into


@pytest.mark.parametrize("options", [
    {"cut_rule": "inflection"}, {"cut_rule": "kde"}, {"cut_rule": "optimal"}, {"vote_depths": (4,)}, {"trial_mode": "sequential", "patience": 1},
    {"kind": "sign"}, {"ranges": "quantile"}, {"form": "no-bins"}, {"engine": "arrow"}, {"depth": "auto"},
])
def test_variants_find_the_groups(spark, chain, options):
    pts = chain[0]
    model = PBC(**({"trials": 2, "depth": 5} | options)).fit(pts)
    got = metrics.pair_prf(metrics.contingency(model.transform(pts).withColumnRenamed("cell", "label"))).first()
    assert got["f1"] > 0.5


def test_accuracy_over_seeds(spark, chain):
    pts = chain[0].cache()
    f1 = []
    for seed in range(5):
        model = PBC(trials=4, depth=5, seed=seed).fit(pts)
        f1.append(metrics.pair_prf(metrics.contingency(model.label_archive(model.binned).withColumnRenamed("cell", "label"))).first()["f1"])
    axes = abc(depth=5).fit(pts)
    bare = metrics.pair_prf(metrics.contingency(axes.label_archive(axes.binned).withColumnRenamed("cell", "label"))).first()["f1"]
    assert sum(f1) / 5 > 0.7 and sum(f1) / 5 > bare + 0.1


def test_degenerate_tables(spark):
    schema = "point_id long, site int, truth int, q array<bigint>"
    one = spark.createDataFrame([(1, 0, 0, [5, 5])], schema)
    same = spark.createDataFrame([(k, 0, 0, [5, 5]) for k in range(9)], schema)
    for df in (one, same):
        model = PBC(trials=2, depth=3).fit(df)
        assert {r["cell"] for r in model.transform(df).collect()} == {0}
    empty = spark.createDataFrame([], schema)
    assert PBC(trials=2, depth=3).fit(empty).transform(empty).count() == 0


def test_bad_vectors_are_counted(spark):
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [float("nan"), 1.0]), (5, [None, 1.0])], "id long, x array<double>")
    assert tuple(rejected(df, "x", 2).first()) == (1, 1, 2)
    assert [r["id"] for r in accepted(df, "x", 2).collect()] == [1]


def test_dbscan_equals_all_pairs(spark, sf):
    pts = planted(spark, sf, 8)
    got = {r["point_id"]: r["cluster"] for r in B.dbscan(pts, 350, 5).collect()}
    data = {r["point_id"]: r["q"] for r in pts.collect()}
    div = lambda x: int(abs(x) // 1000)
    near = {i: [j for j in data if sum(div(a - b) ** 2 for a, b in zip(data[i], data[j])) <= 350**2] for i in data}
    core = {i for i in data if len(near[i]) >= 5}
    root = {}
    for i in sorted(core):
        todo = [i] if i not in root else []
        while todo:
            x = todo.pop()
            if x not in root:
                root[x] = i
                todo += [y for y in near[x] if y in core]
    want = {i: root.get(i, root[min(c)] if (c := [j for j in near[i] if j in core]) else None) for i in data}
    assert got == want


def test_kmeans_parts_the_groups(spark, sf):
    pts = planted(spark, sf, 20)
    got = metrics.pair_prf(metrics.contingency(B.kmeans_pp(pts, 4), "truth", "cluster")).first()
    assert got["f1"] > 0.7


def test_guards(spark, sf):
    with pytest.raises(ValueError, match="all pairs"):
        B.density_attract_parent(planted(spark, sf, 8), 100, most=10)


def test_large_points_have_all_rows(spark, sf):
    assert planted_large(spark, sf).count() == spark.read.parquet(f"{sf}/lineitem.parquet").count()


def test_grid_has_six_cells(spark, sf):
    pts = grid_2d(spark, sf)
    model = PBC(kind="identity", depth=5).fit(pts)
    got = metrics.pair_prf(metrics.contingency(model.transform(pts).withColumnRenamed("cell", "label"))).first()
    assert got["clusters"] >= 6 and got["f1"] > 0.9


def test_probabilities_and_short_windows(spark):
    d = spark.createDataFrame([(0, f, r, x) for f in range(3) for r, x in ((1, 1.0), (2, 3.0), (3, 0.0 if f == 2 else 6.0))], "traj_id int, frame long, rep int, d double")
    pr = T.rep_probability(d)
    assert all(abs(r["s"] - 1) < 1e-5 for r in pr.groupBy("frame").agg(F.sum("pr").alias("s")).collect())
    assert [r["pr"] for r in pr.where("frame = 2").orderBy("rep").collect()] == [0.0, 0.0, 1.0]
    scores = T.hdr_score(pr)
    assert scores.count() == 9 and all(0 <= r["score"] <= 1 for r in scores.collect())
    stable = T.stability(scores, 0.01)
    assert {r["stable_rep"] for r in stable.collect()} <= {None, 1, 3}


def test_blocks_give_the_same_windows(spark):
    rows_ = [(0, f, 1, (f * 37 % 11) / 11) for f in range(60)]
    pr = spark.createDataFrame(rows_, "traj_id int, frame long, rep int, pr double")
    whole = rows(T.hdr_score(pr, 10), "frame", "score")
    cut = T.in_blocks(pr, 16, 9)
    parts = T.hdr_score(cut.withColumn("traj_id", F.col("block").cast("int")), 10).join(cut.select(F.col("block").cast("int").alias("traj_id"), "frame", "lead_in"), ["traj_id", "frame"]).where("NOT lead_in")
    assert rows(parts, "frame", "score") == whole


def test_intervals_take_every_event(spark, sf):
    import __spark_entry__ as entry_points

    runs = entry_points.queries()["mean_ci"](spark, sf).agg(F.sum("runs")).first()[0]
    assert runs == spark.read.parquet(f"{sf}/events.parquet").count()


def test_blocks_of_frames_change_nothing(spark):
    """Runs and windows of trajectories with gaps, in blocks of a few frames and whole."""
    import random

    rng = random.Random(4)
    kept = [(t, f) for t in range(3) for f in range(200) if rng.random() < 0.8]
    labels = spark.createDataFrame([(t, f, f // 23 % 3) for t, f in kept], "traj_id int, frame long, label long")
    want = rows(T.fingerprint_runs(labels), "traj_id", "run", "first_frame", "last_frame", "frames", "label")
    assert rows(T.fingerprint_runs(labels, 7), "traj_id", "run", "first_frame", "last_frame", "frames", "label") == want and len(want) > 20
    pr = spark.createDataFrame([(t, f, k, rng.random()) for t, f in kept for k in (1, 2)], "traj_id int, frame long, rep int, pr double")
    assert rows(T.hdr_score(pr, 10, block_frames=16), "traj_id", "frame", "rep", "score") == rows(T.hdr_score(pr, 10), "traj_id", "frame", "rep", "score")


@pytest.mark.parametrize("engine", ["sql", "arrow", "auto"])
def test_ranges_of_one_scan(spark, sf, engine):
    """Zoomed and feature-bound ranges fit as one scan; a model labels its own points as its archive does, also after a round trip."""
    pts = planted(spark, sf)
    lows, highs = (tuple(r) for r in zip(*[(r["lo"], r["hi"]) for r in pts.select(F.posexplode("q").alias("j", "v")).groupBy("j").agg(F.min("v").alias("lo"), F.max("v").alias("hi")).orderBy("j").collect()]))
    bound = max(abs(x) for r in PBC(trials=2).fit(pts).ranges for lo_hi in r for x in lo_hi)
    # bounds from features are wide, so points fill few of the bins and more of them are needed
    for options in ({"ranges": "zoom", "wide": 4 * bound, "depth": 5}, {"ranges": "features", "feature_bounds": (lows, highs), "depth": 9}):
        model = PBC(trials=2, engine=engine, **options).fit(pts)
        archived = rows(model.label_archive(model.binned), "point_id", "cell")
        assert rows(model.transform(pts), "point_id", "cell") == archived and len({c for _, c in archived}) > 1


def test_drawn_chain_against_plain_python(spark, sf):
    """Representatives drawn over all frames, windows of 100 frames."""
    import __spark_entry__ as entry_points
    from projbin.plans import compare

    queries = entry_points.queries()
    q = {(r["traj_id"], r["frame"]): r["q"] for r in compare.frames(spark, sf).collect()}
    reps = {(r["traj_id"], r["rep"]): r["frame"] for r in T.pick_representatives(compare.frames(spark, sf)).collect()}
    assert len(reps) == 80 and len({f for (t, _), f in reps.items() if t == 0}) == 20
    d = {(r["traj_id"], r["rep"], r["frame"]): r["d"] for r in queries["rmsd"](spark, sf).collect()}
    assert len(d) == 20 * len(q)
    for (t, rep, f), got in d.items():
        if t == 0:
            gap = [int((a - b) / 1000) for a, b in zip(q[t, f], q[t, reps[t, rep]])]
            assert math.isclose(got, math.sqrt(sum(g * g for g in gap) / 64), abs_tol=2e-6)
    score = {(r["rep"], r["frame"]): r["score"] for r in queries["hdr_score"](spark, sf).where("traj_id = 0").collect()}
    pr = {}
    for f in range(125):
        zero = [k for k in range(1, 21) if d[0, k, f] == 0]
        total = sum(1 / d[0, k, f] for k in range(1, 21) if d[0, k, f])
        for k in range(1, 21):
            pr[k, f] = (k in zero) / len(zero) if zero else 1 / d[0, k, f] / total
    for (k, f), got in score.items():
        v = sorted(pr[k, g] for g in range(max(0, f - 99), f + 1))
        n = -(-len(v) * 70 // 100)
        width = min(v[i + n - 1] - v[i] for i in range(len(v) - n + 1))
        near = [(v[i] + v[i + n - 1]) / 2 for i in range(len(v) - n + 1) if v[i + n - 1] - v[i] <= width + 3e-6]
        assert min(abs(got - m) for m in near) < 3e-6


def test_representatives_reach_late_phases(spark):
    """On longer trajectories too, where six fixed frames stay in the first two of six phases; a draw may miss one."""
    from projbin.plans import compare

    every = compare.frames(spark, "/root/testdata/sf0.1")
    drawn = T.pick_representatives(every).select("traj_id", "rep", "frame").join(every, ["traj_id", "frame"])
    seen = drawn.groupBy("traj_id").agg(F.count_distinct("phase").alias("n"), F.max("frame").alias("last")).collect()
    assert len(seen) == 4 and all(r["n"] >= 5 and r["last"] > 400 for r in seen)


def test_every_document_has_a_vector(spark, tmp_path):
    from projbin.sources.points import document_points

    docs = spark.createDataFrame([(1, None), (2, ""), (3, "ab"), (4, "a" * 300)], "doc_id long, text string").withColumns({"source": F.lit("s"), "lang": F.lit("en")})
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    got = {r["point_id"]: r["q"][:2] + [sum(r["q"])] for r in document_points(spark, str(tmp_path)).collect()}
    assert got == {1: [0, 0, 0], 2: [0, 0, 0], 3: [500_000, 500_000, 1_000_000], 4: [1_000_000, 0, 1_000_000]}


def test_widest_dims(spark):
    rows = spark.createDataFrame([(0, [0, 5, -9]), (1, [1, 5, 9]), (2, [3, 5, 0])], "point_id long, q array<long>")
    assert B.widest_dims(rows, 2) == [2, 0]
    assert B.widest_dims(rows.select("point_id", F.slice("q", 1, 1).alias("q")), 2) == [0, 0]
    assert B.widest_dims(rows.limit(0), 2) == [0, 0]
