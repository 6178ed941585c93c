"""Work on all pairs by blocks: the same as whole matrices, with equal points and many blocks."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from projbin.operators import baselines as B
from projbin.operators import blocks, metrics
from projbin.sources.points import planted


@pytest.fixture()
def crowd(spark, sf, monkeypatch):
    """500 points in eight small blocks and 200 of them again, with ids below some of theirs; (points, ids, q) in order."""
    monkeypatch.setattr(blocks, "BLOCK_ROWS", 64)
    pts = planted(spark, sf, 8).select((F.col("point_id") * 3 + 1).alias("point_id"), "truth", "q")
    pts = pts.union(pts.where("point_id % 5 < 2").select(F.col("point_id") - F.lit(1) + F.col("point_id") % 2 * 2, "truth", "q")).localCheckpoint()
    rows = pts.orderBy("point_id").collect()
    ids, q = [r["point_id"] for r in rows], np.array([r["q"] for r in rows])
    assert len(set(ids)) == len(ids) > len({tuple(v) for v in q.tolist()})
    return pts, np.array(ids), q


def squared(q):
    return ((np.abs(q[:, None] - q[None]) // 1000) ** 2).sum(-1)


def test_dbscan_by_blocks(crowd):
    pts, ids, q = crowd
    near = squared(q) <= 350**2
    core = near.sum(1) >= 5
    root = np.where(core, np.arange(len(ids)), -1)
    for _ in ids:
        new = np.where(core, np.where(near & core, root, len(ids)).min(1), -1)
        if (new == root).all():
            break
        root = new
    least = np.where(near & core, np.arange(len(ids)), len(ids)).min(1)
    want = {int(i): None if m == len(ids) else int(ids[root[k if core[k] else m]]) for k, (i, m) in enumerate(zip(ids, least))}
    assert {r["point_id"]: r["cluster"] for r in B.dbscan(pts, 350, 5).collect()} == want


def test_near_tiles_equal_whole_numbers():
    """Also for gaps whose whole thousandths lie within the reach while the real distance does not."""
    rng = np.random.default_rng(2)
    x, y = rng.integers(-9_999, 9_999, (300, 8)), rng.integers(-9_999, 9_999, (200, 8))
    reach = 16
    got = np.concatenate([near for _, near in blocks.near_tiles(x, y, reach)])
    d = x[:, None] - y[None]
    assert (got == (((np.abs(d) // 1000) ** 2).sum(-1) <= reach**2)).all()
    assert (got & ((d / 1000.0) ** 2).sum(-1).__gt__(reach**2)).any()


def test_density_by_blocks(crowd):
    pts, ids, q = crowd
    d = squared(q)
    near = d <= 300**2
    density = near.sum(1)
    parent = []
    for i in range(len(ids)):
        up = [(d[i, j], ids[j], j) for j in np.flatnonzero(near[i]) if density[j] > density[i] or (density[j] == density[i] and j < i)]
        parent.append(min(up)[2] if up else i)
    got = {r["point_id"]: (r["density"], r["parent"]) for r in B.density_attract_parent(pts, 300).collect()}
    assert got == {int(i): (int(n), int(ids[p])) for i, n, p in zip(ids, density, parent)}


def many(spark, n):
    """``n`` points at four places far apart."""
    at = (F.col("id") % 4).cast("bigint") * 9_000_000
    return spark.range(n).select(F.col("id").alias("point_id"), (F.col("id") % 4).cast("int").alias("truth"), F.array(at, at % 5_000_000, F.col("id") % 3).alias("q"))


def test_density_attract_takes_every_point(spark):
    """20,000 points were the most."""
    got = B.density_attract(many(spark, 20_001), 300).groupBy("cluster").count().collect()
    assert sorted(map(tuple, got)) == [(0, 5001), (1, 5000), (2, 5000), (3, 5000)]


def test_scaling_equals_the_whole_matrix(crowd):
    pts, ids, q = crowd
    d = squared(q).astype(float)
    w, v = np.linalg.eigh(-0.5 * (d - d.mean(0) - d.mean(1)[:, None] + d.mean()))
    want = v[:, -3:] * np.sqrt(w[-3:])
    rows, coords = B.classical_scaling(pts, 3)
    rep = {r["point_id"]: r["rep"] for r in blocks.members(pts, rows).collect()}
    got = np.array([coords[rep[i]] for i in ids.tolist()])
    assert np.allclose(got * np.sign((got * want).sum(0)), want, atol=0.01)


def test_sums_beside_equal_all_pairs():
    rng = np.random.default_rng(5)
    for m in (1, 64, 65, 300, 1_000):
        r, u = rng.integers(0, 40, m), rng.standard_normal((m, 2))
        up, down = blocks._sums_beside(r, u)
        above = np.tri(m, k=-1, dtype=bool) & (r[None] > r[:, None])
        assert np.allclose(up, above @ u) and np.allclose(down, above.T @ u)


def test_distances_times_columns_equal_whole_numbers(crowd, spark):
    """Gaps of both signs, also below zero and of less than a thousandth, over chunks that end within a dim."""
    rng = np.random.default_rng(6)
    q, n, y = rng.integers(-30_000, 30_000, (700, 3)), rng.integers(1, 4, 700), rng.standard_normal((700, 2))
    q[:100, 1] = 5
    q[100:200, 2] = q[100:200, 2] // 1000 * 1000
    rows = spark.createDataFrame([(i, *map(int, (i, n[i])), *map(float, y[i]), q[i].tolist()) for i in range(700)], "i long, rep long, n long, y0 double, y1 double, q array<long>")
    at = blocks.by_dim(rows.select("rep", "n", "q"))
    assert at.select("dim", "part").distinct().count() > 15
    shift = (n @ y) / n.sum()
    got = {r["rep"]: (r["z0"], r["z1"]) for r in blocks.times_distances(at, rows.select("rep", "n", "y0", "y1"), shift, np.eye(2)).collect()}
    got, want = np.array([got[i] for i in range(700)]), squared(q) @ (n[:, None] * (y - shift))
    assert np.allclose(got - got[0], want - want[0], atol=1e-4)


def test_scaling_compares_no_pairs(crowd, monkeypatch):
    """Blocks were compared two by two, so the time grew with the square of the points."""
    monkeypatch.setattr(blocks, "on_pairs", lambda *a: pytest.fail("pairs of blocks"))
    rows, coords = B.scaled(crowd[0], 3)
    assert coords.count() == rows.count()


def test_scaling_far_from_zero(crowd):
    pts, ids, q = crowd
    far = pts.withColumn("q", F.transform("q", lambda v: v + F.lit(10**13).cast("bigint")))
    (_, near), (_, far) = B.classical_scaling(pts, 3), B.classical_scaling(far, 3)
    near, far = (np.array([c[i] for i in sorted(near)]) for c in (near, far))
    assert np.allclose(far * np.sign((far * near).sum(0)), near, atol=0.01)


def test_scaling_of_equal_points_and_few_dims(spark):
    at = spark.range(50).select(F.col("id").alias("point_id"), F.array(F.lit(7).cast("bigint")).alias("q"))
    assert B.classical_scaling(at, 3)[1] == {0: [0.0, 0.0, 0.0]}
    at = at.select("point_id", F.array(F.col("point_id") % 5 * 3_000).alias("q"))
    c = B.classical_scaling(at, 3)[1]
    assert np.allclose(np.abs([c[i][2] - c[0][2] for i in range(5)]), [0, 3, 6, 9, 12], atol=1e-4)


def test_dissimilarity_takes_every_point(spark):
    """2,000 points were the most."""
    pts = many(spark, 2_001)
    got = B.dissimilarity_pipeline(pts, 2).join(pts, "point_id").groupBy("truth").agg(F.count_distinct("cluster").alias("c"), F.count("*").alias("n"))
    assert sorted((r["c"], r["n"]) for r in got.collect()) == [(1, 500)] * 3 + [(1, 501)]


def test_brute_force_pairs_take_every_point(spark):
    """5,000 points were the most; points without a class or a label pair with none."""
    rows = spark.range(5_001).select(F.col("id").alias("point_id"), F.when(F.col("id") % 7 > 0, F.col("id") % 7).alias("truth"), F.when(F.col("id") % 5 > 0, F.col("id") % 5).alias("label"))
    t, n = [[r[c] or 0 for r in rows.collect()] for c in ("truth", "label")]
    pairs = lambda keys: sum(k * (k - 1) // 2 for k in np.unique([x for x in keys if x], return_counts=True)[1].tolist())
    both = [a * 10 + b if a and b else 0 for a, b in zip(t, n)]
    assert tuple(metrics.pair_prf_bruteforce(rows).first()) == (pairs(both), pairs(n), pairs(t))


def test_growth_stores_points_once(monkeypatch):
    """Points that lie in the checkpoint folder were written there again for each number of sites."""
    from projbin.plans import comparison

    monkeypatch.setattr(comparison, "cut_lineage", lambda df: pytest.fail("stored again"))
    assert comparison._rivals(None, 4, (), stored=True) is None


def test_near_tiles_of_many_dims():
    rng = np.random.default_rng(4)
    x = np.repeat(rng.integers(-9_000_000, 9_000_000, (3, 1280)), 20, 0) + rng.integers(-200_000, 200_000, (60, 1280))
    got = np.concatenate([near for _, near in blocks.near_tiles(x, x, 5_800)])
    assert (got == (squared(x) <= 5_800**2)).all() and 60 < got.sum() < 1200
