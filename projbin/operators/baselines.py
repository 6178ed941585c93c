"""The methods that projected bins are measured against."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import settled
from ..functions.matrix import long_array
from ..session import cut_lineage
from . import blocks

Centroids = list[list[int]]


def _guard(points: DataFrame, most: int, what: str) -> int:
    n = points.count()
    if n > most:
        raise ValueError(f"{what} compares all pairs: {n} points are more than {most}")
    return n


def squared_distance(a: Column, b: Column) -> Column:
    """In thousandths of a feature squared, as whole numbers, so that sums are the same everywhere."""
    gap = F.zip_with(a, b, lambda x, y: F.call_function("div", x - y, F.lit(1000).cast("bigint")))
    return F.aggregate(gap, F.lit(0).cast("bigint"), lambda s, v: s + v * v)


def nearest(points: DataFrame, centroids: Centroids) -> DataFrame:
    """Add ``cluster``: the centroid at the least distance, the first of equals. Centroids travel in the plan."""
    each = F.array(*[squared_distance(F.col("q"), long_array(c)) for c in centroids])
    return settled(points, __d=each).withColumn("cluster", (F.array_position("__d", F.array_min("__d")) - 1).cast("int")).drop("__d")


def _means(assigned: DataFrame, centroids: Centroids) -> Centroids:
    """New centroids from one aggregate of k x N sums; a cluster without points keeps its place."""
    rows = assigned.select("cluster", F.posexplode("q").alias("j", "v")).groupBy("cluster", "j").agg(F.sum("v").alias("s"), F.count("*").alias("n")).collect()
    out = [list(c) for c in centroids]
    for r in rows:
        out[r["cluster"]][r["j"]] = r["s"] // r["n"]
    return out


def lloyd(points: DataFrame, centroids: Centroids, iterations: int = 20) -> tuple[Centroids, int]:
    """Whole-number Lloyd steps from given centroids, until nothing moves or ``iterations`` are done."""
    for k in range(iterations):
        new = _means(nearest(points, centroids), centroids)
        if new == centroids:
            return centroids, k
        centroids = new
    return centroids, iterations


def first_centroids(points: DataFrame, k: int) -> Centroids:
    return [r["q"] for r in points.orderBy("point_id").limit(k).collect()]


def plus_plus_seed(points: DataFrame, k: int, seed: int = 1) -> Centroids:
    """Seeds one by one, a point's chance being its squared distance to the seeds so far: one scan each.

    The draw takes the point of the largest hash-to-the-power-of-inverse-weight key, which draws by weight and
    gives the same point on any partitioning.
    """
    def u(step: int) -> Column:
        return (F.conv(F.substring(F.md5(F.concat_ws(":", "point_id", F.lit(step)).cast("binary")), 1, 8), 16, 10).cast("bigint") + 1) / 4294967298.0

    chosen = [points.orderBy(u(seed).desc(), "point_id").first()["q"]]
    while len(chosen) < k:
        d = F.least(*[squared_distance(F.col("q"), long_array(c)) for c in chosen], F.lit(1 << 62).cast("bigint"))
        got = points.select("point_id", "q", d.alias("d")).where("d > 0").orderBy((F.log(u(seed + len(chosen))) / F.col("d")).desc(), "point_id").limit(1).collect()
        if not got:
            break
        chosen.append(got[0]["q"])
    return chosen


def kmeans_pp(points: DataFrame, k: int, seed: int = 1, iterations: int = 20) -> DataFrame:
    """k-means from seeds drawn by distance; k is given, as in the comparison."""
    centroids, _ = lloyd(points, plus_plus_seed(points, k, seed), iterations)
    return nearest(points, centroids)


def kmeans_parallel(points: DataFrame, k: int, seed: int = 1, iterations: int = 20, init: str = "random") -> DataFrame:
    """The library's k-means over all partitions: (point_id, site, truth, cluster)."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = points.withColumn("features", array_to_vector(F.transform("q", lambda v: v / F.lit(1e6))))
    model = KMeans(k=k, seed=seed, maxIter=iterations, initMode={"random": "random", "parallel-oversampling": "k-means||"}[init]).fit(rows)
    return model.transform(rows).select(*points.columns, F.col("prediction").alias("cluster"))


def pca_project(points: DataFrame, r: int) -> DataFrame:
    """Principal components instead of random directions: (…, p) in the same whole units, so bins and cuts follow as before."""
    from pyspark.ml.feature import PCA
    from pyspark.ml.functions import array_to_vector, vector_to_array

    rows = points.withColumn("features", array_to_vector(F.transform("q", lambda v: v / F.lit(1e6))))
    out = PCA(k=r, inputCol="features", outputCol="pc").fit(rows).transform(rows)
    return out.select(*points.columns, F.transform(vector_to_array("pc"), lambda v: F.floor(v * 1e12 + 0.5)).alias("p"))


# density-based clustering by disjoint sets


def widest_dims(points: DataFrame, k: int) -> list[int]:
    """The ``k`` dims of widest range, where a grid parts most points; the last again if there are fewer, 0 without points."""
    each = points.select(F.posexplode("q").alias("dim", "v")).groupBy("dim").agg((F.max("v") - F.min("v")).alias("range"))
    found = [r["dim"] for r in each.orderBy(F.col("range").desc(), "dim").limit(k).collect()] or [0]
    return found + [found[-1]] * (k - len(found))


def near_pairs(points: DataFrame, eps: int) -> DataFrame:
    """(i, j) of all points within ``eps`` (in thousandths) of each other, themselves too, by neighbouring grid cells.

    Cells have the side eps in the two widest dims, so partners lie in 3 x 3 cells: an equi-join, whose cost is the number of
    points in neighbouring cells.
    """
    side = F.lit(eps * 1000).cast("bigint")
    wide = widest_dims(points, 2)
    cell = lambda k: F.call_function("div", F.get("q", F.lit(wide[k])) + (1 << 50), side)
    a = points.select(F.col("point_id").alias("i"), F.col("q").alias("qi"), cell(0).alias("x"), cell(1).alias("y"))
    steps = F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)])
    b = points.select(F.col("point_id").alias("j"), F.col("q").alias("qj"), cell(0).alias("x"), cell(1).alias("y")).select("j", "qj", "x", "y", F.inline(steps))
    b = b.select("j", "qj", (F.col("x") + F.col("dx")).alias("x"), (F.col("y") + F.col("dy")).alias("y"))
    return a.join(b, ["x", "y"]).where(squared_distance(F.col("qi"), F.col("qj")) <= eps * eps).select("i", "j")


def dbscan_core(points: DataFrame, eps: int, min_pts: int) -> DataFrame:
    """(point_id, neighbours, core): points within eps, itself among them."""
    counts = near_pairs(points, eps).groupBy("i").agg(F.count("*").alias("neighbours"))
    return counts.select(F.col("i").alias("point_id"), "neighbours", (F.col("neighbours") >= min_pts).alias("core"))


def components(nodes: DataFrame, edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root): the least node of each component of symmetric ``edges`` (i, j), by least labels and pointer jumps.

    Each round goes to the checkpoint folder, so plans stay short and a lost executor costs a round at most.
    """
    state = cut_lineage(nodes.select("node", F.col("node").alias("root")))
    for _ in range(max_rounds):
        around = edges.join(state.withColumnRenamed("node", "j"), "j").groupBy("i").agg(F.min("root").alias("low"))
        low = state.join(around, state.node == around.i, "left").select("node", "root", F.least("root", F.coalesce("low", "root")).alias("low"))
        jump = low.select(F.col("node").alias("at"), F.col("low").alias("further"))
        new = cut_lineage(low.join(jump, low.low == jump.at, "left").select("node", "root", F.least("low", F.coalesce("further", "low")).alias("new")))
        if new.where("new <> root").isEmpty():
            return new.select("node", "root")
        state = new.select("node", F.col("new").alias("root"))
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def dbscan(points: DataFrame, eps: int, min_pts: int) -> DataFrame:
    """(point_id, cluster): the least core point of the cluster; border points join their least core neighbour; noise has null.

    All points are compared, block by block: a first pass counts neighbours, a second one links core points by as few pairs as
    join them, so neither pass writes near pairs. Equal points are one row.
    """
    rows = blocks.classes(points)
    at = blocks.placed(rows)
    core = (F.coalesce("neighbours", F.lit(0)) >= min_pts).alias("core")
    marked = cut_lineage(at.join(blocks.neighbours(blocks.packed(at), eps), "rep", "left").select(*at.columns, core))
    links = blocks.core_links(blocks.packed(marked, "core"), eps)
    joined = links.where(F.col("kind") == blocks.LINK).select("i", "j")
    roots = components(marked.where("core").select(F.col("rep").alias("node")), joined.unionByName(joined.select(F.col("j").alias("i"), F.col("i").alias("j"))))
    least = links.where(F.col("kind") == blocks.BORDER).groupBy("i").agg(F.min("j").alias("j"))
    border = least.join(roots, F.col("j") == F.col("node")).select(F.col("i").alias("rep"), F.col("root").alias("cluster"))
    every = roots.select(F.col("node").alias("rep"), F.col("root").alias("cluster")).unionByName(border)
    return blocks.members(points, rows).join(every, "rep", "left").select("point_id", "cluster")


# bottom-up subspace grid


def grid_units_1d(counts: DataFrame, alpha_percent: int = 150) -> DataFrame:
    """(dim, bin, n) of bins that hold more than ``alpha_percent`` of the even share; counts is (dim, bin, n) of all bins."""
    per = counts.groupBy("dim").agg(F.sum("n").alias("m"), F.count("*").alias("bins"))
    return counts.join(per, "dim").where(100 * F.col("n") * F.col("bins") > alpha_percent * F.col("m")).select("dim", "bin", "n")


def grid_units_2d(binned: DataFrame, units: DataFrame, alpha_percent: int = 150, bins: int = 8) -> DataFrame:
    """(dim_a, bin_a, dim_b, bin_b, n): pairs of dense units of two dims that are dense together."""
    rows = binned.select("point_id", F.posexplode("b").alias("dim", "bin")).join(units.select("dim", "bin"), ["dim", "bin"])
    a = rows.select("point_id", F.col("dim").alias("dim_a"), F.col("bin").cast("int").alias("bin_a"))
    b = rows.select("point_id", F.col("dim").alias("dim_b"), F.col("bin").cast("int").alias("bin_b"))
    both = a.join(b, "point_id").where("dim_a < dim_b").groupBy("dim_a", "bin_a", "dim_b", "bin_b").agg(F.count("*").alias("n"))
    total = binned.count()
    return both.where(100 * F.col("n") * bins * bins > F.lit(alpha_percent) * total)


def grid_subspace(binned: DataFrame, counts: DataFrame, alpha_percent: int = 150, bins: int = 8, max_k: int = 3, max_units: int = 20_000) -> DataFrame:
    """(k, unit, n): dense units of 1 to ``max_k`` dims, each level joined from the one below (unit: dim:bin, comma-joined).

    Levels can grow exponentially; beyond ``max_units`` it stops with an error, as the method did not converge here either.
    """
    units = grid_units_1d(counts, alpha_percent)
    total = binned.count()
    rows = binned.select("point_id", F.posexplode("b").alias("dim", "bin")).join(units.select("dim", "bin"), ["dim", "bin"])
    single = cut_lineage(rows.select("point_id", "dim", F.concat_ws(":", "dim", "bin").alias("unit")))
    level = single.select("point_id", F.col("dim").alias("last"), "unit")
    out = units.select(F.lit(1).alias("k"), F.concat_ws(":", "dim", "bin").alias("unit"), "n")
    for k in range(2, max_k + 1):
        wider = level.join(single.withColumnsRenamed({"unit": "more"}), "point_id").where("dim > last").select("point_id", F.col("dim").alias("last"), F.concat_ws(",", "unit", "more").alias("unit"))
        dense = cut_lineage(wider.groupBy("unit").agg(F.count("*").alias("n")).where(100 * F.col("n") * (bins**k) > F.lit(alpha_percent) * total))
        if dense.count() > max_units:
            raise RuntimeError(f"more than {max_units} dense units of {k} dims")
        out = out.unionByName(dense.select(F.lit(k).alias("k"), "unit", "n"))
        level = cut_lineage(wider.join(dense.select("unit"), "unit", "left_semi"))
    return out


# pairwise methods for small data


def density_attract_parent(points: DataFrame, sigma: int, most: int | None = None) -> DataFrame:
    """(point_id, density, parent): points within sigma, and the nearest denser one among them (itself at a peak).

    All pairs are compared block by block in two passes; ``most`` refuses more points than a caller wants to pay for.
    """
    if most is not None:
        _guard(points, most, "density attraction")
    rows = blocks.classes(points)
    at = blocks.placed(rows)
    dense = cut_lineage(at.join(blocks.neighbours(blocks.packed(at), sigma).withColumnRenamed("neighbours", "density"), "rep"))
    up = cut_lineage(dense.select("rep", "density").join(blocks.risen(blocks.packed(dense, "density"), sigma), "rep", "left"))
    # of equal points all but the least have it at no distance, and go further only to a lesser id or a denser point there
    at_hand = F.when(F.col("d") == 0, F.least("rep", "up")).otherwise(F.col("rep"))
    parent = F.when(F.col("point_id") == F.col("rep"), F.coalesce("up", "rep")).otherwise(at_hand)
    return blocks.members(points, rows).join(up, "rep").select("point_id", "density", parent.alias("parent"))


def density_attract(points: DataFrame, sigma: int, min_density: int = 2) -> DataFrame:
    """(point_id, cluster): each point climbs to its peak; peaks of fewer than ``min_density`` neighbours are noise."""
    parents = cut_lineage(density_attract_parent(points, sigma))
    climbed, going = parents.select("point_id", "density", F.col("parent").alias("spot")), True
    while going:  # each round doubles the steps climbed; no path comes back to a point, as each step is denser or to a lesser id
        step = climbed.select(F.col("point_id").alias("at"), F.col("spot").alias("further"))
        new = cut_lineage(climbed.join(step, F.col("spot") == F.col("at")).select("point_id", "density", "spot", "further"))
        going = not new.where("spot <> further").isEmpty()
        climbed = new.select("point_id", "density", F.col("further").alias("spot"))
    peaks = climbed.groupBy("spot").agg(F.min("point_id").alias("root"), F.max("density").alias("top"))
    return climbed.join(peaks, "spot").select("point_id", F.when(F.col("top") >= min_density, F.col("root")).alias("cluster"))


#: Columns beyond those asked for, those of them that start at random, steps at most and the part of the largest value that a residual may have, in scaling.
SPARE, RANDOM, MAX_STEPS, SETTLED = 8, 3, 60, 1e-7


def _started(batches: Iterator[pa.RecordBatch], mix: np.ndarray) -> Iterator[pa.RecordBatch]:
    """(rep, n, y0, ...): mixed coordinates, and random columns beside them."""
    for batch in batches:
        q = batch["q"].flatten().to_numpy().reshape(batch.num_rows, -1) / 1000.0
        y = np.hstack([q @ mix, blocks.columns(batch, "r")])
        yield pa.RecordBatch.from_pydict({"rep": batch["rep"], "n": batch["n"]} | {f"y{j}": y[:, j] for j in range(y.shape[1])})


def _products(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of products of (1, y, z), each row n times."""
    total = 0.0
    for batch in batches:
        each = np.hstack([np.ones((batch.num_rows, 1)), blocks.columns(batch, "y"), blocks.columns(batch, "z")])
        total = total + (batch["n"].to_numpy()[:, None] * each).T @ each
    if np.ndim(total):
        yield pa.RecordBatch.from_pydict({"s": pa.array([total.ravel()], pa.list_(pa.float64()))})


def _residuals(batches: Iterator[pa.RecordBatch], of_y: tuple, of_z: tuple) -> Iterator[pa.RecordBatch]:
    """Sums of squares of (y - shift) turn - (z - shift) turn, each with its own shift and turn, each row n times."""
    for batch in batches:
        gap = np.subtract(*[(blocks.columns(batch, c) - shift) @ turn for c, (shift, turn) in (("y", of_y), ("z", of_z))])
        yield pa.RecordBatch.from_pydict({"s": pa.array([batch["n"].to_numpy() @ gap**2], pa.list_(pa.float64()))})


def _coordinates(batches: Iterator[pa.RecordBatch], shift: np.ndarray, turn: np.ndarray) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        c = (blocks.columns(batch, "y") - shift) @ turn
        yield pa.RecordBatch.from_pydict({"rep": batch["rep"], "c": pa.array(list(c), pa.list_(pa.float64()))})


def _total(table: DataFrame, work: Callable, *shape: int) -> np.ndarray:
    parts = table.mapInArrow(work, "s array<double>").collect()
    return np.sum([r["s"] for r in parts], 0).reshape(shape) if parts else np.zeros(shape)


def _orthogonal(products: np.ndarray) -> np.ndarray:
    """A turn of columns with these products that makes them orthonormal; columns that others give are left out."""
    length = np.sqrt(np.maximum(products.diagonal(), 0))
    some = np.flatnonzero(length > 1e-13 * length.max(initial=0))
    e, turn = np.linalg.eigh(products[np.ix_(some, some)] / np.outer(length[some], length[some]))
    out = np.zeros((len(length), len(some)))
    out[some] = turn / length[some, None]
    return (out / np.sqrt(np.maximum(e, 1e-300)))[:, e > 1e-10]


def scaled(points: DataFrame, dims: int) -> tuple[DataFrame, DataFrame]:
    """Classes of equal points and (rep, c), the coordinates of each in ``dims`` dims, from all pairwise distances.

    The centred matrix is only multiplied by a basis of ``dims`` + SPARE columns until the leading columns stand: the eigenvectors
    that a decomposition of the whole matrix gives. The columns stay in tables; the driver holds their products.
    """
    rows = blocks.classes(points)
    moved = cut_lineage(blocks.about_zero(rows))
    at = blocks.by_dim(moved)
    first = rows.select(F.size("q").alias("dims")).first()
    width, mixed = first["dims"] if first else 0, dims + SPARE - RANDOM
    mix = np.eye(width) if width <= mixed else np.random.default_rng(1).standard_normal((width, mixed))
    chance = {f"r{j}": F.xxhash64("rep", F.lit(j)) / F.lit(2.0**63) for j in range(RANDOM)}
    k = mix.shape[1] + RANDOM
    kinds = lambda c, k: "".join(f", {c}{j} double" for j in range(k))
    state = cut_lineage(moved.withColumns(chance).mapInArrow(partial(_started, mix=mix), f"rep long, n long{kinds('y', k)}"))
    sums = _total(state, _products, 1 + k, 1 + k)
    n, spread = sums[0, 0], lambda s: s[1:, 1:] - np.outer(s[0, 1:], s[0, 1:]) / s[0, 0]
    shift = sums[0, 1:] / max(1.0, n)
    turn = _orthogonal(spread(sums)) if n else np.zeros((k, 0))
    found = state, shift, np.zeros((k, 0))
    for _ in range(MAX_STEPS):
        k, m = turn.shape
        if not m:
            break
        both = cut_lineage(state.join(blocks.times_distances(at, state, shift, turn), "rep"))
        sums = _total(both, _products, 1 + k + m, 1 + k + m)
        products, mean = spread(sums), sums[0, 1 + k :] / n
        # the columns are (y - shift) turn, and the centred matrix times them is (z - mean) / -2
        inner = turn.T @ products[:k, k:] / -2
        w, round_ = np.linalg.eigh((inner + inner.T) / 2)
        lead = slice(max(0, m - dims), None)
        found = state, shift, (turn @ round_)[:, lead] * np.sqrt(np.maximum(w[lead], 0))
        left = _total(both, partial(_residuals, of_y=(shift, (turn @ round_ * w)[:, lead]), of_z=(mean, round_[:, lead] / -2)), -1)
        if np.sqrt(left.max(initial=0)) <= SETTLED * np.abs(w).max():
            break
        further = round_ / -2
        state = both.select("rep", "n", *[F.col(f"z{j}").alias(f"y{j}") for j in range(m)])
        shift, turn = mean, further @ _orthogonal(further.T @ products[k:, k:] @ further)
    state, shift, final = found
    final = np.hstack([np.zeros((len(final), dims - final.shape[1])), final])
    return rows, state.mapInArrow(partial(_coordinates, shift=shift, turn=final), "rep long, c array<double>")


def classical_scaling(points: DataFrame, dims: int) -> tuple[DataFrame, dict[int, list[float]]]:
    """``scaled`` with the coordinates on the driver."""
    rows, coords = scaled(points, dims)
    return rows, {r["rep"]: r["c"] for r in coords.collect()}


def dissimilarity_pipeline(points: DataFrame, dims: int = 3, k: int = 4, most: int | None = None) -> DataFrame:
    """The centralised analysis: all pairwise distances, classical scaling, k-means in the reduced space."""
    if most is not None:
        _guard(points, most, "the dissimilarity matrix")
    rows, coords = scaled(points, dims)
    reduced = coords.select("rep", F.transform("c", lambda v: F.rint(v * 1000).cast("bigint")).alias("q"))
    every = cut_lineage(blocks.members(points, rows).join(reduced, "rep").select("point_id", "q"))
    return kmeans_pp(every, k).select("point_id", "cluster")
