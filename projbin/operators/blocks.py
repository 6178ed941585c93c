"""All pairs of points, exactly and in bounded memory: equal points are one row, rows lie in blocks, a task takes two blocks at a time."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.matrix import long_array
from ..session import cut_lineage

#: A block holds so many rows and bytes of coordinates at most (by a sampled range, so about so many).
BLOCK_ROWS, BLOCK_BYTES = 4096, 4 << 20
#: Pairs that a task compares at once, and tasks of one pass at most.
TILE, MAX_TASKS = 1 << 21, 4096
LINK, BORDER = 0, 1


def whole(points: DataFrame) -> DataFrame:
    """Points with all coordinates; others have no distance to any point."""
    return points.where(F.col("q").isNotNull() & ~F.exists("q", F.isnull))


def classes(points: DataFrame) -> DataFrame:
    """(rep, n, q): equal points as one row with their least id and their number."""
    return cut_lineage(whole(points).groupBy("q").agg(F.min("point_id").alias("rep"), F.count("*").alias("n")).select("rep", "n", "q"))


def members(points: DataFrame, rows: DataFrame) -> DataFrame:
    """(point_id, rep) of every point; a point without a class has none."""
    return points.select("point_id", "q").join(rows.select("rep", "q"), "q", "left").select("point_id", "rep")


def placed(rows: DataFrame) -> DataFrame:
    """``rows`` with ``block``, near rows together: tiles of the two widest dims, cut where a tile is full."""
    n = rows.count()
    first = rows.select(F.size("q").alias("n")).first()
    per = max(64, min(BLOCK_ROWS, BLOCK_BYTES // (8 * max(1, first["n"] if first else 1))))
    parts = -(-max(1, n) // per)
    if parts == 1:
        return cut_lineage(rows.withColumns({"block": F.lit(0), "x": F.lit(0).cast("bigint"), "y": F.lit(0).cast("bigint")}))
    each = rows.select(F.posexplode("q").alias("dim", "v")).groupBy("dim").agg(F.min("v").alias("lo"), F.max("v").alias("hi"))
    wide = each.orderBy((F.col("hi") - F.col("lo")).desc(), "dim").limit(2).collect()
    a, b = wide[0], wide[-1]
    side = (a["hi"] - a["lo"]) // max(1, round(parts**0.5)) + 1
    rows = rows.withColumns({"x": F.get("q", F.lit(a["dim"])), "y": F.get("q", F.lit(b["dim"]))})
    strip = F.call_function("div", F.col("x") - F.lit(a["lo"]), F.lit(side).cast("bigint"))
    return cut_lineage(rows.repartitionByRange(parts, strip, F.col("y"), F.col("rep")).withColumn("block", F.spark_partition_id()))


def packed(rows: DataFrame, *more: str) -> DataFrame:
    """One row for each block: its ids, numbers, coordinates in a row and ``more`` columns as arrays, and its ends in two dims."""
    names = ["rep", "n", *more]
    ends = [F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1")]
    out = rows.groupBy("block").agg(F.collect_list(F.struct(*names, "q")).alias("r"), *ends)
    arrays = [F.col("r")[c].alias(c) for c in names]
    return cut_lineage(out.select("block", "x0", "x1", "y0", "y1", *arrays, F.flatten(F.col("r")["q"]).alias("q")))


def on_pairs(blocks: DataFrame, work: Callable[[dict, dict], dict[str, np.ndarray]], schema: str, reach: int | None = None) -> DataFrame:
    """Rows that ``work`` gives for each two blocks, each pair once and a block with itself.

    ``reach``: blocks whose ends lie farther apart (in thousandths) have no near points and are left out.
    """
    ends = ["block", "x0", "x1", "y0", "y1"]
    a, b = (blocks.select([F.col(c).alias(f"{s}_{c}") for c in ends]) for s in "ab")
    pairs = a.join(b, F.col("a_block") <= F.col("b_block"))
    if reach is not None:
        apart: Callable[[str], Column] = lambda d: F.greatest(F.col(f"a_{d}0") - F.col(f"b_{d}1"), F.col(f"b_{d}0") - F.col(f"a_{d}1")) > (reach + 1) * 1000
        pairs = pairs.where(~apart("x") & ~apart("y"))
    pairs = cut_lineage(pairs.select("a_block", "b_block"))
    tasks = max(1, min(pairs.count(), MAX_TASKS))
    rest = [c for c in blocks.columns if c not in ends]
    own = lambda s: blocks.select([F.col(c).alias(f"{s}_{c}") for c in ["block", *rest]])
    rows = pairs.join(own("a"), "a_block").join(own("b"), "b_block").repartition(tasks, "a_block", "b_block")
    return rows.mapInArrow(partial(_worked, work=work, names=rest), schema)


def _worked(batches: Iterator[pa.RecordBatch], work, names: list[str]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(batch.num_rows):
            sides = []
            for s in "ab":
                side = {c: batch.column(batch.schema.get_field_index(f"{s}_{c}"))[k].values.to_numpy(zero_copy_only=False) for c in names}
                side["q"] = side["q"].reshape(len(side["rep"]), -1)
                sides.append(side | {"block": batch.column(batch.schema.get_field_index(f"{s}_block"))[k].as_py()})
            out = work(*sides)
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in out.values()], names=list(out))


# distances: whole thousandths of each coordinate's gap, squared and summed, as ``squared_distance`` has them


def exact(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    gap = np.abs(a - b) // 1000
    return (gap * gap).sum(-1)


def near_tiles(x: np.ndarray, y: np.ndarray, reach: int) -> Iterator[tuple[int, np.ndarray]]:
    """(first row, near) for some rows of ``x`` at a time.

    The distance of whole thousandths is less than the real one by the root of the dims at most, so products of matrices settle
    all pairs but those of a thin shell, which are compared in whole numbers.
    """
    dims = x.shape[1]
    mid = x.mean(0).round()
    p, r = (x - mid) / 1000.0, (y - mid) / 1000.0
    pp, rr = (p * p).sum(1), (r * r).sum(1)
    slack = 1e-9 * (pp.max(initial=0) + rr.max(initial=0)) + 1e-6
    sure, never = reach**2 - slack, (reach + dims**0.5) ** 2 + slack
    step, chunk = max(1, TILE // max(1, len(y))), max(1, TILE // dims)
    for s in range(0, len(x), step):
        d = p[s : s + step] @ (-2.0 * r.T)
        d += pp[s : s + step, None]
        d += rr
        near = d <= sure
        i, j = np.nonzero((d <= never) & ~near)
        for c in range(0, len(i), chunk):
            u, v = i[c : c + chunk], j[c : c + chunk]
            near[u, v] = exact(x[s + u], y[v]) <= reach**2
        yield s, near


def _counted(a: dict, b: dict, reach: int) -> dict[str, np.ndarray]:
    """(rep, neighbours) that two blocks give each other, equal points by their number."""
    mine, other = np.zeros(len(a["rep"])), np.zeros(len(b["rep"]))
    na, nb = a["n"].astype(np.float64), b["n"].astype(np.float64)
    for s, near in near_tiles(a["q"], b["q"], reach):
        near = near.astype(np.float64)
        mine[s : s + len(near)] = near @ nb
        other += na[s : s + len(near)] @ near
    ids, n = (a["rep"], mine) if a["block"] == b["block"] else (np.concatenate([a["rep"], b["rep"]]), np.concatenate([mine, other]))
    return {"rep": ids[n > 0], "neighbours": n[n > 0].astype(np.int64)}


def neighbours(blocks: DataFrame, reach: int) -> DataFrame:
    """(rep, neighbours): points within ``reach`` of each row, itself and its equals among them."""
    parts = on_pairs(blocks, partial(_counted, reach=reach), "rep long, neighbours long", reach)
    return cut_lineage(parts.groupBy("rep").agg(F.sum("neighbours").alias("neighbours")))


def _forest(near: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[list, list]:
    """Links (i, j) that join all that ``near`` joins: each row or column is reached once, from the first row of its part."""
    left, right, turned = np.zeros(len(x), bool), np.zeros(len(y), bool), np.ascontiguousarray(near.T)
    i, j = [], []
    for s in np.flatnonzero(near.any(1)):
        if left[s]:
            continue
        left[s] = True
        rows = np.array([s])
        while len(rows):
            columns = np.flatnonzero(near[rows].any(0) & ~right)
            right[columns] = True
            rows = np.flatnonzero(turned[columns].any(0) & ~left)
            left[rows] = True
            j += [y[columns], x[rows]]
            i.append(np.full(len(columns) + len(rows), x[s]))
    return i, j


def _linked(a: dict, b: dict, reach: int) -> dict[str, np.ndarray]:
    """(kind, i, j): links of core rows, and for the others the least core row that is near."""
    near = np.zeros((len(a["rep"]), len(b["rep"])), bool)
    for s, part in near_tiles(a["q"], b["q"], reach):
        near[s : s + len(part)] = part
    ca, cb = a["core"].astype(bool), b["core"].astype(bool)
    i, j = _forest(near[ca][:, cb], a["rep"][ca], b["rep"][cb])
    i, j = (np.concatenate([np.empty(0, np.int64), *v]) for v in (i, j))
    kinds = [np.full(len(i), LINK)]
    for u, v, at, core, m in ((a, b, ~ca, cb, near), (b, a, ~cb, ca, near.T))[: 1 if a["block"] == b["block"] else 2]:
        m = m[at][:, core]
        hit = m.any(1)
        low = np.where(m[hit], v["rep"][core], np.iinfo(np.int64).max).min(1, initial=np.iinfo(np.int64).max)
        i, j = np.concatenate([i, u["rep"][at][hit]]), np.concatenate([j, low])
        kinds.append(np.full(int(hit.sum()), BORDER))
    return {"kind": np.concatenate(kinds).astype(np.int32), "i": i, "j": j}


def core_links(blocks: DataFrame, reach: int) -> DataFrame:
    """(kind, i, j) over blocks with ``core``: links that join the core rows as all near pairs would, and border rows with a core row."""
    return cut_lineage(on_pairs(blocks, partial(_linked, reach=reach), "kind int, i long, j long", reach).where("i <> j"))


def _risen(a: dict, b: dict, reach: int) -> dict[str, np.ndarray]:
    """(i, d, j): for each row the nearest denser row of the other block, equal distances by the least id; equal densities go to the lesser id."""
    sides = [(a, b)] if a["block"] == b["block"] else [(a, b), (b, a)]
    ids, dist, to = [], [], []
    for u, v in sides:
        for s, near in near_tiles(u["q"], v["q"], reach):
            e = s + len(near)
            more = v["density"] > u["density"][s:e, None]
            more |= (v["density"] == u["density"][s:e, None]) & (v["rep"] < u["rep"][s:e, None])
            i, j = np.nonzero(near & more)
            if not len(i):
                continue
            chunk = max(1, TILE // u["q"].shape[1])
            d = np.concatenate([exact(u["q"][s + i[c : c + chunk]], v["q"][j[c : c + chunk]]) for c in range(0, len(i), chunk)])
            at = np.flatnonzero(np.r_[True, i[1:] != i[:-1]])
            low = np.minimum.reduceat(d, at)
            least = d == np.repeat(low, np.diff(np.r_[at, len(d)]))
            ids.append(u["rep"][s + i[at]])
            dist.append(low)
            to.append(np.minimum.reduceat(np.where(least, v["rep"][j], np.iinfo(np.int64).max), at))
    return {k: np.concatenate([np.empty(0, np.int64), *v]) for k, v in (("i", ids), ("d", dist), ("j", to))}


def risen(blocks: DataFrame, reach: int) -> DataFrame:
    """(rep, d, up) over blocks with ``density``: the nearest denser row within ``reach``; a row at a peak is left out."""
    each = on_pairs(blocks, partial(_risen, reach=reach), "i long, d long, j long", reach)
    return each.groupBy(F.col("i").alias("rep")).agg(F.min(F.struct("d", "j")).alias("up")).select("rep", F.col("up.d").alias("d"), F.col("up.j").alias("up"))


# the matrix of all squared distances times a few columns, without the pairs
#
# With x = 1000 a + r, whole thousandths of the gap of a pair in one dim are the gap of the a, less one if the larger x has the lesser
# r. So the square is (a - a')**2, which sums of columns give, and a correction for such pairs, which sums of columns over the points
# below (or above) in x and above (or below) in r give: chunks in the order of x hand on sums for each r, and a chunk sorts its own.

#: Rows that are compared with each other directly, and pieces that the sums for each r are dealt in.
NEAR_ROWS, PIECES = 64, 8


def about_zero(rows: DataFrame) -> DataFrame:
    """``rows`` moved by whole thousandths, which no distance sees, so that sums of products keep their last digits."""
    mean = rows.select(F.posexplode("q").alias("dim", "x")).groupBy("dim").agg(F.floor(F.avg("x") / 1000).cast("bigint").alias("a")).orderBy("dim")
    return rows.withColumn("q", F.zip_with("q", long_array([1000 * r["a"] for r in mean.collect()]), lambda x, m: x - m))


def by_dim(rows: DataFrame) -> DataFrame:
    """(rep, dim, part, x): coordinates of each dim in chunks of about 2 BLOCK_ROWS, in the order of ``part``."""
    each = rows.select("rep", F.posexplode("q").alias("dim", "x"))
    parts = max(1, -(-each.count() // (2 * BLOCK_ROWS)))
    return cut_lineage(each.repartitionByRange(parts, "dim", "x", "rep").withColumn("part", F.spark_partition_id()))


def columns(table: pa.Table | pa.RecordBatch, letter: str) -> np.ndarray:
    """The columns ``letter``0, ``letter``1, ... as a matrix."""
    names = sorted((c for c in table.schema.names if c[0] == letter and c[1:].isdigit()), key=lambda c: int(c[1:]))
    return np.stack([table[c].to_numpy() for c in names], 1) if names else np.empty((table.num_rows, 0))


def _sums_beside(r: np.ndarray, u: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of rows in the order of x: sums of ``u`` over the earlier ones of larger r, and over the later ones of lesser r."""
    m, width = u.shape
    groups = -(-m // NEAR_ROWS)
    rr, uu = np.zeros(groups * NEAR_ROWS, np.int64), np.zeros((groups * NEAR_ROWS, width))
    rr[:m], uu[:m] = r, u
    near = rr.reshape(groups, NEAR_ROWS)
    above = (near[:, None, :] > near[:, :, None]) & np.tri(NEAR_ROWS, k=-1, dtype=bool)
    tiles = uu.reshape(groups, NEAR_ROWS, width)
    up = (above.astype(np.float64) @ tiles).reshape(-1, width)
    down = (above.transpose(0, 2, 1).astype(np.float64) @ tiles).reshape(-1, width)
    place, size = np.arange(len(rr)), NEAR_ROWS
    while size < m:
        group, right = place // (2 * size), (place // size) % 2 == 1
        order = np.argsort((group * 1000 + 999 - rr) * 2 + ~right, kind="stable")  # by falling r, of equals the right half first
        right, at, sorted_u = right[order], order // (2 * size), uu[order]
        first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])[at]
        total = np.cumsum(np.vstack([np.zeros(width), np.where(right[:, None], 0.0, sorted_u)]), 0)
        up[order[right]] += (total[:-1] - total[first])[right]
        total = np.cumsum(np.vstack([np.zeros(width), np.where(right[:, None], sorted_u, 0.0)]), 0)
        last = np.r_[np.flatnonzero(at[1:] != at[:-1]) + 1, len(at)][at]
        down[order[~right]] += (total[last] - total[1:])[~right]
        size *= 2
    return up[:m], down[:m]


def _joined(a: np.ndarray, every: np.ndarray, up: np.ndarray, down: np.ndarray) -> np.ndarray:
    """Distances times columns, less the sum of a**2 times each column, from sums of (columns, a times columns): of all, above and below in r."""
    k = up.shape[1] // 2
    a = a[:, None].astype(np.float64)
    whole = a * a * every[:k] - 2 * a * every[k:]
    return whole + (1 - 2 * a) * up[:, :k] + 2 * up[:, k:] + (1 + 2 * a) * down[:, :k] - 2 * down[:, k:]


def _flat(m: np.ndarray) -> pa.Array:
    return pa.array([m.ravel()], pa.list_(pa.float64()))


def _within(table: pa.Table, shift: np.ndarray, turn: np.ndarray) -> pa.Table:
    """One row of a chunk: its points, what they give each other, and sums for each r."""
    x = table["x"].to_numpy()
    order = np.argsort(x, kind="stable")
    x, a, r = x[order], x[order] // 1000, x[order] % 1000
    w = table["n"].to_numpy()[order, None] * ((columns(table, "y")[order] - shift) @ turn)
    u = np.hstack([w, a[:, None] * w])
    z = _joined(a, u.sum(0), *_sums_beside(r, u))
    by_r = np.argsort(r, kind="stable")
    some = np.flatnonzero(np.r_[True, np.diff(r[by_r]) > 0])
    sums = np.zeros((1000, u.shape[1]))
    sums[r[by_r][some]] = np.add.reduceat(u[by_r], some)
    one = {c: pa.array([table[c][0].as_py()], pa.int32()) for c in ("dim", "part")}
    one |= {c: pa.array([v], pa.list_(pa.int64())) for c, v in (("reps", table["rep"].to_numpy()[order]), ("x", x))}
    pieces = pa.array([[p.ravel() for p in np.array_split(sums, PIECES)]], pa.list_(pa.list_(pa.float64())))
    return pa.table(one | {"z": _flat(z), "sums": pieces})


def _handed_on(table: pa.Table) -> pa.Table:
    """For each chunk of a dim the sums of the chunks before it and after it."""
    table = table.sort_by("part")
    own = table["sums"].combine_chunks().flatten().to_numpy().reshape(table.num_rows, -1)
    none = np.zeros((1, own.shape[1]))
    before = np.vstack([none, np.cumsum(own[:-1], 0)])
    after = np.vstack([np.cumsum(own[:0:-1], 0)[::-1], none])
    ends = np.arange(0, own.size + 1, own.shape[1], dtype=np.int32)
    lists = {c: pa.ListArray.from_arrays(ends, v.ravel()) for c, v in (("before", before), ("after", after))}
    return pa.table({c: table[c] for c in ("dim", "part", "piece")} | lists)


def _across(chunk: pa.Table, sums: pa.Table) -> pa.Table:
    """(rep, z0, ...): what the points of a chunk get from it and from the chunks before and after."""
    x, z = (chunk[c][0].values.to_numpy() for c in ("x", "z"))
    z = z.reshape(len(x), -1)
    k = z.shape[1]
    sums = sums.sort_by("piece")
    before, after = (sums[c].combine_chunks().flatten().to_numpy().reshape(1000, 2 * k) for c in ("before", "after"))
    r, none = x % 1000, np.zeros((1, 2 * k))
    up = np.vstack([np.cumsum(before[:0:-1], 0)[::-1], none])[r]
    down = np.vstack([none, np.cumsum(after[:-1], 0)])[r]
    z = z + _joined(x // 1000, before.sum(0) + after.sum(0), up, down)
    return pa.table({"rep": chunk["reps"][0].values} | {f"z{j}": z[:, j] for j in range(k)})


def times_distances(at: DataFrame, rows: DataFrame, shift: np.ndarray, turn: np.ndarray) -> DataFrame:
    """(rep, z0, ...): all squared distances times n (y - shift) turn, but for a constant in each column.

    ``at`` is ``by_dim``'s, ``rows`` has (rep, n, y0, ...).
    """
    k = turn.shape[1]
    kinds = "dim int, part int, reps array<long>, x array<long>, z array<double>, sums array<array<double>>"
    chunks = cut_lineage(at.join(rows, "rep").groupBy("dim", "part").applyInArrow(lambda t: _within(t, shift, turn), kinds))
    pieces = chunks.select("dim", "part", F.posexplode("sums").alias("piece", "sums"))
    kinds = "dim int, part int, piece int, before array<double>, after array<double>"
    handed = pieces.groupBy("dim", "piece").applyInArrow(_handed_on, kinds)
    both = chunks.drop("sums").groupBy("dim", "part").cogroup(handed.groupBy("dim", "part"))
    each = both.applyInArrow(_across, ", ".join(["rep long", *[f"z{j} double" for j in range(k)]]))
    return each.groupBy("rep").agg(*[F.sum(f"z{j}").alias(f"z{j}") for j in range(k)])
