"""Frames of trajectories: codes, fingerprints, representatives, stability."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import settled


def encode_frames(codes: Column, how: str = "ordinal", kinds: int = 7, scale: int = 1_000_000) -> Column:
    """Codes of a frame as a vector in whole units: ordinal, or a place for each kind of each residue."""
    if how == "ordinal":
        return F.transform(codes, lambda c: c.cast("bigint") * scale)
    return F.flatten(F.transform(codes, lambda c: F.transform(F.sequence(F.lit(0), F.lit(kinds - 1)), lambda k: F.when(k == c, F.lit(scale)).otherwise(F.lit(0)).cast("bigint"))))


def _order(extra: tuple[str, ...] = ()):
    return Window.partitionBy("traj_id", *extra).orderBy("frame")


#: Frames of a trajectory that one task sorts at once; longer trajectories are taken in blocks that hand on what the next needs.
BLOCK_FRAMES = 1 << 14


def _block(frames: int) -> Column:
    return F.call_function("div", F.col("frame"), F.lit(frames).cast("bigint"))


def fingerprint_runs(labels: DataFrame, block_frames: int = BLOCK_FRAMES) -> DataFrame:
    """(traj_id, run, first_frame, last_frame, frames, label) of equal labels in a row.

    A block of frames is compared within itself and with the last label of the block before it, and its runs are numbered on
    from that block's, so a long trajectory is spread over tasks.
    """
    rows = labels.withColumn("block", _block(block_frames))
    whole = Window.partitionBy("traj_id").orderBy("block")
    last = rows.groupBy("traj_id", "block").agg(F.max_by("label", "frame").alias("last")).select("traj_id", "block", F.lag("last").over(whole).alias("earlier"))
    rows = rows.join(last, ["traj_id", "block"])
    before = F.coalesce(F.lag("label").over(_order(("block",))), "earlier")
    rows = rows.withColumn("new", (before.isNull() | (before != F.col("label"))).cast("int"))
    runs = rows.groupBy("traj_id", "block").agg(F.sum("new").alias("own")).select("traj_id", "block", F.coalesce(F.sum("own").over(whole.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("runs_before"))
    rows = rows.withColumn("run", F.sum("new").over(_order(("block",)))).join(runs, ["traj_id", "block"])
    rows = rows.withColumn("run", (F.col("run") + F.col("runs_before")).cast("int"))
    return rows.groupBy("traj_id", "run").agg(F.min("frame").alias("first_frame"), F.max("frame").alias("last_frame"), F.count("*").alias("frames"), F.min("label").alias("label"))


def fingerprint_windows(labels: DataFrame, size: int) -> DataFrame:
    """(traj_id, block, labels): the distinct labels of each block of frames, sorted."""
    block = F.call_function("div", F.col("frame"), F.lit(size).cast("bigint"))
    return labels.groupBy("traj_id", block.alias("block")).agg(F.sort_array(F.collect_set("label")).alias("labels"))


def fingerprint_changes(labels: DataFrame, size: int, min_percent: int = 50) -> DataFrame:
    """(traj_id, block, shared, all): blocks whose labels share less than ``min_percent`` with the block before."""
    rows = fingerprint_windows(labels, size)
    before = F.lag("labels").over(Window.partitionBy("traj_id").orderBy("block"))
    out = rows.withColumn("before", before).where("before IS NOT NULL")
    shared, every = F.size(F.array_intersect("labels", "before")), F.size(F.array_union("labels", "before"))
    return out.select("traj_id", "block", shared.alias("shared"), every.alias("every")).where(100 * F.col("shared") < min_percent * F.col("every"))


def shared_fingerprints(labels: DataFrame, size: int) -> DataFrame:
    """(labels, trajectories): fingerprints that occur in several trajectories."""
    rows = fingerprint_windows(labels, size).select("traj_id", F.array_join("labels", ",").alias("labels")).distinct()
    return rows.groupBy("labels").agg(F.count("*").alias("trajectories")).where("trajectories > 1")


def convergence(labels: DataFrame, size: int) -> DataFrame:
    """(a, b, labels, block_a, block_b): the first common fingerprint of pairs of trajectories, by an equal join on it."""
    first = fingerprint_windows(labels, size).select("traj_id", F.array_join("labels", ",").alias("labels"), "block").groupBy("traj_id", "labels").agg(F.min("block").alias("block"))
    a = first.select(F.col("traj_id").alias("a"), "labels", F.col("block").alias("block_a"))
    b = first.select(F.col("traj_id").alias("b"), "labels", F.col("block").alias("block_b"))
    both = a.join(b, "labels").where("a < b")
    return both.groupBy("a", "b").agg(F.min_by(F.struct("labels", "block_a", "block_b"), F.struct(F.greatest("block_a", "block_b"), "labels")).alias("x")).select("a", "b", "x.*")


def mean_frame(frames: DataFrame) -> DataFrame:
    """(traj_id, mean): coordinate-wise whole means."""
    each = frames.select("traj_id", F.posexplode("q").alias("j", "v")).groupBy("traj_id", "j").agg(F.call_function("div", F.sum("v"), F.count("*")).alias("v"))
    return each.groupBy("traj_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("j", "v"))), lambda x: x["v"]).alias("mean"))


def squared_gap(a: Column, b: Column) -> Column:
    gap = F.zip_with(a, b, lambda x, y: F.call_function("div", x - y, F.lit(1000).cast("bigint")))
    return F.aggregate(gap, F.lit(0).cast("bigint"), lambda s, v: s + v * v)


def mean_distances(frames: DataFrame) -> DataFrame:
    """(traj_id, frame, q, d2): squared distance to the mean frame in thousandths."""
    means = mean_frame(frames)
    # a row for each trajectory
    return frames.join(means, "traj_id").select("traj_id", "frame", "q", squared_gap(F.col("q"), F.col("mean")).alias("d2"))


def pick_representatives(frames: DataFrame, n: int = 20, exponent: float = 2.0, seed: int = 5) -> DataFrame:
    """(traj_id, rep, frame, q): ``n`` frames drawn without replacement, a frame's weight being a power of its distance to the mean.

    Each frame's key is log(u) / weight of a hashed u, and the largest ones win: the same draw on any partitioning.
    """
    d = mean_distances(frames)
    u = (F.conv(F.substring(F.md5(F.concat_ws(":", "frame", F.lit(seed)).cast("binary")), 1, 8), 16, 10).cast("bigint") + 1) / 4294967298.0
    weight = F.pow(F.sqrt("d2") + 1, F.lit(exponent))
    keyed = d.withColumn("key", F.round(F.log(u) / weight * 1e9, 6))
    order = Window.partitionBy("traj_id").orderBy(F.col("key").desc(), "frame")
    # a limit by group: each task keeps n rows a trajectory before anything moves
    return keyed.withColumn("rep", F.row_number().over(order)).where(F.col("rep") <= n).select("traj_id", "rep", "frame", "q")


def rmsd_to_reps(frames: DataFrame, reps: DataFrame, most: int = 10_000) -> DataFrame:
    """(traj_id, frame, rep, d): root mean squared deviation of every frame from every representative of its trajectory."""
    if reps.count() > most:
        raise ValueError(f"more than {most} representatives")
    r = reps.select("traj_id", "rep", F.col("q").alias("rq"))
    rows = frames.join(F.broadcast(r), "traj_id")
    return rows.select("traj_id", "frame", "rep", F.round(F.sqrt(squared_gap(F.col("q"), F.col("rq")) / F.size("q")), 6).alias("d"))


def rep_probability(distances: DataFrame) -> DataFrame:
    """(traj_id, frame, rep, pr): inverse distances over their sum; where some are zero, those share all of it."""
    w = Window.partitionBy("traj_id", "frame")
    zeros = F.sum((F.col("d") == 0).cast("int")).over(w)
    inverse = F.when(F.col("d") > 0, 1 / F.col("d")).otherwise(F.lit(0.0))
    rows = distances.withColumns({"zeros": zeros, "inverse": inverse, "total": F.sum(F.round(inverse * 1e12, 0).cast("decimal(38,0)")).over(w).cast("double") / 1e12})
    pr = F.when(F.col("zeros") > 0, (F.col("d") == 0).cast("double") / F.col("zeros")).otherwise(F.col("inverse") / F.nullif(F.col("total"), F.lit(0.0)))
    return rows.select("traj_id", "frame", "rep", F.round(pr, 6).alias("pr"))


def numbered(rows: DataFrame, block_frames: int) -> DataFrame:
    """``rows`` of (traj_id, rep, frame, ...) with ``place``: 0, 1, … by frame in each trajectory and representative, counted by blocks."""
    rows = rows.withColumn("block", _block(block_frames))
    own = Window.partitionBy("traj_id", "rep", "block").orderBy("frame")
    whole = Window.partitionBy("traj_id", "rep").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    counts = rows.groupBy("traj_id", "rep", "block").agg(F.count("*").alias("n")).select("traj_id", "rep", "block", F.coalesce(F.sum("n").over(whole), F.lit(0)).alias("earlier"))
    out = rows.withColumn("place", F.row_number().over(own)).join(counts, ["traj_id", "rep", "block"])
    return out.withColumn("place", F.col("earlier") + F.col("place") - 1).drop("block", "earlier")


def hdr_score(probabilities: DataFrame, window: int = 100, mass_percent: int = 70, block_frames: int = BLOCK_FRAMES) -> DataFrame:
    """(traj_id, frame, rep, score): middle of the shortest range that holds the share of the last ``window`` probabilities.

    Windows are taken in blocks of ``block_frames`` with the ``window`` - 1 places before them, so no trajectory is one task's.
    """
    cut = in_blocks(numbered(probabilities.select("traj_id", "frame", "rep", "pr"), block_frames), max(block_frames, window), window - 1, "place")
    last = Window.partitionBy("traj_id", "rep", "block").orderBy("place").rowsBetween(-(window - 1), 0)
    # whole millionths, so that equal widths are equal
    units = cut.withColumn("raw", F.collect_list(F.round(F.col("pr") * 1e6).cast("bigint")).over(last)).where("NOT lead_in").select("traj_id", "frame", "rep", "raw")
    rows = settled(units, v=F.sort_array("raw"))
    k = F.greatest(F.lit(1), F.ceil(F.size("v") * mass_percent / 100).cast("int"))
    rows = settled(rows, k=k)
    ranges = F.transform(F.sequence(F.lit(0), F.size("v") - F.col("k")), lambda i: F.struct((F.get("v", i + F.col("k") - 1) - F.get("v", i)).alias("width"), i.alias("i")))
    rows = settled(rows, best=F.array_min(ranges)["i"])
    middle = (F.get("v", F.col("best")) + F.get("v", F.col("best") + F.col("k") - 1)) / 2e6
    return rows.select("traj_id", "frame", "rep", F.round(middle, 7).alias("score"))


def in_blocks(frames: DataFrame, block: int, overlap: int = 99, by: str = "frame") -> DataFrame:
    """Split long trajectories: each block also gets the ``overlap`` frames before it (``lead_in``), so windows are whole.
    ``by`` counts frames without gaps; ``overlap`` is less than ``block``.

    Use ``traj_id`` with ``block`` as the trajectory and drop the rows of ``lead_in`` after the window functions.
    """
    own = F.call_function("div", F.col(by).cast("bigint"), F.lit(block).cast("bigint"))
    late = F.pmod(by, F.lit(block)) >= block - overlap
    places = F.when(late, F.array(F.struct(own.alias("block"), F.lit(False).alias("lead_in")), F.struct((own + 1).alias("block"), F.lit(True).alias("lead_in")))).otherwise(F.array(F.struct(own.alias("block"), F.lit(False).alias("lead_in"))))
    return frames.select("*", F.inline(places))


def stability(scores: DataFrame, w: float = 0.005) -> DataFrame:
    """(traj_id, frame, stable_rep, gap): the best representative where it leads the next by ``w`` at least, else null."""
    order = Window.partitionBy("traj_id", "frame").orderBy(F.col("score").desc(), "rep")
    ranked = scores.withColumn("k", F.row_number().over(order)).where("k <= 2")
    top = ranked.groupBy("traj_id", "frame").agg(F.max(F.when(F.col("k") == 1, F.col("rep"))).alias("rep"), F.round(F.max(F.when(F.col("k") == 1, F.col("score"))) - F.coalesce(F.max(F.when(F.col("k") == 2, F.col("score"))), F.lit(0.0)), 7).alias("gap"))
    return top.select("traj_id", "frame", F.when(F.col("gap") >= w, F.col("rep")).alias("stable_rep"), "gap")


def stable_segments(stable: DataFrame, min_frames: int = 5) -> DataFrame:
    """(traj_id, first_frame, last_frame, rep): runs of frames with the same stable representative."""
    rows = stable.select("traj_id", "frame", F.coalesce("stable_rep", F.lit(-1)).alias("label"))
    runs = fingerprint_runs(rows).where((F.col("label") >= 0) & (F.col("frames") >= min_frames))
    return runs.select("traj_id", "first_frame", "last_frame", F.col("label").alias("rep"))


def in_segments(labels: DataFrame, segments: DataFrame, block: int = 64) -> DataFrame:
    """Frames with the segment that holds them, by an equal join on blocks of frames and the exact range after it."""
    blocks = F.explode(F.sequence(F.call_function("div", F.col("first_frame"), F.lit(block).cast("bigint")), F.call_function("div", F.col("last_frame"), F.lit(block).cast("bigint"))))
    wide = segments.select("*", blocks.alias("block"))
    rows = labels.withColumn("block", F.call_function("div", F.col("frame"), F.lit(block).cast("bigint")))
    return rows.join(wide, ["traj_id", "block"]).where("frame BETWEEN first_frame AND last_frame").drop("block")


def segment_agreement(labels: DataFrame, segments: DataFrame) -> DataFrame:
    """Contingency of frame labels and stable segments, for ``pair_prf``: (truth, label, n)."""
    inside = in_segments(labels, segments)
    return inside.groupBy(F.concat_ws(":", "traj_id", "first_frame").alias("truth"), "label").agg(F.count("*").alias("n"))


def profile(trajectories: DataFrame) -> DataFrame:
    """(measure, mean, sd, least, most) of residues and frames over trajectories (traj_id, residues, frames)."""
    rows = trajectories.select(F.inline(F.array(F.struct(F.lit("residues").alias("measure"), F.col("residues").cast("double").alias("v")), F.struct(F.lit("frames").alias("measure"), F.col("frames").cast("double").alias("v")))))
    return rows.groupBy("measure").agg(F.round(F.avg("v"), 6).alias("mean"), F.round(F.stddev_samp("v"), 6).alias("sd"), F.min("v").alias("least"), F.max("v").alias("most"))
