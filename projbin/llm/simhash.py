"""SimHash near-duplicates: 64-bit fingerprints, linked by BK-trees over shards that share bits."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import partial, reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ..session import cut_lineage
from .common import joined_spread, map_columns
from .components import connected_components

SHINGLE, SEED, RADIUS = 4, 42, 4
#: Shards of more distinct fingerprints are split again by their other bits, so many times at most, then searched in chunks.
SHARD_ROWS, LEVELS = 4096, 3


def fingerprint(text: str | None) -> int:
    """The SimHash of the word shingles, unsigned; 0 for a text without words."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if not n:
        return 0
    joined, digest = b" ".join(words), xxhash.xxh64_intdigest
    if n <= SHINGLE:
        return digest(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, n) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: n - SHINGLE + 1].tolist()
    hashes = np.array([digest(joined[s:e], SEED) for s, e in zip(starts, ends[SHINGLE - 1 :].tolist())], np.uint64)
    bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0)
    return int(np.packbits(2 * bits > len(hashes), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp) a row; fp is the fingerprint as a signed 64-bit integer."""

    def setup():
        def row(doc_id, text):
            fp = fingerprint(text)
            return doc_id, fp - (1 << 64) if fp >> 63 else fp

        return row

    return map_columns(docs, ["doc_id", "text"], StructType([StructField("doc_id", LongType()), StructField("fp", LongType())]), setup)


def fingerprint_column(text: Column) -> Column:
    """The fingerprint of ``text`` as a signed 64-bit integer."""

    @F.pandas_udf("long")
    def of(texts: pd.Series) -> pd.Series:
        return pd.Series(np.array([fingerprint(t) for t in texts], np.uint64).view(np.int64))

    return of(text)


class BKTree:
    """Burkhard-Keller tree of distinct 64-bit integers under the Hamming distance.

    A node's children are keyed by their distance to it. ``near`` follows only edges within the radius of
    the query's distance to the node, as the triangle inequality allows.
    """

    def __init__(self) -> None:
        self.root = None

    def near(self, value: int, radius: int) -> list[int]:
        found, todo = [], [self.root] if self.root else []
        while todo:
            own, children = todo.pop()
            d = (own ^ value).bit_count()
            if d <= radius:
                found.append(own)
            if children:
                low, high = d - radius, d + radius
                todo += [child for edge, child in children.items() if low <= edge <= high]
        return found

    def add(self, value: int) -> None:
        if self.root is None:
            self.root = (value, {})
            return
        node = self.root
        while True:
            edge = (node[0] ^ value).bit_count()
            child = node[1].get(edge)
            if child is None:
                node[1][edge] = (value, {})
                return
            node = child


def shard_links(values: Iterable[int], radius: int) -> Iterator[tuple[int, int]]:
    """Links that join the same fingerprints as all pairs within the radius do, one at most a fingerprint."""
    tree, parent = BKTree(), {}

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    for value in values:
        parent[value] = value
        for other in tree.near(value, radius):
            a, b = root(other), root(value)
            if a != b:
                parent[max(a, b)] = min(a, b)
        tree.add(value)
    for value in parent:
        if (top := root(value)) != value:
            yield value, top


def _linked(batches: Iterator[pa.RecordBatch], radius: int) -> Iterator[pa.RecordBatch]:
    """Rows (shard, fp) sorted by shard; a shard may go on in the next batch."""
    shard, values, out = None, [], []
    for batch in batches:
        for key, fp in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            if key != shard:
                if len(values) > 1:
                    out += shard_links(values, radius)
                shard, values = key, []
            values.append(fp & 0xFFFFFFFFFFFFFFFF)
        if len(out) > 10_000:
            yield _links(out)
            out = []
    if len(values) > 1:
        out += shard_links(values, radius)
    yield _links(out)


def _links(pairs: list[tuple[int, int]]) -> pa.RecordBatch:
    columns = [np.array([p[k] for p in pairs], np.uint64).view(np.int64) for k in (0, 1)]
    return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["a", "b"])


def _split(mask: int) -> list[int]:
    """The masks that a shard of fingerprints which agree in ``mask`` is split by: it and each of radius + 1 parts of the other bits."""
    free = [b for b in range(64) if not mask >> b & 1]
    return [mask | sum(1 << b for b in part.tolist()) for part in np.array_split(np.array(free), RADIUS + 1)]


def _masks() -> list[list[int]]:
    """For each level the masks of its shards; those of shard k are split into 5k, 5k + 1, … of the next level."""
    out = [_split(0)]
    while len(out) < LEVELS:
        out.append([m for mask in out[-1] for m in _split(mask)])
    return out


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def sharded(distinct: DataFrame, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """(shard, fp): each fingerprint once for each of its blocks; where a shard is too large, once for each part of it.

    Two fingerprints within the radius agree in one of radius + 1 parts of the bits, whatever bits they agree in already, so each
    level keeps all links. A shard that is too large after the last level is dealt by hash into chunks, and each two chunks of it
    are searched together: no task holds more than twice ``shard_rows`` fingerprints, about.
    """
    out, masks = [], _masks()
    own = distinct.select("fp", F.explode(F.sequence(F.lit(0), F.lit(RADIUS))).alias("path"))
    for level in range(LEVELS):
        key = F.col("fp").bitwiseAND(F.element_at(F.array(*[F.lit(_signed(m)) for m in masks[level]]), F.col("path") + 1))
        own = own.select("fp", "path", key.alias("key"))
        crowded = cut_lineage(own.groupBy("path", "key").agg(F.count("*").alias("n")).where(F.col("n") > shard_rows))
        name = F.concat_ws(":", F.lit(level), "path", "key")
        if crowded.isEmpty():
            out.append(own.select(name.alias("shard"), "fp"))
            break
        out.append(own.join(crowded, ["path", "key"], "left_anti").select(name.alias("shard"), "fp"))
        own = cut_lineage(own.join(crowded, ["path", "key"]))
        if level + 1 < LEVELS:
            own = own.select("fp", F.explode(F.sequence(5 * F.col("path"), 5 * F.col("path") + RADIUS)).alias("path"))
        else:
            chunks = F.ceil(F.col("n") / F.lit(shard_rows)).cast("int")
            dealt = own.withColumn("chunk", F.pmod(F.xxhash64("fp"), chunks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), chunks - 1))).where("chunk <> other")
            out.append(dealt.select(F.concat_ws(":", name, F.least("chunk", "other"), F.greatest("chunk", "other")).alias("shard"), "fp"))
    return reduce(DataFrame.union, out)


def near_components(distinct: DataFrame, radius: int = RADIUS, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """(node, root) for the distinct fingerprints (column fp) that link with another, transitively."""
    if radius > RADIUS:
        raise ValueError(f"the blocks find pairs of up to {RADIUS} differing bits")
    shards = sharded(distinct, shard_rows).repartition("shard").sortWithinPartitions("shard", "fp")
    edges = shards.mapInArrow(partial(_linked, radius=radius), "a long, b long")
    return connected_components(edges)


def near_duplicates(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint, component_id) a row.

    Texts without words (null, empty, only white space) have fingerprint zero and link like any other. Repeated
    rows are repeated. A null doc_id never names a component: a component of null ids only has a null component_id.
    """
    own = cut_lineage(fingerprints(docs))
    nodes = cut_lineage(own.groupBy("fp").agg(F.min("doc_id").alias("first")))
    roots = near_components(nodes.select("fp"))
    placed = nodes.join(roots, nodes.fp == roots.node, "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    placed = cut_lineage(placed)
    named = joined_spread(placed, placed.groupBy("root").agg(F.min("first").alias("component_id")), ["root"], placed.count()).select("fp", "component_id")
    return joined_spread(own, named, ["fp"], own.count()).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose id names their component: one of each group; all columns stay.

    Where an id is repeated, one of its rows stays; rows without an id stay.
    """
    found = cut_lineage(near_duplicates(docs))
    ids = found.where("doc_id = component_id")
    out = docs.join(ids.select("doc_id").distinct(), "doc_id", "left_semi")
    if not ids.groupBy("doc_id").count().where("count > 1").isEmpty():
        out = out.dropDuplicates(["doc_id"])
    return out.unionByName(docs.where("doc_id IS NULL")).select(*docs.columns)
