"""Sharding: best-fit-decreasing bin packing of indivisible groups through a balanced tree of bins."""

from __future__ import annotations

from collections.abc import Iterable

import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut_lineage

#: Rows or groups numbered by one task.
SLOT_ROWS = 20_000
#: The capacity grows by 1 / CAPACITY_STEPS of the even share until the shards suffice.
CAPACITY_STEPS = 4096
#: Groups of more than this part of all rows meet their shard by a broadcast of at most so many groups, all others by a join.
HEAVY = 2048
#: Classes of equal size that are broadcast at most; more are joined.
BROADCAST_CLASSES = 500_000

class CapacityTree:
    """A treap of (remaining capacity, bin); priorities are hashes of the bin, so its shape is the same each time."""

    def __init__(self) -> None:
        self.root = None

    @staticmethod
    def _rank(key: tuple[int, int]) -> int:
        return xxhash.xxh64_intdigest(b"%d" % key[1])

    def _split(self, node, key):
        if node is None:
            return None, None
        own, left, right = node
        if own < key:
            low, high = self._split(right, key)
            return (own, left, low), high
        low, high = self._split(left, key)
        return low, (own, high, right)

    def _merge(self, a, b):
        if a is None or b is None:
            return a or b
        if self._rank(a[0]) > self._rank(b[0]):
            return a[0], a[1], self._merge(a[2], b)
        return b[0], self._merge(a, b[1]), b[2]

    def add(self, key: tuple[int, int]) -> None:
        low, high = self._split(self.root, key)
        self.root = self._merge(self._merge(low, (key, None, None)), high)

    def take(self, size: int) -> tuple[int, int] | None:
        """Remove and return the entry of the least remaining capacity that holds ``size``."""
        node, best = self.root, None
        while node:
            if node[0][0] >= size:
                best, node = node[0], node[1]
            else:
                node = node[2]
        if best is not None:
            low, high = self._split(self.root, best)
            _, high = self._split(high, (best[0], best[1] + 1))
            self.root = self._merge(low, high)
        return best


#: Of a class of equal sizes: (shard, how many of its items go there), in order.
Places = list[tuple[int, int]]


def best_fit_decreasing(classes: Iterable[tuple[int, int]], capacity: int) -> dict[int, Places]:
    """Bins of the items of each (size, how many): largest first, each into the tightest bin that has room, else into a new bin.

    The bin that an item went into stays the tightest for the next of its size while it has room, so a class is placed by as many
    steps as it fills bins, with the result of one item after the other. An item above the capacity gets a bin of its own.
    """
    tree, placed, bins = CapacityTree(), {}, 0
    for size, count in sorted(classes, reverse=True):
        own: Places = []
        while count:
            spot = tree.take(size)
            if spot is None:
                spot, bins = (max(capacity, size), bins), bins + 1
            n = min(count, spot[0] // size)
            own.append((spot[1], n))
            tree.add((spot[0] - n * size, spot[1]))
            count -= n
        placed[size] = own
    return placed


def pack_into(classes: list[tuple[int, int]], shards: int) -> dict[int, Places]:
    """The packing of least capacity, in steps from the even share, that takes no more than ``shards`` bins."""
    total, largest = sum(s * n for s, n in classes), max((s for s, _ in classes), default=0)
    step = max(1, total // (shards * CAPACITY_STEPS))
    capacity = max(-(-total // shards), largest)
    while True:
        placed = best_fit_decreasing(classes, capacity)
        if len({b for own in placed.values() for b, _ in own}) <= shards:
            return placed
        capacity += step
        step += step // 4


def _numbered(df: DataFrame, keys: list[str], lots: int, spread: list[str], order: list[str], name: str) -> DataFrame:
    """``df`` with ``name``: 0, 1, … within ``keys``; rows are dealt to ``lots`` by a hash of ``spread``, so no key lands in one task."""
    dealt = df.withColumn("lot", F.pmod(F.xxhash64(*spread), F.lit(lots)))
    counts = dealt.groupBy(*keys, "lot").agg(F.count("*").alias("lot_rows"))
    before = F.coalesce(F.sum("lot_rows").over(Window.partitionBy(*keys).orderBy("lot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rank = F.row_number().over(Window.partitionBy(*keys, "lot").orderBy(*order))
    placed = dealt.withColumn("rank", rank).join(counts.select(*keys, "lot", before.alias("before")), [*keys, "lot"])
    return placed.withColumn(name, (F.col("before") + F.col("rank") - 1).cast("long")).drop("lot", "rank", "before")


def shard_documents(docs: DataFrame, shards: int = 8) -> DataFrame:
    """Every row gets a shard (law ``bytes``) and a gapless slot in it.

    Rows of equal text form a group that stays together; only a group that is larger than an even share of all bytes, which no
    shard can hold at near equal sizes, comes in the fewest pieces that fit one. All groups and pieces go by size: the driver
    packs classes of equal size, whose number is below the square root of twice all bytes, and each group takes its shard by its
    rank in its class. Null text counts as empty: size 1 and CRC 0; repeated rows are rows of their own, numbered in the order in
    which they were read. An empty table gives an empty result. Text travels in no shuffle.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(
        "doc_id", (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("text_hash"), F.monotonically_increasing_id().alias("row"),
    )
    rows = cut_lineage(rows)
    n, total = rows.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    share = max(1, -(-total // shards))
    group = ["text_hash", "text_crc32", "size"]
    groups = cut_lineage(rows.groupBy(*group).agg(F.count("*").alias("copies")))
    above = groups.where(F.col("copies") * F.col("size") > share).collect()
    if above:  # fewer than ``shards`` groups
        known = spark.createDataFrame([(*g[:3], -(-g["copies"] * g["size"] // share)) for g in above], "text_hash long, text_crc32 long, size long, pieces long")
        split = rows.join(F.broadcast(known), group, "left")
        rows = split.withColumn("piece", F.coalesce(F.pmod(F.xxhash64("row"), "pieces"), F.lit(0))).drop("pieces")
        groups = rows.groupBy(*group, "piece").agg(F.count("*").alias("copies"))
    else:
        rows, groups = rows.withColumn("piece", F.lit(0).cast("long")), groups.withColumn("piece", F.lit(0).cast("long"))
    items = groups.withColumn("bytes", F.col("copies") * F.col("size"))
    classes = [tuple(r) for r in items.groupBy("bytes").agg(F.count("*")).collect()]
    n_items = sum(c for _, c in classes)
    found = [(size, [b for b, _ in own], [m for _, m in own]) for size, own in pack_into(classes, shards).items()]
    table = spark.createDataFrame(found, "bytes long, bins array<int>, takes array<long>")
    ranked = _numbered(items, ["bytes"], max(1, -(-n_items // SLOT_ROWS)), [*group, "piece"], [*group, "piece"], "rank_in_class")
    placed = ranked.join(F.broadcast(table) if len(found) <= BROADCAST_CLASSES else table, "bytes")
    upto = F.transform("takes", lambda x, k: F.aggregate(F.slice("takes", F.lit(1), k + 1), F.lit(0).cast("long"), lambda a, v: a + v))
    bin_of = F.get("bins", F.size(F.filter(upto, lambda x: x <= F.col("rank_in_class"))))
    key = [*group, "piece"]
    placed = cut_lineage(placed.select(*key, "copies", bin_of.alias("shard")))
    heavy = F.col("copies") * HEAVY > n
    # at most HEAVY groups
    hot = F.broadcast(placed.where(heavy).select(*key, "shard"))
    light = rows.join(hot.drop("shard"), key, "left_anti").join(placed.where(~heavy).select(*key, "shard"), key)
    both = rows.join(hot, key).unionByName(light).select("doc_id", "size", "text_crc32", "text_hash", "row", "shard")
    numbered = _numbered(both, ["shard"], max(1, -(-n // (shards * SLOT_ROWS))), ["row"], ["doc_id", "row"], "slot")
    return numbered.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"),
    )
