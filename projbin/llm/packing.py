"""Conflict-constrained best-fit packing of documents into sequences of a fixed length."""

from __future__ import annotations

from bisect import bisect_left, insort

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut_lineage
from .common import joined_spread, sql_space_words
from .simhash import fingerprint_column, near_components

#: Words in a sequence, its documents' end marks included.
CAPACITY = 2048
#: Documents packed by one task call; a group of another hash packs on its own.
GROUP_ROWS = 4096

RESULT = "doc_id long, piece int, first_word long, n_words long, bin string, position int, used long"


class ResidualBins:
    """Bins in the order of what is left in them, in blocks; a block knows the conflicts that all of its bins have.

    The search for the tightest bin goes on through successors and passes over a whole block whose bins all conflict, so many
    bins with the same hot source cost one step a block.
    """

    BLOCK = 48

    def __init__(self) -> None:
        self.blocks: list[list[tuple[int, int]]] = []
        self.tops: list[tuple[int, int]] = []
        self.shared: list[int] = []
        self.marks: list[int] = []

    def _renew(self, k: int) -> None:
        block = self.blocks[k]
        if not block:
            del self.blocks[k], self.tops[k], self.shared[k]
            return
        self.tops[k] = block[-1]
        both = -1
        for _, own in block:
            both &= self.marks[own]
        self.shared[k] = both

    def open(self) -> int:
        self.marks.append(0)
        return len(self.marks) - 1

    def take(self, need: int, mark: int) -> tuple[int, int] | None:
        """Remove and return (left, bin) of the tightest bin with room that has none of the bits of ``mark``."""
        for k in range(bisect_left(self.tops, (need, -1)), len(self.blocks)):
            if self.shared[k] & mark:
                continue
            block = self.blocks[k]
            for at in range(bisect_left(block, (need, -1)), len(block)):
                if not self.marks[block[at][1]] & mark:
                    found = block.pop(at)
                    self._renew(k)
                    return found
        return None

    def put(self, left: int, own: int, mark: int) -> None:
        self.marks[own] |= mark
        if not left:
            return
        k = min(bisect_left(self.tops, (left, own)), len(self.blocks) - 1)
        if k < 0:
            self.blocks, self.tops, self.shared = [[(left, own)]], [(left, own)], [self.marks[own]]
            return
        block = self.blocks[k]
        insort(block, (left, own))
        if len(block) > 2 * self.BLOCK:
            self.blocks[k : k + 1] = [block[: self.BLOCK], block[self.BLOCK :]]
            self.tops[k : k + 1], self.shared[k : k + 1] = [(0, 0)] * 2, [0] * 2
            self._renew(k + 1)
        self._renew(k)


def conflict_best_fit(items: list[tuple[int, int, int]], capacity: int) -> list[int]:
    """Bin of each (length, source, cluster), longest first, length at most ``capacity``.

    From the first bin with room the search goes on to looser ones until the bin's bitmap shows neither the item's source nor
    its cluster; else a bin opens. Negative source or cluster numbers conflict with nothing.
    """
    order = sorted(range(len(items)), key=lambda k: (-items[k][0], k))
    held, bins = ResidualBins(), [0] * len(items)
    n_sources = max((s for _, s, _ in items), default=-1) + 1
    for k in order:
        need, source, cluster = items[k]
        mark = (1 << source if source >= 0 else 0) | (1 << n_sources + cluster if cluster >= 0 else 0)
        room, own = held.take(need, mark) or (capacity, held.open())
        held.put(room - need, own, mark)
        bins[k] = own
    return bins


def _numbers(values: list) -> list[int]:
    """A small number for each value seen twice or more; -1 for others and for null, which conflict with nothing."""
    seen: dict = {}
    for v in values:
        seen[v] = seen.get(v, 0) + 1
    number = {v: k for k, v in enumerate(v for v, n in seen.items() if n > 1 and v is not None)}
    return [number.get(v, -1) for v in values]


def pack(docs: DataFrame, capacity: int = CAPACITY, group_rows: int = GROUP_ROWS, near: bool = True) -> DataFrame:
    """Pieces of documents with their bin: doc_id, piece, first_word, n_words, bin, position in it, words used of it.

    A document of ``capacity`` words or more is cut into pieces that fill bins, its rest packed like others; the end
    mark counts one word after the last piece. No bin holds two documents of one source or of one duplicate cluster: texts whose
    fingerprints link (``simhash``), or with ``near`` false equal texts. Null sources conflict with nothing, nor do texts without
    words as copies of each other. Null and empty texts take one place for the end mark; repeated rows are documents of their own
    and share no bin. Rows are dealt one by one to groups of about ``group_rows``, each packed by itself in bounded memory; no bin
    spans two groups, so no conflict is missed. Texts stay where they are read, only lengths and hashes move.
    """
    words = F.size(sql_space_words(F.col("text"))).cast("long")
    text = F.coalesce(F.col("text"), F.lit(""))
    own = fingerprint_column(F.col("text")) if near else F.xxhash64(text)
    rows = cut_lineage(docs.select("doc_id", "source", words.alias("words"), own.alias("fp"), F.monotonically_increasing_id().alias("row")))
    n = rows.count()
    if near:
        distinct = cut_lineage(rows.select("fp").distinct())
        roots = near_components(distinct)
        named = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", F.coalesce("root", "fp").alias("cluster"))
        rows = joined_spread(rows, cut_lineage(named), ["fp"], n)
    else:
        rows = rows.withColumn("cluster", F.col("fp"))
    rows = rows.withColumn("cluster", F.when(F.col("words") > 0, F.col("cluster")))
    groups = max(1, -(-n // group_rows))
    salted = rows.withColumn("part", F.pmod(F.xxhash64("row"), F.lit(groups)))

    def packed(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["doc_id", "row"], na_position="last")
        ids = [None if pd.isna(x) else int(x) for x in pdf["doc_id"]]
        sources = _numbers([None if pd.isna(x) else x for x in pdf["source"]])
        clusters = _numbers([None if pd.isna(x) else x for x in pdf["cluster"]])
        bins, out = 0, []
        rest = []
        for k, n in enumerate(pdf["words"].tolist()):
            full, last = divmod(n + 1, capacity)
            for piece in range(full):
                own = min(capacity, n - piece * capacity)
                out.append((ids[k], piece, piece * capacity, own, bins, 0, capacity))
                bins += 1
            if last:
                rest.append((k, full, full * capacity, n - full * capacity, last))
        found = conflict_best_fit([(r[4], sources[r[0]], clusters[r[0]]) for r in rest], capacity)
        used: dict[int, int] = {}
        count: dict[int, int] = {}
        for r, b in zip(rest, found):
            used[b] = used.get(b, 0) + r[4]
        for (k, piece, first, n, _), b in zip(rest, found):
            out.append((ids[k], piece, first, n, bins + b, count.get(b, 0), used[b]))
            count[b] = count.get(b, 0) + 1
        frame = pd.DataFrame(out, columns=["doc_id", "piece", "first_word", "n_words", "bin", "position", "used"])
        frame["doc_id"] = frame["doc_id"].astype("Int64")
        frame["bin"] = [f"{int(key[0])}-{b}" for b in frame["bin"]]
        return frame

    return salted.groupBy("part").applyInPandas(packed, RESULT)
