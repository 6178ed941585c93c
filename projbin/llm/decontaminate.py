"""Benchmark decontamination with a generalised suffix automaton of the items' words."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce
from itertools import chain

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, LongType, StringType, StructField, StructType

from ..session import cut_lineage
from .common import alnum_words, free_prefix, map_columns
from .suffix_automaton import SuffixAutomaton

WINDOW = 13
#: Words of one automaton at most; it is broadcast and takes about 1 kB a word. More items are taken part by part.
PART_WORDS = 500_000

RESULT = StructType([
    StructField("doc_id", LongType()), StructField("n_words", LongType()), StructField("n_hit", LongType()),
    StructField("n_items", LongType()), StructField("items_sha256", StringType()),
    StructField("contaminated", BooleanType()), StructField("longest_match", LongType()),
])


Automaton = tuple[list[str], SuffixAutomaton]


def automata_of(benchmark: DataFrame, window: int, part_words: int = PART_WORDS) -> Iterator[Automaton]:
    """Item ids as strings and the automaton of each part of the items, of about ``part_words`` words each.

    Items without id or words are left out. An item of more words than a part comes in pieces that overlap by
    ``window`` - 1 words, so each window is whole in one. Only one part at a time reaches the driver.
    """
    items = benchmark.where("item_id IS NOT NULL AND text IS NOT NULL").select(F.col("item_id").cast("string").alias("item"), "text")
    n = F.size(F.split("text", "[^0-9A-Za-z\x80-\U0010ffff]+"))
    total = items.agg(F.sum(n.cast("long"))).first()[0] or 0
    parts = -(-total // part_words)
    if not total:
        yield [], SuffixAutomaton([], window)
        return
    for part in range(parts):
        own = items.where(F.pmod(F.xxhash64("item", "text"), F.lit(parts)) == part) if parts > 1 else items
        rows: list[tuple[str, list[bytes]]] = []
        held = 0
        for item, text in own.toLocalIterator():
            words = alnum_words(text)
            for at in range(0, max(1, len(words) - window + 1) if words else 0, part_words):
                piece = words[at : at + part_words + window - 1]
                if rows and held + len(piece) > 2 * part_words:
                    yield _built(rows, window)
                    rows, held = [], 0
                rows.append((item, piece))
                held += len(piece)
        if rows:
            yield _built(rows, window)


def _built(rows: list[tuple[str, list[bytes]]], window: int) -> Automaton:
    rows.sort()
    return [i for i, _ in rows], SuffixAutomaton([w for _, w in rows], window)


def _known(shared: tuple[list[str], dict]) -> tuple[list[str], SuffixAutomaton]:
    """The automaton from its plain parts, which workers read without this package."""
    sam = SuffixAutomaton.__new__(SuffixAutomaton)
    vars(sam).update(shared[1])
    return shared[0], sam


def hits(words: list[bytes], ids: list[str], sam: SuffixAutomaton) -> tuple[bytearray, set[str], int]:
    """A mask of hit words, the items that hit, and the longest matched length among the hits."""
    found = sam.alerts(words)
    mask, items, longest = bytearray(len(words) if found else 0), set(), 0
    window = sam.window
    for at, state, matched in found:
        if matched >= window:
            mask[at + 1 - window : at + 1] = b"\x01" * window
            items.update(ids[k] for k in sam.owners[sam.top[state]])
            longest = max(longest, matched)
        for n, k in sam.whole[state]:
            if n <= matched:
                mask[at + 1 - n : at + 1] = b"\x01" * n
                items.add(ids[k])
                longest = max(longest, n)
    return mask, items, longest


def _runs(mask: bytearray) -> list[tuple[int, int]]:
    """(start, end exclusive) of the runs of set words."""
    out, at = [], mask.find(1)
    while at >= 0:
        end = mask.find(0, at)
        end = len(mask) if end < 0 else end
        out.append((at, end))
        at = mask.find(1, end)
    return out


def _mask(n: int, runs: list[dict]) -> bytearray:
    mask = bytearray(n)
    for r in runs:
        mask[r["start"] : r["end"]] = b"\x01" * (r["end"] - r["start"])
    return mask


HITS = StructType([
    StructField("row", LongType()), StructField("runs", ArrayType(StructType([StructField("start", LongType()), StructField("end", LongType())]))),
    StructField("items", ArrayType(StringType())), StructField("longest", LongType()),
])


def _part_hits(rows: DataFrame, automaton: Automaton) -> DataFrame:
    """(row, runs, items, longest) of the rows that this part of the items hits."""
    shared = rows.sparkSession.sparkContext.broadcast((automaton[0], vars(automaton[1])))

    def setup():
        ids, sam = _known(shared.value)

        def row(number, text):
            mask, items, longest = hits(alnum_words(text), ids, sam)
            return number, [{"start": s, "end": e} for s, e in _runs(mask)], sorted(items), longest

        return row

    return map_columns(rows, ["row", "text"], HITS, setup).where("size(items) > 0")


def _hits_by_parts(docs: DataFrame, first: Automaton, more: Iterator[Automaton], row: str) -> DataFrame:
    """``docs`` with the number ``row`` and the merged ``runs``, ``items`` and ``longest`` of all parts, null where nothing hits.

    Each part reads the texts once and writes what it hits, so a task holds one automaton at a time.
    """
    rows = cut_lineage(docs.withColumn(row, F.monotonically_increasing_id()))
    text = rows.select(F.col(row).alias("row"), "text")
    found = [cut_lineage(_part_hits(text, a)) for a in chain([first], more)]
    every = reduce(DataFrame.unionByName, found)
    merged = every.groupBy("row").agg(F.flatten(F.collect_list("runs")).alias(row + "runs"), F.array_distinct(F.flatten(F.collect_list("items"))).alias(row + "items"), F.max("longest").alias(row + "longest"))
    return rows.join(merged.withColumnRenamed("row", row), row, "left")


def _verdict(n: int, items: set[str], size: int, share: int) -> tuple[int, int, str, bool]:
    """Hit words, items, their digest and whether at least one word in ``share`` of ``size`` is hit."""
    return n, len(items), hashlib.sha256(",".join(sorted(items)).encode()).hexdigest(), n > 0 and share * n >= size


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, share: int = 20, part_words: int = PART_WORDS) -> DataFrame:
    """One row a document: hit words, items and whether at least one word in ``share`` is hit.

    Null or empty texts have no words and are clean; repeated rows give repeated rows; an empty benchmark
    leaves all documents clean; an item of fewer than ``window`` words counts where it occurs whole. Items of more than
    ``part_words`` words in all are taken part by part, with the same result.
    """
    automata = automata_of(benchmark, window, part_words)
    first, second = next(automata), next(automata, None)
    if second:
        own = "__hit_"
        rows = _hits_by_parts(docs.select("doc_id", "text"), first, chain([second], automata), own)

        def judged():
            def row(doc_id, text, runs, items, longest):
                words = alnum_words(text)
                return doc_id, len(words), *_verdict(_mask(len(words), runs or []).count(1), set(items or []), len(words), share), longest or 0

            return row

        return map_columns(rows, ["doc_id", "text", own + "runs", own + "items", own + "longest"], RESULT, judged)
    shared = docs.sparkSession.sparkContext.broadcast((first[0], vars(first[1])))

    def setup():
        ids, sam = _known(shared.value)

        def row(doc_id, text):
            words = alnum_words(text)
            mask, items, longest = hits(words, ids, sam)
            return doc_id, len(words), *_verdict(mask.count(1), items, len(words), share), longest

        return row

    return map_columns(docs, ["doc_id", "text"], RESULT, setup)


def remove_spans(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, share: int = 20, part_words: int = PART_WORDS) -> DataFrame:
    """Drop contaminated documents; cut the hit spans out of the others and adjust ``n_chars``.

    Texts without a hit stay as they are, null texts included. A cut takes the characters from the first
    to the last word of each run of hit words. Needs the columns of documents; others go through. Items of more than
    ``part_words`` words in all are taken part by part, with the same result.
    """
    automata = automata_of(benchmark, window, part_words)
    first, second = next(automata), next(automata, None)
    verdict = StructType([
        StructField("contaminated", BooleanType()), StructField("changed", BooleanType()), StructField("text", StringType()),
    ])

    def judge(text: str | None, words: list[bytes], mask: bytearray) -> tuple[bool, bool, str | None]:
        n = mask.count(1)
        bad = n > 0 and share * n >= len(words)
        return bad, n > 0 and not bad, cut(text, words, mask) if n and not bad else None

    own = free_prefix(docs) + "judged"
    if second:
        number = free_prefix(docs) + "hit_"
        rows = _hits_by_parts(docs, first, chain([second], automata), number)

        @F.pandas_udf(verdict)
        def by_runs(texts: pd.Series, runs: pd.Series) -> pd.DataFrame:
            out = []
            for text, found in zip(texts, runs):
                found = [] if found is None else list(found)
                words = alnum_words(text) if found else []
                out.append(judge(text, words, _mask(len(words), found)))
            return pd.DataFrame(out, columns=["contaminated", "changed", "text"])

        seen = rows.withColumn(own, by_runs.asNondeterministic()("text", number + "runs"))
    else:
        shared = docs.sparkSession.sparkContext.broadcast((first[0], vars(first[1])))

        @F.pandas_udf(verdict)
        def judged(texts: pd.Series) -> pd.DataFrame:
            ids, sam = _known(shared.value)
            out = []
            for text in texts:
                words = alnum_words(text)
                out.append(judge(text, words, hits(words, ids, sam)[0]))
            return pd.DataFrame(out, columns=["contaminated", "changed", "text"])

        # so declared, a filter on the verdict doesn't run the function a second time
        seen = docs.withColumn(own, judged.asNondeterministic()("text"))
    text = F.when(F.col(own)["changed"], F.col(own)["text"]).otherwise(F.col("text"))
    chars = F.when(F.col(own)["changed"], F.length(F.col(own)["text"]).cast("long")).otherwise(F.col("n_chars"))
    out = seen.where(~F.col(own)["contaminated"])
    return out.withColumns({"text": text, "n_chars": chars}).select(*docs.columns)


def cut(text: str, words: list[bytes], mask: bytearray) -> str:
    """``text`` without the runs of masked words."""
    raw = text.encode("utf-8", "surrogatepass")
    folded = raw.lower()
    parts, at, kept = [], 0, 0
    start = None
    for word, hit in zip(words, mask):
        begin = folded.index(word, at)
        if hit and start is None:
            start = begin
            parts.append(raw[kept:start])
        elif not hit and start is not None:
            kept, start = at, None
        at = begin + len(word)
    if start is not None:
        kept = at
    parts.append(raw[kept:])
    return b"".join(parts).decode("utf-8", "surrogatepass")
