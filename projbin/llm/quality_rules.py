"""Quality rules without Python: counting rules and a hashed n-gram log-likelihood ratio."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import stored
from .common import free_prefix, sql_space_words

#: Kinds of n-grams, each a multinomial of its own: words, pairs of neighbouring words, last three characters of words.
ORDERS = 3
#: An n-gram is a class of its own where the target has it twice or more and it makes up one in SHARE of the target's n-grams of
#: its kind, so a kind has SHARE classes at most on any corpus; all others are one class, the rest, of their kind.
LEAST, SHARE = 2, 1 << 20
#: Added to each class's count on either side.
PRIOR = 0.5
#: Units of the log ratios, and the largest one either way (nats): one odd n-gram weighs alike at every size of the corpora.
SCALE, LIMIT = 1000, 4.0
#: Words of a target that carry half the evidence: ratios against a target of w words count w / (w + HALF_TRUST).
HALF_TRUST = 2000
#: Documents whose mean log ratio is lower are rejected (nats per n-gram).
THRESHOLD = -0.44

#: Bits for the place of a window in its text when windows are sorted; longer texts sort in a slower way.
INDEX_BITS = 24

#: Bounds of the base rules.
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50


def word_hashes(words: Column) -> Column:
    return F.transform(words, lambda w: F.xxhash64(w))


def with_repeat_places(df: DataFrame, hashes: str, name: str, bits: int = INDEX_BITS) -> DataFrame:
    """``df`` with the column ``name``: the places of those elements of ``hashes`` that occur in it twice or more, in order.

    Each hash gives its last ``bits`` up for its place, so that plain numbers are sorted. Where two different hashes agree in
    the bits left, or places take more bits, hashes are sorted with their places beside them: slower, with the same result.
    """
    h, keys, near, placed = F.col(hashes), F.col(name + "_keys"), F.col(name + "_near"), F.col(name + "_placed")
    high = lambda x: F.shiftright(x, bits)
    place = lambda x: x.bitwiseAND(F.lit((1 << bits) - 1).cast("long")).cast("int")
    alike = lambda at, of: F.filter(at, lambda x, k: (of(x) == of(F.get(at, k + 1))) | (of(x) == of(F.get(at, k - 1))))
    repeats = F.size(F.array_distinct(h)) < F.size(h)
    fits = F.size(h) <= F.lit(1 << bits)
    out = df.withColumn(name + "_keys", F.when(repeats & fits, F.sort_array(F.transform(h, lambda x, i: F.shiftleft(high(x), bits).bitwiseOR(i.cast("long"))))))
    out = out.withColumn(name + "_near", alike(keys, high))
    highs, wholes = F.transform(near, high), F.transform(near, lambda x: F.get(h, place(x)))
    clash = ~fits | (F.size(F.array_distinct(highs)) < F.size(F.array_distinct(wholes)))
    beside = F.array_sort(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
    out = out.withColumn(name + "_placed", F.when(repeats & clash, beside))
    slow = F.transform(alike(placed, lambda x: x["h"]), lambda x: x["i"])
    found = F.sort_array(F.coalesce(F.when(placed.isNotNull(), slow), F.transform(near, place), F.array().cast("array<int>")))
    return out.withColumn(name, found).drop(*[name + c for c in ("_keys", "_near", "_placed")])


def _gram_keys(df: DataFrame, *keys: Column) -> DataFrame:
    """A row for each word of ``text`` with ``keys`` and the hashes g0, g1, g2 of its n-grams; no pair (null) starts at the last word.

    The last two bits of a hash tell its kind. Words become rows before they are hashed, so that hashing is compiled.
    """
    words = df.select(*keys, sql_space_words(F.col("text")).alias("word"))
    own = words.columns[:-1]
    words = words.withColumn("following", F.slice("word", F.lit(2), F.size("word")))
    rows = words.select(*own, F.inline(F.arrays_zip("word", "following")))
    rows = rows.select(*own, F.xxhash64("word").alias("h"), F.when(F.col("following").isNotNull(), F.xxhash64("following")).alias("after"), F.xxhash64(F.right("word", F.lit(3))).alias("end"))
    marked = lambda h, k: F.shiftleft(h, 2).bitwiseOR(F.lit(k).cast("long"))
    pair = F.shiftright("h", 20).bitwiseXOR(F.col("after"))
    return rows.select(*own, marked(F.col("h"), 0).alias("g0"), marked(pair, 1).alias("g1"), marked(F.col("end"), 2).alias("g2"))


def _grams(df: DataFrame) -> DataFrame:
    """(gram): a row for each n-gram of ``text``."""
    return _gram_keys(df).select(F.explode(F.array("g0", "g1", "g2")).alias("gram")).where("gram IS NOT NULL")


def _counted(grams: DataFrame, name: str) -> DataFrame:
    return grams.groupBy("gram").agg(F.count("*").alias(name))


def _totals(rows: DataFrame, n: Column) -> list[int]:
    """Sums of ``n`` by the kind of ``gram``."""
    kind = F.col("gram").bitwiseAND(F.lit(3).cast("long"))
    found = {r[0]: r[1] for r in rows.groupBy(kind.alias("kind")).agg(F.sum(n)).collect()}
    return [found.get(k, 0) for k in range(ORDERS)]


def log_ratios(target: DataFrame, raw: DataFrame) -> tuple[list[DataFrame], list[int], float]:
    """For each kind (gram, units) of the n-grams that are classes, the units of the rest, and the trust in the target.

    Units are the log of a class's share in ``target`` over its share in ``raw``, times SCALE: whole numbers make sums exact in
    any order. Both have ``text``, and all n-grams of both are counted; what the target has once stands for what it might have
    had, so the rest's share in it is an estimate of the unseen. Counts are summed in each task before they move, those of
    ``raw`` by class; a few totals reach the driver. The classes of a kind are SHARE at most.
    """
    counts = stored(_counted(_grams(target), "t"), "target_counts")
    t_all = _totals(counts, F.col("t"))
    kind = F.col("gram").bitwiseAND(F.lit(3).cast("long"))
    floors = F.array(*[F.lit(max(LEAST, -(-n // SHARE))) for n in t_all])
    classes = counts.where(F.col("t") >= F.get(floors, kind.cast("int")))
    # at most ORDERS * SHARE rows of two numbers
    seen = _counted(_grams(raw).join(F.broadcast(classes.select("gram")), "gram"), "r")
    both = stored(classes.join(seen, "gram", "left").select("gram", "t", F.coalesce("r", F.lit(0)).alias("r")), "class_counts")
    words = raw.select(F.size(sql_space_words(F.col("text"))).cast("long").alias("n")).agg(F.sum("n"), F.sum(F.greatest(F.col("n") - 1, F.lit(0)))).first()
    r_all = [words[0] or 0, words[1] or 0, words[0] or 0]
    t_in, r_in, n_in = (_totals(both, c) for c in (F.col("t"), F.col("r"), F.lit(1)))
    tables, rest = [], []
    for k in range(ORDERS):
        t_size, r_size = (n + PRIOR * (n_in[k] + 1) for n in (t_all[k], r_all[k]))
        units = lambda t, r: F.rint(SCALE * F.greatest(F.lit(-LIMIT), F.least(F.lit(LIMIT), F.log((t + PRIOR) / t_size) - F.log((r + PRIOR) / r_size)))).cast("int")  # noqa: E731, B023
        tables.append(both.where(kind == k).select("gram", units(F.col("t"), F.col("r")).alias("units")))
        left = math.log((t_all[k] - t_in[k] + PRIOR) / t_size) - math.log((r_all[k] - r_in[k] + PRIOR) / r_size)
        rest.append(round(SCALE * max(-LIMIT, min(LIMIT, left))))
    return tables, rest, t_all[0] / (t_all[0] + HALF_TRUST)


def _keys(text: Column) -> list[Column]:
    """Digests that stand for a text: equal texts have equal ratios."""
    return [F.xxhash64(text), F.hash(text)]


def mean_log_ratios(docs: DataFrame, target: DataFrame, raw: DataFrame | None = None) -> DataFrame:
    """(k1, k2, log_ratio) of each distinct text with words: the mean over its n-grams (nats per n-gram).

    N-grams are looked up where they are read and only sums of a text leave the task. Repeated texts add to sum and number
    alike, so the mean stays.
    """
    tables, rest, trust = log_ratios(target, docs if raw is None else raw)
    k1, k2 = _keys(F.col("text"))
    rows = _gram_keys(docs, k1.alias("k1"), k2.alias("k2"))
    total = F.lit(0)
    for k, (table, other) in enumerate(zip(tables, rest)):
        rows = rows.join(F.broadcast(table.select(F.col("gram").alias(f"g{k}"), F.col("units").alias(f"u{k}"))), f"g{k}", "left")
        total = total + F.when(F.col(f"g{k}").isNull(), 0).otherwise(F.coalesce(f"u{k}", F.lit(other)))
    n = F.lit(2) + F.col("g1").isNotNull().cast("int")
    summed = rows.groupBy("k1", "k2").agg(F.sum(total).alias("units"), F.sum(n).alias("n"))
    return stored(summed.select("k1", "k2", (F.lit(trust) * F.col("units") / (SCALE * F.col("n"))).alias("log_ratio")), "log_ratios")


def with_rules(docs: DataFrame, target: DataFrame, raw: DataFrame | None = None, threshold: float = THRESHOLD, name: str = "rules") -> DataFrame:
    """``docs`` with the struct column ``name`` of all counts, the mean log ratio and the verdict.

    ``target`` is the trusted corpus, ``raw`` (``docs`` where not given) the corpus at large; all their rows
    count. Null texts have no words and fail the base rules, as do empty ones; with an empty target all ratios
    are 0. Every document gets a verdict; ties with the threshold are kept.
    """
    ratios = mean_log_ratios(docs, target, raw)
    p = free_prefix(docs)
    text, words = F.coalesce(F.col("text"), F.lit("")), F.col(p + "words")
    blank = "[^ \\t-\\r]"
    out = docs.withColumn(p + "words", sql_space_words(F.col("text")))
    lines = F.filter(F.split(text, "\n"), lambda x: F.rlike(x, F.lit(blank)))
    k1, k2 = _keys(F.col("text"))
    out = out.withColumns({p + "lines": lines, p + "hashes": word_hashes(words), p + "k1": k1, p + "k2": k2})
    h = F.col(p + "hashes")
    triples = F.transform(F.slice(h, F.lit(1), F.greatest(F.size(h) - 2, F.lit(0))), lambda x, i: F.xxhash64(x, F.get(h, i + 1), F.get(h, i + 2)))
    out = out.withColumn(p + "triples", triples)
    out = with_repeat_places(out, p + "triples", p + "again")
    starts = F.col(p + "again")
    covered = F.aggregate(F.transform(starts, lambda i, k: F.coalesce(F.least(F.get(starts, k + 1) - i, F.lit(3)), F.lit(3))), F.lit(0), lambda a, x: a + x)
    counts = F.struct(
        F.size(p + "words").cast("long").alias("n_words"),
        F.char_length(F.array_join(p + "words", "")).cast("long").alias("word_chars"),
        F.regexp_count(text, F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size(p + "lines") - F.size(F.array_distinct(p + "lines"))).cast("long").alias("n_dup_lines"),
        F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
    )
    # a generator of one row: filters on the verdict stay above it and don't repeat the counting in their own terms
    out = out.select("*", F.explode(F.array(counts)).alias(name))
    out = out.drop(*[p + c for c in ("words", "lines", "hashes", "triples", "again")])
    out = out.join(ratios.select(F.col("k1").alias(p + "k1"), F.col("k2").alias(p + "k2"), F.col("log_ratio").alias(p + "ratio")), [p + "k1", p + "k2"], "left")
    c = F.col(name)
    out = out.withColumn(name, c.withField("log_ratio", F.coalesce(p + "ratio", F.lit(0.0))))
    failed = (c["n_words"] < MIN_WORDS) | (100 * c["n_repeat_words"] > MAX_REPEAT_PERCENT * c["n_words"])
    out = out.withColumn(name, c.withField("base_failed", failed).withField("kept", ~failed & (c["log_ratio"] >= threshold)))
    return out.select(*docs.columns, name)


def quality_rules(docs: DataFrame, target: DataFrame, raw: DataFrame | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """One row a document: doc_id, the counts, the mean log ratio and the verdicts; see ``with_rules``."""
    return with_rules(docs.select("doc_id", "text"), target, raw, threshold).select("doc_id", "rules.*")


def keep_good(docs: DataFrame, target: DataFrame, raw: DataFrame | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with their own columns."""
    name = free_prefix(docs) + "rules"
    return with_rules(docs, target, raw, threshold, name).where(F.col(name)["kept"]).select(*docs.columns)
