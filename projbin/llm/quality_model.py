"""Quality classifier: histogram gradient-boosted trees over document statistics, flattened for numpy traversal."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, FloatType, IntegerType, LongType, StructField, StructType

from .common import map_columns, space_words

#: Most labelled rows that a model is fitted on; those of the smallest hashes are taken.
FIT_ROWS = 20_000
#: Trees, their depth, histogram bins, shrinkage, least rows in a leaf and L2 penalty.
TREES, DEPTH, BINS, RATE, LEAF_ROWS, PENALTY = 80, 4, 64, 0.15, 8, 1.0
CUTOFF = 0.3

FEATURES = (
    "log_chars", "log_words", "mean_word", "max_word", "upper", "digits", "blank", "lines", "symbols", "bangs", "bars", "commas", "stops",
    "other_marks", "high", "distinct_words", "top_word", "repeat_pairs", "dup_lines", "marked_words", "sentence_words", "capital_words",
)

_SYMBOLS, _MARKS = b"#*$%&<>", b"\"'()[]{}=:;_-+/\\~^`@"
_PUNCT = bytes(range(33, 48)) + bytes(range(58, 65)) + bytes(range(91, 97)) + bytes(range(123, 127))


def statistics(text: str | None) -> list[float]:
    """The FEATURES of a whole text; null counts as empty, whose values are all zero."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = space_words(text)
    if not words:
        return [float(np.log1p(len(raw)))] + [0.0] * (len(FEATURES) - 1)
    n, size = len(words), len(raw)
    c = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    of = lambda marks: float(c[list(marks)].sum())
    seen = Counter(words)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    pairs = n - len(set(zip(words, words[1:]))) - 1
    letters = max(1.0, float(c[65:91].sum() + c[97:123].sum()))
    last = Counter(w[-1] for w in words)
    first = Counter(w[0] for w in words)
    stops = of(b".?")
    return [
        float(np.log1p(size)), float(np.log1p(n)), size / n, float(np.log1p(max(map(len, words)))), float(c[65:91].sum()) / letters, float(c[48:58].sum()) / size,
        float(c[32] + c[9:14].sum()) / size, len(lines) / n, of(_SYMBOLS) / n, of(b"!") / n, of(b"|") / n, of(b",") / n, stops / n, of(_MARKS) / n,
        float(c[128:].sum()) / size, len(seen) / n, max(seen.values()) / n, max(0, pairs) / n, 1 - len(set(lines)) / len(lines),
        sum(k for b, k in last.items() if b in _PUNCT) / n, n / (stops + 1), sum(k for b, k in first.items() if 65 <= b <= 90) / n,
    ]


@dataclass
class BoostedTrees:
    """Complete binary trees in arrays: node k of a tree has children 2k+1 and 2k+2; unsplit nodes send all rows left."""

    base: float
    feature: np.ndarray  # (trees, 2**depth - 1)
    cut: np.ndarray  # (trees, 2**depth - 1), rows with value > cut go right
    leaf: np.ndarray  # (trees, 2**depth)

    def margin(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        inner = self.feature.shape[1]
        for feature, cut, leaf in zip(self.feature, self.cut, self.leaf):
            node = np.zeros(len(x), np.int64)
            while len(node) and node[0] < inner:
                node = 2 * node + 1 + (x[rows, feature[node]] > cut[node])
            out += leaf[node - inner] if len(node) else 0
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(x), -30, 30)))


def fit_trees(x: np.ndarray, y: np.ndarray, trees=TREES, depth=DEPTH, bins=BINS, rate=RATE, leaf_rows=LEAF_ROWS, penalty=PENALTY) -> BoostedTrees:
    """Logistic boosting by second-order gains over quantile histograms. One class only gives a constant score."""
    n, m = x.shape
    share = (y.sum() + 1) / (n + 2)
    base = float(np.log(share / (1 - share)))
    feature = np.zeros((trees, 2**depth - 1), np.int64)
    cut = np.full((trees, 2**depth - 1), np.inf)
    leaf = np.zeros((trees, 2**depth))
    if n == 0 or y.min() == y.max():
        return BoostedTrees(base, feature, cut, leaf)
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(m)]
    codes = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], 1)  # value <= edge k gives a code <= k
    margin = np.full(n, base)
    offset = np.arange(m) * bins
    for t in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = p - y, np.maximum(p * (1 - p), 1e-6)
        node = np.zeros(n, np.int64)
        for level in range(depth):
            first, count = 2**level - 1, 2**level
            slot = ((node - first)[:, None] * (m * bins) + offset + codes).ravel()
            shape = (count, m, bins)
            sums = [np.bincount(slot, np.repeat(v, m), count * m * bins).reshape(shape) for v in (g, h, np.ones(n))]
            gl, hl, nl = (np.cumsum(s, axis=2) for s in sums)
            gt, ht, nt = (s[:, :, -1:] for s in (gl, hl, nl))
            worth = lambda a, b: a * a / (b + penalty)
            gain = worth(gl, hl) + worth(gt - gl, ht - hl) - worth(gt, ht)
            gain[(nl < leaf_rows) | (nt - nl < leaf_rows)] = -np.inf
            best = gain.reshape(count, -1).argmax(1)
            for k in range(count):
                j, b = divmod(int(best[k]), bins)
                if gain[k, j, b] > 1e-9 and b < len(edges[j]):
                    feature[t, first + k], cut[t, first + k] = j, edges[j][b]
            node = 2 * node + 1 + (x[np.arange(n), feature[t, node]] > cut[t, node])
        own = node - (2**depth - 1)
        gs, hs = (np.bincount(own, v, 2**depth) for v in (g, h))
        leaf[t] = -rate * gs / (hs + penalty)
        margin += leaf[t, own]
    return BoostedTrees(base, feature, cut, leaf)


def held_out_of(doc_id: Column) -> Column:
    """True where crc32 of the id as text leaves no rest by 5; a null id counts as the text of none and is held out."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(5)) == 0


def fit_quality(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> BoostedTrees:
    """Fit on at most ``fit_rows`` labelled documents that are not held out, those of the smallest id hashes.

    The ids are chosen from the labels alone; only the chosen texts are read into statistics. Rows without
    label, doc_id or text don't count. Repeated labels of an id count as often.
    """
    rows = labels.where("doc_id IS NOT NULL AND quality IN (0, 1)").where(~held_out_of(F.col("doc_id"))).select("doc_id", "quality")
    chosen = rows.orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(fit_rows)
    # at most fit_rows rows of two numbers
    texts = docs.where("doc_id IS NOT NULL").select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def setup():
        return lambda doc_id, text, quality: (doc_id, quality, statistics(text))

    schema = StructType([StructField("doc_id", LongType()), StructField("quality", IntegerType()), StructField("x", ArrayType(FloatType()))])
    got = sorted((r[0], r[1], tuple(r[2])) for r in map_columns(texts, ["doc_id", "text", "quality"], schema, setup).collect())
    x = np.array([r[2] for r in got], np.float64).reshape(-1, len(FEATURES))
    return fit_trees(x, np.array([r[1] for r in got], np.float64))


def score_quality(docs: DataFrame, model: BoostedTrees, cutoff: float = CUTOFF) -> DataFrame:
    """doc_id, held_out, score and predicted of every row; null and empty texts are scored from their zero statistics."""
    schema = StructType([StructField("doc_id", LongType()), StructField("held_out", BooleanType()), StructField("score", DoubleType()), StructField("predicted", IntegerType())])

    def scored(batches):
        import pyarrow as pa

        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                x = np.array([statistics(t) for t in part.column(2).to_pylist()], np.float32).astype(np.float64)
                s = model.score(x)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(s), pa.array((s >= cutoff).astype(np.int32))], names=schema.names)

    return docs.select("doc_id", held_out_of(F.col("doc_id")).alias("held_out"), "text").mapInArrow(scored, schema)


def quality_scores(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """Fit, then score every row of ``docs``; see the two functions above."""
    return score_quality(docs, fit_quality(docs, labels, fit_rows))
