"""Licence scan: matching statistics against an automaton of licence wordings, chained into covered spans."""

from __future__ import annotations

from bisect import bisect_left

from pyspark.sql import DataFrame
from pyspark.sql.types import LongType, StringType, StructField, StructType, ArrayType, DoubleType

from .common import alnum_words, map_columns
from .licence_texts import BASE_PHRASES, TEMPLATES
from .suffix_automaton import SuffixAutomaton

#: Shortest match that is chained, most words left out between two matches of a chain, least share of a template.
MIN_MATCH, MAX_GAP, MIN_COVER = 3, 8, 0.8
#: A label that a licence takes the place of where it stands within so many words of it.
RESERVED, NEAR = "all-rights-reserved", 60

RESULT = StructType([
    StructField("doc_id", LongType()), StructField("n_words", LongType()), StructField("n_base", LongType()),
    StructField("first_word", LongType()), StructField("last_word", LongType()), StructField("base_labels", StringType()),
    StructField("labels", StringType()), StructField("score", DoubleType()),
    StructField("spans", ArrayType(StructType([
        StructField("label", StringType()), StructField("start_word", LongType()), StructField("end_word", LongType()),
        StructField("cover", DoubleType()),
    ]))),
])


def chains(matches: list[tuple[int, int, int]], max_gap: int) -> list[tuple[int, int, int]]:
    """Chain (end in document, end in template, length) matches of one template, in document order.

    A chain moves forward in both sequences with at most ``max_gap`` words left out of the document between
    matches; a match that begins before the chain's end counts with what lies beyond it, so that no word counts twice.
    For each match the chain of most words up to it is found; gives (start word, end word, template words covered) of those
    chains that no longer one goes on from.
    """
    best: list[list[int]] = []  # of each match: start word, words covered, whether another goes on from it
    live = 0
    for k, (end, own_end, n) in enumerate(matches):
        start, covered, before = end - n, n, -1
        while live < k and matches[live][0] < end - n - max_gap:
            live += 1
        for j in range(live, k):
            other, own_other, _ = matches[j]
            skip = max(0, other - (end - n), own_other - (own_end - n))
            if other < end and own_other < own_end and end - n + skip - other <= max_gap and best[j][1] + n - skip > covered:
                start, covered, before = best[j][0], best[j][1] + n - skip, j
        if before >= 0:
            best[before][2] = 1
        best.append([start, covered, 0])
    return [(start, end, covered) for (start, covered, more), (end, _, _) in zip(best, matches) if not more]


Span = tuple[str, int, int, float]


def chosen(spans: list[tuple[int, float, int, int, str]]) -> list[Span]:
    """Of (words covered, share of the template, start, end, label) those that win: of two spans of which one lies over half of the
    other, the one with more words covered stays, of equals the one with the larger share."""
    kept: list[tuple[int, int, str, float]] = []
    longest = max((e - s for _, _, s, e, _ in spans), default=0)
    for _, share, s, e, label in sorted(set(spans), key=lambda x: (-x[0], -x[1], x[2], x[4])):
        at = bisect_left(kept, (s,))
        beaten = False
        for step in (-1, 1):
            k = at - 1 if step < 0 else at
            while 0 <= k < len(kept) and (kept[k][0] > s - longest if step < 0 else kept[k][0] < e):
                if 2 * (min(e, kept[k][1]) - max(s, kept[k][0])) >= min(e - s, kept[k][1] - kept[k][0]):
                    beaten = True
                    break
                k += step
            if beaten:
                break
        if not beaten:
            kept.insert(at, (s, e, label, share))
    licences = [(s, e) for s, e, label, _ in kept if label != RESERVED]
    far = lambda s, e: all(b < s - NEAR or a > e + NEAR for a, b in licences[max(0, bisect_left(licences, (s,)) - 2) : bisect_left(licences, (e + NEAR,)) + 1])
    return [(label, s, e, min(1.0, share)) for s, e, label, share in kept if label != RESERVED or far(s, e)]


class LicenceScanner:
    def __init__(self, templates=TEMPLATES, base=BASE_PHRASES, min_match=MIN_MATCH, max_gap=MAX_GAP, min_cover=MIN_COVER):
        self.labels = [label for _, label in base] + [label for label, _ in templates]
        sequences = [alnum_words(p) for p, _ in base] + [alnum_words(t) for _, t in templates]
        self.sizes = [len(s) for s in sequences]
        self.n_base, self.max_gap, self.min_cover = len(base), max_gap, min_cover
        self.sam = SuffixAutomaton(sequences, min_match, whole=range(len(base)), places=True)

    def scan(self, words: list[bytes]) -> tuple[list[tuple[int, int]], list[Span]]:
        """Places (start word, base phrase), and covered spans (label, start, end exclusive, share of the template).

        Every place of every template that shares the last ``min_match`` words is followed; a match is taken where its
        own place in the template does not go on with the document.
        """
        sam, places, found = self.sam, [], {}
        open_matches: dict[tuple[int, int], int] = {}
        last = -2

        def end_all(at: int, still: dict[tuple[int, int], int]) -> None:
            for (own, own_end), n in open_matches.items():
                if (own, own_end + 1) not in still:
                    found.setdefault(own, []).append((at + 1, own_end, n))

        for at, state, matched in sam.alerts(words):
            places += [(at + 1 - n, b) for n, b in sam.whole[state] if n <= matched and b < self.n_base]
            now = {(own, end): min(matched, n) for own, end, n in sam.places(state) if own >= self.n_base} if matched >= sam.window else {}
            end_all(last, now if at == last + 1 else {})
            open_matches, last = now, at
        end_all(last, {})
        spans = []
        for own, matches in found.items():
            for start, end, covered in chains(matches, self.max_gap):
                if covered >= self.min_cover * self.sizes[own]:
                    spans.append((covered, covered / self.sizes[own], start, end, self.labels[own]))
        return sorted(places), sorted(chosen(spans))


def licence_scan(docs: DataFrame, templates=TEMPLATES, base=BASE_PHRASES) -> DataFrame:
    """One row a document with base places, labels, covered spans and a score.

    The score is the largest covered share of a template, 1 where a base phrase occurs, else 0. Null and
    empty texts have no words, no labels (empty strings) and score 0; repeated rows give repeated rows.
    """

    def setup():
        scanner = LicenceScanner(templates, base)
        name = [label for _, label in base]

        def row(doc_id, text):
            words = alnum_words(text)
            places, spans = scanner.scan(words)
            own = {name[b] for _, b in places}
            score = 1.0 if places else max((s[3] for s in spans), default=0.0)
            return (
                doc_id, len(words), len(places), places[0][0] if places else None, places[-1][0] if places else None,
                ",".join(sorted(own)), ",".join(sorted(own | {s[0] for s in spans})), score,
                [dict(zip(("label", "start_word", "end_word", "cover"), s)) for s in spans],
            )

        return row

    return map_columns(docs, ["doc_id", "text"], RESULT, setup)
