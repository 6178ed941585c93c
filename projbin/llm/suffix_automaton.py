"""Generalised suffix automaton over word sequences, streamed for matching statistics."""

from __future__ import annotations

from collections.abc import Sequence


class SuffixAutomaton:
    """One automaton for all sequences; no substring crosses from one sequence to the next.

    ``window`` is the length of interest: a state at least that long knows, through ``top``, the state of its
    suffix of ``window`` words, and that state has ``owners``: sequence -> end of its first occurrence there.
    Sequences shorter than ``window`` are found whole: ``whole`` of a state lists (length, sequence), also
    those of its suffix-link ancestors. ``alert`` is the least matched length at which a state reports anything.
    """

    def __init__(self, sequences: Sequence[Sequence[bytes]], window: int, whole: Sequence[int] = (), places: bool = False) -> None:
        """``whole``: sequences that are found whole although they are as long as ``window`` or longer; ``places``: keep every occurrence."""
        self.window = window
        self.trans: list[dict[bytes, int]] = [{}]
        self.link, self.length = [-1], [0]
        owners: list[dict[int, int]] = [{}]
        wholes: list[list[tuple[int, int]]] = [[]]
        forced = set(whole)
        at: dict[int, list[tuple[int, int]]] = {}
        for index, words in enumerate(sequences):
            last = 0
            for end, word in enumerate(words, 1):
                last = self._extend(last, word, owners, wholes)
                owners[last].setdefault(index, end)
                if places:
                    at.setdefault(last, []).append((index, end))
            if words and (len(words) < window or index in forced):
                wholes[last].append((len(words), index))
        order = sorted(range(1, len(self.link)), key=self.length.__getitem__)
        for state in reversed(order):
            up = self.link[state]
            if self.length[up] >= window:
                for index, end in owners[state].items():
                    if end < owners[up].get(index, end + 1):
                        owners[up][index] = end
        self.top = list(range(len(self.link)))
        for state in order:
            up = self.link[state]
            if self.length[up] >= window:
                self.top[state] = self.top[up]
            if wholes[up]:
                wholes[state] = wholes[state] + wholes[up]
        never = 1 << 60
        self.alert = [
            min([window if n >= window else never, *(k for k, _ in w)]) for n, w in zip(self.length, wholes)
        ]
        self.whole = wholes
        self.owners = [o if n >= window else {} for o, n in zip(owners, self.length)]
        self.ends: dict[int, list[tuple[int, int]]] = {}
        self._places: dict[int, list[tuple[int, int, int]]] = {}
        if places:
            for state in reversed(order):
                if self.length[state] >= window:
                    own = self.ends[state] = self.ends.get(state, []) + at.get(state, [])
                    if self.length[self.link[state]] >= window:
                        self.ends.setdefault(self.link[state], []).extend(own)

    def _new(self, length: int, link: int, trans: dict, owners: list, wholes: list) -> int:
        self.trans.append(trans)
        self.length.append(length)
        self.link.append(link)
        owners.append({})
        wholes.append([])
        return len(self.link) - 1

    def _extend(self, last: int, word: bytes, owners: list, wholes: list) -> int:
        trans, link, length = self.trans, self.link, self.length
        known = trans[last].get(word)
        if known is not None and length[known] == length[last] + 1:
            return known
        fresh = None if known is not None else self._new(length[last] + 1, 0, {}, owners, wholes)
        state = last
        while state >= 0 and word not in trans[state]:
            trans[state][word] = fresh
            state = link[state]
        if state < 0:
            return fresh
        target = trans[state][word]
        if length[target] != length[state] + 1:
            copy = self._new(length[state] + 1, link[target], dict(trans[target]), owners, wholes)
            owners[copy].update(owners[target])
            link[target] = copy
            while state >= 0 and trans[state].get(word) == target:
                trans[state][word] = copy
                state = link[state]
            target = copy
        if fresh is None:
            return target
        link[fresh] = target
        return fresh

    def alerts(self, words: Sequence[bytes]) -> list[tuple[int, int, int]]:
        """(position, state, matched length) wherever the matched length reaches the state's alert."""
        trans, link, length, alert = self.trans, self.link, self.length, self.alert
        root = trans[0]
        state = matched = 0
        found = []
        for at, word in enumerate(words):
            step = trans[state].get(word)
            if step is None:
                if word not in root:
                    state = matched = 0
                    continue
                while step is None:
                    state = link[state]
                    step = trans[state].get(word)
                matched = length[state]
            state = step
            matched += 1
            if matched >= alert[state]:
                found.append((at, state, matched))
        return found

    def places(self, state: int) -> list[tuple[int, int, int]]:
        """(sequence, end, length) of every occurrence of a suffix of ``window`` words or more of the state, each with its longest."""
        known = self._places.get(state)
        if known is None:
            known, seen, own = [], set(), state
            while own > 0 and self.length[own] >= self.window:
                known += [(k, end, self.length[own]) for k, end in self.ends[own] if (k, end) not in seen]
                seen.update(self.ends[own])
                own = self.link[own]
            self._places[state] = known
        return known
