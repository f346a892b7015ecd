"""Suffix automaton over words of several sequences, with weighted occurrence counts."""

from __future__ import annotations

from collections.abc import Hashable, Sequence


class SuffixAutomaton:
    """All substrings of the sequences added, each with the weight of its occurrences."""

    def __init__(self):
        self.next: list[dict[Hashable, int]] = [{}]
        self.link, self.length, self.weight = [-1], [0], [0]
        self.counted = False

    def _state(self, length: int, moves: dict, link: int) -> int:
        self.next.append(moves)
        self.length.append(length)
        self.link.append(link)
        self.weight.append(0)
        return len(self.length) - 1

    def _split(self, at: int, symbol: Hashable) -> int:
        """The state behind ``symbol`` whose longest string is one longer than that of ``at``."""
        to = self.next[at][symbol]
        if self.length[to] == self.length[at] + 1:
            return to
        part = self._state(self.length[at] + 1, dict(self.next[to]), self.link[to])
        self.link[to] = part
        while at >= 0 and self.next[at].get(symbol) == to:
            self.next[at][symbol] = part
            at = self.link[at]
        return part

    def add(self, sequence: Sequence[Hashable], weight: int = 1) -> None:
        """Append one sequence; substrings never run across sequences."""
        last = 0
        for symbol in sequence:
            if symbol in self.next[last]:
                last = self._split(last, symbol)
            else:
                new = self._state(self.length[last] + 1, {}, 0)
                at = last
                while at >= 0 and symbol not in self.next[at]:
                    self.next[at][symbol] = new
                    at = self.link[at]
                if at >= 0:
                    self.link[new] = self._split(at, symbol)
                last = new
            self.weight[last] += weight

    def count(self) -> None:
        """Carry the weights from longer strings to their suffixes."""
        for state in sorted(range(1, len(self.length)), key=self.length.__getitem__, reverse=True):
            self.weight[self.link[state]] += self.weight[state]
        self.counted = True

    def matches(self, sequence: Sequence[Hashable], window: int, least: int) -> list[tuple[int, int]]:
        """Maximal spans (start, end) made of windows that occur with weight ``least`` or more.

        Streams the sequence for its matching statistics: after each symbol the state of the longest
        suffix that the automaton knows, cut to the window.
        """
        spans: list[tuple[int, int]] = []
        state = size = 0
        nexts, link, length, weight = self.next, self.link, self.length, self.weight
        for i, symbol in enumerate(sequence, 1):
            while state and symbol not in nexts[state]:
                state = link[state]
                size = length[state]
            if symbol in nexts[state]:
                state = nexts[state][symbol]
                size += 1
            while state and length[link[state]] >= window:
                state = link[state]
            size = min(size, length[state])
            if size >= window and weight[state] >= least:
                if spans and spans[-1][1] >= i - window:
                    spans[-1] = (spans[-1][0], i)
                else:
                    spans.append((i - window, i))
        return spans
