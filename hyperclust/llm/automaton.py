"""Suffix automata over word sequences, and matching statistics against them."""

from __future__ import annotations

from collections.abc import Iterable, Iterator


class SuffixAutomaton:
    """All runs of words of a set of reference spans.

    Spans are divided by symbols that occur nowhere else, so no match goes from
    one span into the next.  The number of states is at most twice the number of
    words; a caller bounds memory by bounding the reference.
    """

    def __init__(self) -> None:
        self.next: list[dict[int, int]] = [{}]
        self.link = [-1]
        self.length = [0]
        self.count = [0]
        self.words: dict[bytes, int] = {}
        self._last, self._mark = 0, -1

    def _extend(self, symbol: int) -> None:
        step, link, length = self.next, self.link, self.length
        new, at = len(length), self._last
        step.append({})
        length.append(length[at] + 1)
        link.append(0)
        self.count.append(1)
        while at >= 0 and symbol not in step[at]:
            step[at][symbol] = new
            at = link[at]
        if at >= 0:
            to = step[at][symbol]
            if length[to] == length[at] + 1:
                link[new] = to
            else:
                twin = len(length)
                step.append(step[to].copy())
                length.append(length[at] + 1)
                link.append(link[to])
                self.count.append(0)
                while at >= 0 and step[at].get(symbol) == to:
                    step[at][symbol] = twin
                    at = link[at]
                link[to] = link[new] = twin
        self._last = new

    def add(self, span: Iterable[bytes]) -> None:
        """Append one reference span."""
        words = self.words
        for word in span:
            self._extend(words.setdefault(word, len(words)))
        self._extend(self._mark)
        self._mark -= 1

    def finish(self) -> SuffixAutomaton:
        """Count the occurrences of every state's runs."""
        for state in sorted(range(1, len(self.length)), key=self.length.__getitem__, reverse=True):
            if self.link[state] > 0:
                self.count[self.link[state]] += self.count[state]
        return self

    def statistics(self, words: Iterable[bytes]) -> Iterator[int]:
        """Length of the longest run that ends at each word and lies in the reference."""
        for _, found in self._walk(words, None):
            yield found

    def runs(self, words: Iterable[bytes], length: int) -> Iterator[int]:
        """For each word, the state of the run of ``length`` words that ends there, or -1."""
        for state, found in self._walk(words, length):
            yield state if found == length else -1

    def _walk(self, words: Iterable[bytes], limit: int | None) -> Iterator[tuple[int, int]]:
        step, link, longest, ids = self.next, self.link, self.length, self.words
        at, found = 0, 0
        for word in words:
            symbol = ids.get(word)
            if symbol is None:
                at, found = 0, 0
            else:
                while at and symbol not in step[at]:
                    at = link[at]
                    found = longest[at]
                if symbol in step[at]:
                    at = step[at][symbol]
                    found += 1
                if limit is not None and found >= limit:
                    found = limit
                    while longest[link[at]] >= limit:
                        at = link[at]
            yield at, found
