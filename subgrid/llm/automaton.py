"""Generalised suffix automaton over token sequences, with matching statistics. Its size is linear in the number of tokens, however they repeat."""

from __future__ import annotations

from collections.abc import Iterator


class SuffixAutomaton:
    """All substrings of a set of token sequences.

    ``step`` keeps, while a stream is read, the longest suffix of what was read that is a
    substring of any sequence. Places where a state's strings end are a range of one list: all those of the states
    below it in the tree of suffix links, in depth-first order.
    """

    def __init__(self) -> None:
        self.next: list[dict[int, int]] = [{}]
        self.link = [-1]
        self.length = [0]
        self.own: list[list[tuple[int, int]]] = [[]]
        self.sizes: list[int] = []
        self.places: list[tuple[int, int]] = []
        self.low: list[int] = []
        self.high: list[int] = []
        self.nearest: list[int] = []
        self.whole_of: dict[int, list[int]] = {}

    def _state(self, length: int) -> int:
        self.next.append({})
        self.link.append(-1)
        self.length.append(length)
        self.own.append([])
        return len(self.link) - 1

    def _clone(self, p: int, q: int, token: int) -> int:
        c = self._state(self.length[p] + 1)
        self.next[c] = dict(self.next[q])
        self.link[c] = self.link[q]
        self.link[q] = c
        while p != -1 and self.next[p].get(token) == q:
            self.next[p][token] = c
            p = self.link[p]
        return c

    def _extend(self, last: int, token: int) -> int:
        if token in self.next[last]:
            q = self.next[last][token]
            return q if self.length[q] == self.length[last] + 1 else self._clone(last, q, token)
        cur, p = self._state(self.length[last] + 1), last
        while p != -1 and token not in self.next[p]:
            self.next[p][token] = cur
            p = self.link[p]
        if p == -1:
            self.link[cur] = 0
        else:
            q = self.next[p][token]
            self.link[cur] = q if self.length[q] == self.length[p] + 1 else self._clone(p, q, token)
        return cur

    def add(self, tokens: list[int]) -> int:
        """Add a sequence; its number counts from 0."""
        number, last = len(self.sizes), 0
        for i, token in enumerate(tokens):
            last = self._extend(last, token)
            self.own[last].append((number, i))
        if tokens:
            self.whole_of.setdefault(last, []).append(number)
        self.sizes.append(len(tokens))
        return number

    def close(self) -> "SuffixAutomaton":
        """Lay the places out along the tree of suffix links."""
        below: list[list[int]] = [[] for _ in self.link]
        for v in range(1, len(self.link)):
            below[self.link[v]].append(v)
        self.low, self.high, self.nearest = [0] * len(self.link), [0] * len(self.link), [0] * len(self.link)
        stack = [0]
        while stack:
            v = stack.pop()
            if v < 0:
                self.high[~v] = len(self.places)
                continue
            self.nearest[v] = v if v in self.whole_of else self.nearest[self.link[v]] if v else 0
            self.low[v] = len(self.places)
            self.places += self.own[v]
            stack.append(~v)
            stack += below[v]
        self.own = []
        return self

    def ends(self, state: int) -> list[tuple[int, int]]:
        """(sequence, place) of every end of the state's strings."""
        return self.places[self.low[state] : self.high[state]]

    def whole(self, state: int, length: int) -> Iterator[int]:
        """Sequences that are, whole, a suffix of the ``length`` tokens matched so far."""
        v = self.nearest[state]
        while v:
            for n in self.whole_of[v]:
                if self.sizes[n] <= length:
                    yield n
            v = self.nearest[self.link[v]]

    def step(self, state: int, length: int, token: int) -> tuple[int, int]:
        while state and token not in self.next[state]:
            state = self.link[state]
            length = self.length[state]
        to = self.next[state].get(token)
        return (0, 0) if to is None else (to, length + 1)

    def holder(self, state: int, size: int) -> int:
        """State of the suffix of ``size`` tokens of what ``state`` stands for."""
        while self.length[self.link[state]] >= size:
            state = self.link[state]
        return state
