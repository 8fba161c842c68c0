"""Suffix automaton of a growing sequence: constant amortised time per symbol."""

from __future__ import annotations


class Automaton:
    """State 0 is the empty string. ``link`` is the suffix link, ``length`` the longest string of a state."""

    def __init__(self) -> None:
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length, self.prefix = [-1], [0], [False]
        self.last = 0
        self.states: list[int] = []

    def append(self, symbol: int) -> int:
        """Add a symbol; returns the length of the shortest window that stops at it and is unique so far."""
        new = self._state({}, self.length[self.last] + 1, True)
        p = self.last
        while p >= 0 and symbol not in self.next[p]:
            self.next[p][symbol] = new
            p = self.link[p]
        if p < 0:
            self.link[new] = 0
        else:
            q = self.next[p][symbol]
            if self.length[q] == self.length[p] + 1:
                self.link[new] = q
            else:
                copy = self._state(dict(self.next[q]), self.length[p] + 1, False)
                self.link[copy] = self.link[q]
                self.link[q] = self.link[new] = copy
                while p >= 0 and self.next[p].get(symbol) == q:
                    self.next[p][symbol] = copy
                    p = self.link[p]
        self.last = new
        self.states.append(new)
        return self.length[self.link[new]] + 1

    def _state(self, out: dict[int, int], length: int, prefix: bool) -> int:
        self.next.append(out)
        self.link.append(-1)
        self.length.append(length)
        self.prefix.append(prefix)
        return len(self.next) - 1

    def occurrences(self) -> list[int]:
        """How often the strings of each state occur."""
        count = [int(p) for p in self.prefix]
        for v in sorted(range(1, len(count)), key=self.length.__getitem__, reverse=True):
            count[self.link[v]] += count[v]
        return count

    def backward_lengths(self, max_occ: int = 1) -> list[int | None]:
        """Length of the shortest window that stops at each position and occurs at most ``max_occ`` times, None if there is none."""
        count, top = self.occurrences(), [0] * len(self.next)
        for v in sorted(range(1, len(count)), key=self.length.__getitem__):
            top[v] = v if count[v] > max_occ else top[self.link[v]]  # the nearest state on the way up that repeats
        return [None if top[s] == s else self.length[top[s]] + 1 for s in self.states]


def forward_stops(sequence, max_occ: int = 1) -> list[int | None]:
    """Stop (from 1) of each position's forward window: the backward windows of the reversed sequence."""
    a = Automaton()
    for symbol in reversed(list(sequence)):
        a.append(int(symbol))
    back = a.backward_lengths(max_occ)
    n = len(back)
    return [None if (size := back[n - p]) is None else p + size - 1 for p in range(1, n + 1)]
