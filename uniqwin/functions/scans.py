"""The two sequential methods on one sequence: a walk per query, and a sweep that precomputes all answers.

Windows here are (start, stop) with positions from 1. ``forward`` is a list with the stop
of the forward window of each position at its index, None where there is none; index 0 is unused.
"""

from __future__ import annotations

from dataclasses import dataclass, field

Stops = list[int | None]


def walk(forward: Stops, p: int) -> tuple[int, int, int]:
    """The leftmost answer at ``p`` and how many forward windows were looked at.

    From p to the left: a window from an earlier start has to reach p, so it is at least as
    long as the way back; once that is more than the best so far, no earlier start can win.
    """
    n = len(forward) - 1
    start, stop = (p, forward[p]) if forward[p] else (1, n)
    probes, k = 1, p - 1
    while k >= 1 and p - k + 1 <= stop - start + 1:
        probes += 1
        if reach := forward[k]:
            reach = max(reach, p)
            if reach - k <= stop - start:
                start, stop = k, reach
        k -= 1
    return start, stop, probes


@dataclass
class Sweep:
    """State of the left-to-right pass: the previous answer, and at most one parked kernel per position."""

    forward: Stops
    parked: dict[int, tuple[int, int]] = field(default_factory=dict)
    deferrals: int = 0
    longest_cascade: int = 0

    def is_kernel(self, p: int) -> bool:
        stop, n = self.forward[p], len(self.forward) - 1
        return stop is not None and (p == n or self.forward[p + 1] is None or stop < self.forward[p + 1])

    def defer(self, kernel: tuple[int, int], slot: int) -> None:
        """Park a kernel that lost, at ``slot``; where two meet, the shorter (then earlier) stays and the other moves on behind it."""
        visits = 0
        while slot <= kernel[1]:
            visits += 1
            other = self.parked.get(slot)
            if other is None:
                self.parked[slot] = kernel
                break
            stays, moves = sorted((kernel, other), key=_order)
            self.parked[slot] = stays
            kernel, slot = moves, stays[1] + 1
        self.deferrals += bool(visits)
        self.longest_cascade = max(self.longest_cascade, visits)

    def run(self) -> list[tuple[int, int]]:
        """The leftmost answer of every position, from position 1."""
        answers: list[tuple[int, int]] = []
        for p in range(1, len(self.forward)):
            own = (p, self.forward[p]) if self.forward[p] else None
            waiting = self.parked.pop(p, None)
            before = None
            if answers:
                start, stop = answers[-1]
                before = (start, max(stop, p))
            winner = min((w for w in (own, waiting, before) if w), key=_order)
            for loser in (waiting, own if own and self.is_kernel(p) else None):
                if loser and loser != winner and loser[1] > winner[1]:
                    self.defer(loser, winner[1] + 1)
            answers.append(winner)
        return answers


def _order(window: tuple[int, int]) -> tuple[int, int]:
    return window[1] - window[0], window[0]


def brute_counts(sequence) -> dict:
    """Occurrences of every window's content."""
    counts: dict = {}
    n = len(sequence)
    for i in range(n):
        for j in range(i + 1, n + 1):
            content = tuple(sequence[i:j])
            counts[content] = counts.get(content, 0) + 1
    return counts


def brute_forward(sequence, max_occ: int = 1) -> Stops:
    counts, n = brute_counts(sequence), len(sequence)
    return [None, *(next((j for j in range(i, n + 1) if counts[tuple(sequence[i - 1 : j])] <= max_occ), None) for i in range(1, n + 1))]


def brute_answers(sequence, max_occ: int = 1) -> list[list[tuple[int, int]]]:
    """All shortest windows around each position that occur at most ``max_occ`` times, by the definition."""
    counts, n = brute_counts(sequence), len(sequence)
    out = []
    for p in range(1, n + 1):
        for length in range(1, n + 1):
            found = [(i, i + length - 1) for i in range(max(1, p - length + 1), min(p, n - length + 1) + 1) if counts[tuple(sequence[i - 1 : i + length - 1])] <= max_occ]
            if found:
                break
        else:
            found = [(1, n)]
        out.append(found)
    return out
