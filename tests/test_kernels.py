"""Kernels against brute force by the definition, on worked strings and random ones."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from uniqwin.functions import automaton, matches, scans, sequences, suffix_tree

GOLDEN = {
    "11011001": ([4, 4, 5, 7, 7, 7, None, None], [(2, 4), (3, 5), (6, 7)], [(1, 4), (2, 4), (2, 4), (2, 4), (3, 5), (6, 7), (6, 7), (6, 8)]),
    "aabccabbcb": ([2, 4, 5, 5, 6, 8, 8, 10, 10, None], [(1, 2), (2, 4), (4, 5), (5, 6), (7, 8), (9, 10)], [(1, 2), (1, 2), (1, 3), (4, 5), (4, 5), (5, 6), (7, 8), (7, 8), (9, 10), (9, 10)]),
    "aabccabc": ([2, 5, 5, 5, 6, None, None, None], [(1, 2), (4, 5), (5, 6)], [(1, 2), (1, 2), (1, 3), (4, 5), (4, 5), (5, 6), (5, 7), (5, 8)]),
    "abba": ([2, 3, 4, None], [(1, 2), (2, 3), (3, 4)], [(1, 2), (1, 2), (2, 3), (3, 4)]),
    "abbbbc": ([1, 5, 6, 6, 6, 6], [(1, 1), (2, 5), (6, 6)], [(1, 1), (1, 2), (1, 3), (4, 6), (5, 6), (6, 6)]),
    "aaaaa": ([5, None, None, None, None], [(1, 5)], [(1, 5)] * 5),
}


def solve(texts, k=1):
    batch = sequences.of(texts)
    stops = matches.forward_stops(batch, k)
    first = matches.kernel_starts(batch, stops)
    return batch, stops, first, stops[first], matches.Answers.of(batch, first, stops[first])


@pytest.mark.parametrize("text", GOLDEN)
def test_worked_strings(text):
    forward, kernels, leftmost = GOLDEN[text]
    batch, stops, first, last, answers = solve([text])
    assert [None if s < 0 else s + 1 for s in stops] == forward
    assert list(zip(first + 1, last + 1)) == kernels
    start, stop, _ = answers.leftmost()
    assert list(zip(start + 1, stop + 1)) == leftmost
    sweep = scans.Sweep([None, *forward])
    assert sweep.run() == leftmost
    assert [scans.walk([None, *forward], p)[:2] for p in range(1, len(text) + 1)] == leftmost


def test_full_set_at_one_position():
    _, _, _, _, answers = solve(["aabccabbcb"])
    who, start, stop = answers.all()
    assert [(a + 1, b + 1) for w, a, b in zip(who, start, stop) if w == 2] == [(1, 3), (2, 4), (3, 5)]


def check(texts, k):
    batch, stops, first, last, answers = solve(texts, k)
    who, start, stop = answers.all()
    back = matches.backward_starts(batch, first, last)
    for r, text in enumerate(texts):
        o = int(batch.offsets[r])
        brute = scans.brute_forward(text, k)
        assert [None if s < 0 else s - o + 1 for s in stops[o : o + len(text)]] == brute[1:]
        assert automaton.forward_stops([ord(c) for c in text], k) == brute[1:]
        mirrored = [None if s is None else len(text) + 1 - s for s in reversed(scans.brute_forward(text[::-1], k)[1:])]
        assert [None if b < 0 else b - o + 1 for b in back[o : o + len(text)]] == mirrored
        expected = scans.brute_answers(text, k)
        for i in range(len(text)):
            at = np.flatnonzero(who == o + i)
            assert [(a - o + 1, b - o + 1) for a, b in zip(start[at], stop[at])] == expected[i]
        if k == 1 and text:
            tree = suffix_tree.build([ord(c) for c in text])
            assert tree.match_lengths() == [(brute[p] - p if brute[p] else len(text) - p + 1) for p in range(1, len(text) + 1)]
            sweep = scans.Sweep(brute)
            assert sweep.run() == [e[0] for e in expected]
            assert [scans.walk(brute, p)[:2] for p in range(1, len(text) + 1)] == [e[0] for e in expected]
            depth = matches.depths(batch, first, last)[o : o + len(text)]
            assert sweep.longest_cascade <= max(depth)
            assert 0 <= max(depth) <= -(-len(text) // 2)
            assert len({a for a, _ in zip(first, last)}) == len(first) == len(set(last.tolist()))
            lengths = answers.length[o : o + len(text)]
            assert (np.abs(np.diff(lengths)) <= 1).all()


@settings(max_examples=120, deadline=None)
@given(st.lists(st.text(alphabet="abc", max_size=18), min_size=1, max_size=4), st.sampled_from([1, 2, 3]))
def test_engines_equal_brute_force(texts, k):
    check(texts, k)


@pytest.mark.parametrize("text", ["", "a", "abcdefgh", "ababababab", "abcabcabcabc", "xyzxyz" * 2, "😀a😀b😀a", "aaaaaaaabaacbb"])
def test_special_strings(text):
    check([text, "b", text], 1)


def test_tree_trace_and_occurrences():
    tree = suffix_tree.build([ord(c) for c in "11011001"], traced=True)
    assert tree.occurrences([ord(c) for c in "11"]) == [1, 4]
    assert tree.occurrences([ord("7")]) == []
    assert {case for _, _, case in tree.trace} == {2, 3}
    assert sum(case == 2 for _, _, case in tree.trace) == 9  # a leaf per suffix and the end mark


def test_newest_answer_is_the_backward_window_of_the_prefix():
    rng = random.Random(5)
    for _ in range(40):
        text = "".join(rng.choice("ab") for _ in range(14))
        a = automaton.Automaton()
        for p, c in enumerate(text, 1):
            size = a.append(ord(c))
            assert scans.brute_answers(text[:p])[-1][0] == (p - size + 1, p)


@pytest.mark.parametrize(("sigma", "most", "mean"), [(3, 11, 5.8), (5, 8, 4.8), (8, 7, 4.34), (10, 6, 3.82)])
def test_overlap_of_uniform_strings(sigma, most, mean):
    batch = sequences.Batch(np.random.default_rng(1).integers(0, sigma, 100_000), np.array([0, 100_000]))
    stops = matches.forward_stops(batch)
    first = matches.kernel_starts(batch, stops)
    depth = matches.depths(batch, first, stops[first])
    assert abs(depth.mean() - mean) < 0.1
    assert abs(depth.max() - most) <= 1


def test_walk_probes_fall_with_the_alphabet_and_grow_with_length():
    def probes(n, sigma):
        batch = sequences.Batch(np.random.default_rng(2).integers(0, sigma, n), np.array([0, n]))
        stops = matches.forward_stops(batch)
        forward = [None, *(None if s < 0 else int(s) + 1 for s in stops)]
        return np.mean([scans.walk(forward, p)[2] for p in range(1, n + 1, 7)])

    assert probes(20_000, 3) > probes(20_000, 10)
    assert probes(50_000, 3) > probes(5_000, 3)
