"""Cut searches against brute force, the worked example, cost bounds."""

import math
from fractions import Fraction

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from evenmerge.cuts import general, padded, pairwise
from evenmerge.probe import MemoryProbe

EXAMPLE = {1: [4, 20, 21, 27, 28, 29, 31], 2: [1, 2, 9, 13, 14, 15, 19], 3: [2, 3, 4, 5, 6, 6, 7], 4: [7, 8, 9, 10, 11, 12, 21]}


def brute(runs, rank):
    rows = sorted((v, r, p) for r, values in runs.items() for p, v in enumerate(values, 1))[:rank]
    return {r: sum(x[1] == r for x in rows) for r in runs}


def sizes(runs):
    return {r: len(v) for r, v in runs.items()}


def test_worked_example_level_by_level():
    found = padded.find_cut(sizes(EXAMPLE), 2, MemoryProbe(EXAMPLE), trace=True)
    assert [tuple(s["cut"].values()) for s in found.trace] == [(0, 0, 0, 0), (0, 0, 4, 4), (0, 2, 6, 4), (1, 3, 7, 3)]
    assert [s["ceiling"] for s in found.trace[1:]] == [10, 10, 9]
    assert [s["joined"] for s in found.trace[1:]] == [0, 2, 3]
    assert [s["surplus"] for s in found.trace[1:]] == [-2, 0, 1]
    assert found.counters.levels == 3 and dict(found.counters.cases) == {"deficit": 1, "equal": 1, "surplus": 1}


def test_general_agrees_with_the_example():
    found = general.find_cut(sizes(EXAMPLE), Fraction(1, 2), MemoryProbe(EXAMPLE))
    assert found.cut == {1: 1, 2: 3, 3: 7, 4: 3} and found.ceiling == 9
    head, ordered = general.invariants(EXAMPLE, found.cut)
    assert head == 14 and ordered


runs_strategy = st.dictionaries(st.integers(0, 7), st.lists(st.integers(0, 9), max_size=40).map(sorted), min_size=1, max_size=8)


@settings(max_examples=300, deadline=None)
@given(runs_strategy, st.integers(0, 10**6))
def test_general_is_the_unique_cut(runs, seed):
    total = sum(map(len, runs.values()))
    rank = seed % (total + 1)
    found = general.find_cut(sizes(runs), rank, MemoryProbe(runs))
    assert found.cut == brute(runs, rank)
    longest = max(map(len, runs.values()))
    m = len(runs)
    if 0 < rank < total:
        assert found.counters.levels == int(math.log2(longest))
        assert found.counters.basis_rows <= m
        assert all(n <= 3 * m + 1 for n in found.counters.per_level)
        assert found.counters.comparisons <= 40 * m * (math.ceil(math.log2(m)) + 1) * (found.counters.levels + 1)


@settings(max_examples=150, deadline=None)
@given(st.integers(1, 5), st.integers(1, 6), st.randoms(use_true_random=False))
def test_padded_pieces(k, m, rng):
    runs = {r: sorted(rng.randint(0, 9) for _ in range(2**k - 1)) for r in range(m)}
    for i in range(1, m + 1):
        if i * (2**k + 1) < m:
            with pytest.raises(ValueError):
                padded.find_cut(sizes(runs), i, MemoryProbe(runs))
            continue
        found = padded.find_cut(sizes(runs), i, MemoryProbe(runs))
        real = padded.real_rows(found.cut, sizes(runs))
        rows = min(max(i * (2**k + 1) - m, 0), m * (2**k - 1))
        assert real == brute(runs, rows)
        assert found.counters.basis_rows >= m / Fraction(i, m) or found.counters.basis_rows >= m


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 9), max_size=30).map(sorted), st.lists(st.integers(0, 9), max_size=30).map(sorted), st.integers(1, 7))
def test_pairwise_split(a, b, parts):
    runs = {0: a, 1: b}
    for j, found in enumerate(pairwise.split(sizes(runs), parts, MemoryProbe(runs)), 1):
        assert found.cut == brute(runs, j * (len(a) + len(b)) // parts)


def test_late_short_runs_empty_runs_and_ends():
    runs = {0: list(range(1000)), **{r: [r * 37] for r in range(1, 21)}, 30: []}
    total = 1020
    for rank in (0, 1, 17, 510, 1019, 1020):
        assert general.find_cut(sizes(runs), rank, MemoryProbe(runs)).cut == brute(runs, rank)
    assert general.find_cut({0: 0, 1: 0}, 0, MemoryProbe({0: [], 1: []})).cut == {0: 0, 1: 0}
    with pytest.raises(ValueError):
        general.rank_of(total + 1, total)
    with pytest.raises(ValueError):
        general.rank_of(Fraction(3, 2), total)


def test_padded_runs_of_any_length():
    runs = {0: list(range(0, 90, 3)), 1: [5] * 7, 2: [], 3: list(range(40))}
    sizes_ = sizes(runs)
    length = 64
    for i in range(1, 5):
        found = padded.find_cut(sizes_, i, MemoryProbe(runs), fill=True)
        assert padded.real_rows(found.cut, sizes_) == brute(runs, min(max(i * (length + 1) - 4, 0), sum(sizes_.values())))


def test_halves_of_two_runs():
    for a, b in (([1, 3, 5, 7], [2, 2, 2]), ([], [1, 2]), ([4] * 5, [4] * 6), ([], [])):
        runs = {0: a, 1: b}
        assert pairwise.halve(sizes(runs), MemoryProbe(runs)).cut == brute(runs, (len(a) + len(b)) // 2)


def test_fraction_is_within_a_row():
    for n in (1, 2, 7, 10, 99):
        for f in (Fraction(1, 3), Fraction(1, 2), Fraction(99, 100), 0.1):
            assert abs(general.rank_of(f, n) - Fraction(f) * n) <= Fraction(1, 2)
