"""Two runs: exact halves and exact splits into any number of parts, by binary search."""

from __future__ import annotations

from evenmerge.counters import CostCounters, Counted
from evenmerge.cuts.general import CutResult, _Known, run_searches
from evenmerge.probe import Probe


def search(a: int, n_a: int, b: int, n_b: int, rank: int):
    """Rows of run ``a`` among the ``rank`` smallest of both, by bisection of its count."""
    counters = CostCounters()
    known = _Known(counters)
    lo, hi = max(0, rank - n_b), min(n_a, rank)
    while lo < hi:
        counters.levels += 1
        mid = (lo + hi) // 2
        # row mid + 1 of a belongs to the head if it is below row rank - mid of b
        yield from known.need([(a, mid + 1), (b, rank - mid)])
        mine: Counted = known.at(a, mid + 1)
        if mine < known.at(b, rank - mid):
            lo = mid + 1
        else:
            hi = mid
    return CutResult({a: lo, b: rank - lo}, None, counters)


def split(sizes: dict[int, int], parts: int, probe: Probe) -> list[CutResult]:
    """Cuts of ``parts`` equal parts of exactly two runs."""
    (a, n_a), (b, n_b) = sorted(sizes.items())
    total = n_a + n_b
    return run_searches([search(a, n_a, b, n_b, j * total // parts) for j in range(1, parts + 1)], probe)


def halve(sizes: dict[int, int], probe: Probe) -> CutResult:
    """The cut at half of two runs."""
    return split(sizes, 2, probe)[0]
