"""Cuts of equal runs whose length with pads is a power of two plus one.

A run has rows at positions 1..N-1, N a power of two; positions 0 and N are pads
below and above all keys.  Shorter runs may be filled up with more pads above, so
that any run set can be cut this way.  For i of m parts the head has exactly i (N + 1)
elements, pads counted.  Real rows of a head are therefore i (N + 1) - m, at
least 0 and at most m (N - 1).
"""

from __future__ import annotations

import heapq
from collections.abc import Generator

from evenmerge.counters import CostCounters, Counted, Largest
from evenmerge.cuts.general import CutResult, run_searches
from evenmerge.probe import Probe


def first_level(i: int, m: int) -> int:
    """Coarsest level at which the head can hold every lower pad."""
    level = 0
    while i * ((1 << level) + 1) < m:
        level += 1
    return level


class _Padded:
    """Keys of one search, pads answered without a look-up."""

    def __init__(self, length: int, counters: CostCounters, sizes: dict[int, int] | None = None) -> None:
        self.length, self.counters, self.keys, self.sizes = length, counters, {}, sizes or {}

    def _pad(self, run: int, pos: int) -> bool:
        return pos > self.sizes.get(run, self.length - 1)

    def need(self, wanted) -> Generator:
        missing = [w for w in dict.fromkeys(wanted) if w[1] > 0 and not self._pad(*w) and w not in self.keys]
        if missing:
            got = yield missing
            for w, k in got.items():
                self.keys[w] = Counted(((1, k), *w), self.counters)
                self.counters.lookups += 1

    def at(self, run: int, pos: int) -> Counted:
        if pos == 0:
            return Counted(((0,), run, pos), self.counters)
        if self._pad(run, pos):
            return Counted(((2,), run, pos), self.counters)
        return self.keys[(run, pos)]


def search(runs: list[int], length: int, i: int, trace: bool = False, sizes: dict[int, int] | None = None):
    """Cut of part ``i`` of ``len(runs)``; cut positions are those of the last head element, 0 the lower pad."""
    m, counters = len(runs), CostCounters()
    known, steps = _Padded(length, counters, sizes), []
    top = length.bit_length() - 1
    level = first_level(i, m)
    if level > top:
        raise ValueError("the head cannot hold all lower pads; use the general method")
    stride = length >> level
    places = [(r, p * stride) for r in runs for p in range((1 << level) + 1)]
    yield from known.need(places)
    rows = sorted(known.at(r, p) for r, p in places)
    counters.basis_rows = len(rows)
    head = rows[: i * ((1 << level) + 1)]
    last = {r: 0 for r in runs}
    for k in head:
        last[k.value[1]] = max(last[k.value[1]], k.value[2])
    ceiling = max(head)
    note = lambda **more: steps.append({"stride": stride, "cut": dict(last), "ceiling": ceiling.value[0][1] if len(ceiling.value[0]) > 1 else None, **more})
    if trace:
        note(case="basis")
    while stride > 1:
        before = counters.lookups
        stride //= 2
        counters.levels += 1
        doubt = [r for r in runs if last[r] < length]
        yield from known.need([(r, last[r] + stride) for r in doubt])
        joined = [r for r in doubt if not ceiling < known.at(r, last[r] + stride)]
        for r in joined:
            last[r] += stride
        surplus = sum(p // stride + 1 for p in last.values()) - i * (length // stride + 1)
        if surplus > 0:
            yield from known.need([(r, last[r]) for r in runs])
            heap = [Largest(known.at(r, last[r])) for r in runs]
            heapq.heapify(heap)
            for _ in range(surplus):
                _, r, _ = heap[0].of.value
                last[r] -= stride
                yield from known.need([(r, last[r])])
                heapq.heapreplace(heap, Largest(known.at(r, last[r])))
            ceiling = heap[0].of
        elif surplus < 0:
            tails = [r for r in runs if last[r] < length]
            yield from known.need([(r, last[r] + stride) for r in tails])
            heap = [known.at(r, last[r] + stride) for r in tails]
            heapq.heapify(heap)
            for _ in range(-surplus):
                ceiling = heap[0]
                _, r, p = ceiling.value
                last[r] = p
                if p < length:
                    yield from known.need([(r, p + stride)])
                    heapq.heapreplace(heap, known.at(r, p + stride))
                else:
                    heapq.heappop(heap)
        counters.cases["surplus" if surplus > 0 else "deficit" if surplus < 0 else "equal"] += 1
        counters.per_level.append(counters.lookups - before)
        if trace:
            note(joined=len(joined), surplus=surplus)
    return CutResult(last, ceiling.value[0][1] if len(ceiling.value[0]) > 1 else None, counters, steps)


def _checked(sizes: dict[int, int], fill: bool = False) -> int:
    if fill:
        return 1 << max(sizes.values(), default=0).bit_length()
    lengths = set(sizes.values())
    if len(lengths) != 1:
        raise ValueError("padded cuts need runs of one length")
    length = lengths.pop() + 1
    if length & (length - 1):
        raise ValueError("padded cuts need 2^k - 1 rows a run")
    return length


def find_cut(sizes: dict[int, int], i: int, probe: Probe, trace: bool = False, fill: bool = False) -> CutResult:
    """Cut of part i of m = number of runs, 1 <= i <= m; ``fill`` pads shorter runs."""
    if not 1 <= i <= len(sizes):
        raise ValueError("1 <= i <= m")
    return run_searches([search(sorted(sizes), _checked(sizes, fill), i, trace, sizes)], probe)[0]


def find_cuts(sizes: dict[int, int], probe: Probe, fill: bool = False) -> list[CutResult]:
    length = _checked(sizes, fill)
    return run_searches([search(sorted(sizes), length, i, sizes=sizes) for i in range(1, len(sizes) + 1)], probe)


def real_rows(cut: dict[int, int], sizes: dict[int, int]) -> dict[int, int]:
    """Cut in real rows: a cut at the upper pad holds the whole run."""
    return {r: min(p, sizes[r]) for r, p in cut.items()}
