"""Exact cuts of any number of runs of any lengths at any rank.

A search works on strided subsequences, coarse to fine.  It is written as a
generator that yields the positions it must know and is sent their keys, so
searches for many targets advance in lockstep and share one probe job a round.
"""

from __future__ import annotations

import heapq
from collections.abc import Generator, Iterable
from dataclasses import dataclass, field
from fractions import Fraction

from evenmerge.counters import Bare, CostCounters, Counted, Largest
from evenmerge.probe import Probe
from evenmerge.runs import RunSet

#: Rows a run that a correction fetches ahead, each way.
AHEAD = 2


@dataclass
class CutResult:
    cut: dict[int, int]
    ceiling: tuple | None
    counters: CostCounters
    trace: list[dict] = field(default_factory=list)


Search = Generator[list[tuple[int, int]], dict[tuple[int, int], tuple], CutResult]


def rank_of(target: Fraction | int | float, total: int) -> int:
    """Integer rank of a target: ranks as they are, fractions of the total to the nearest row."""
    if isinstance(target, int) and not isinstance(target, bool):
        rank = target
    else:
        f = Fraction(target)
        if not 0 <= f <= 1:
            raise ValueError("a fraction lies in [0, 1]")
        rank = (2 * f.numerator * total + f.denominator) // (2 * f.denominator)
    if not 0 <= rank <= total:
        raise ValueError("a rank lies in [0, rows]")
    return rank


class _Known:
    """Keys a search has seen, as counted composites (key, run, position).

    A look-up counts when a step needs its key; what is fetched ahead and never
    needed is ``unused``.
    """

    def __init__(self, counters: CostCounters, kind: type[Counted] = Counted) -> None:
        self.counters, self.keys, self.used, self.kind = counters, {}, set(), kind

    def need(self, wanted: Iterable[tuple[int, int]], ahead: Iterable[tuple[int, int]] = ()) -> Generator:
        wanted = list(wanted)
        self.used.update(wanted)
        missing = [w for w in wanted if w not in self.keys]
        if missing:
            missing += [w for w in ahead if w not in self.keys]
            got = yield list(dict.fromkeys(missing))
            for w, k in got.items():
                if w not in self.keys:
                    self.keys[w] = self.kind((k, *w), self.counters)
        self.counters.lookups, self.counters.unused = len(self.used), len(self.keys) - len(self.used)

    def at(self, run: int, pos: int) -> Counted:
        return self.keys[(run, pos)]


def settle(heads: dict[int, int], counts: dict[int, int], stride: int, surplus: int, ceiling: Counted | None, known: _Known) -> Generator:
    """Bring the head to its size: drop its largest rows, or add the smallest of the rest."""
    if surplus == 0:
        known.counters.cases["equal"] += 1
        return ceiling
    if surplus > 0:
        known.counters.cases["surplus"] += 1
        yield from known.need([(r, h * stride) for r, h in heads.items() if h], [(r, (h - d) * stride) for r, h in heads.items() for d in range(1, AHEAD) if h > d])
        heap = [Largest(known.at(r, h * stride)) for r, h in heads.items() if h]
        heapq.heapify(heap)
        for _ in range(surplus):
            _, run, pos = heap[0].of.value
            heads[run] -= 1
            if heads[run]:
                yield from known.need([(run, heads[run] * stride)], [(run, (heads[run] - d) * stride) for d in range(1, AHEAD) if heads[run] > d])
                heapq.heapreplace(heap, Largest(known.at(run, heads[run] * stride)))
            else:
                heapq.heappop(heap)
        return heap[0].of if heap else None
    known.counters.cases["deficit"] += 1
    tails = [r for r, h in heads.items() if h < counts[r]]
    yield from known.need([(r, (heads[r] + 1) * stride) for r in tails], [(r, (heads[r] + 1 + d) * stride) for r in tails for d in range(1, AHEAD) if heads[r] + d < counts[r]])
    heap = [known.at(r, (heads[r] + 1) * stride) for r in tails]
    heapq.heapify(heap)
    for _ in range(-surplus):
        ceiling = heap[0]
        _, run, pos = ceiling.value
        heads[run] += 1
        if heads[run] < counts[run]:
            yield from known.need([(run, (heads[run] + 1) * stride)], [(run, (heads[run] + 1 + d) * stride) for d in range(1, AHEAD) if heads[run] + d < counts[run]])
            heapq.heapreplace(heap, known.at(run, (heads[run] + 1) * stride))
        else:
            heapq.heappop(heap)
    return ceiling


#: What equal keys are compared by: their address, which makes cuts unique, or nothing more.
TIES = {"canonical": Counted, "loose": Bare}


def search(sizes: dict[int, int], rank: int, trace: bool = False, ties: str = "canonical") -> Search:
    """Cut vector whose head is the ``rank`` smallest rows by (key, run, position).

    ``ties="loose"`` compares bare keys: the head has the asked size and no key
    above the tail's, but several cut vectors may be right.
    """
    counters = CostCounters()
    known, steps = _Known(counters, TIES[ties]), []
    total = sum(sizes.values())
    if rank in (0, total):
        # nothing to look up, so no ceiling either
        return CutResult(dict.fromkeys(sizes, 0) if rank == 0 else dict(sizes), None, counters, steps)
    stride = 1 << (max(sizes.values()).bit_length() - 1)
    counts = {r: n // stride for r, n in sizes.items()}
    yield from known.need([(r, stride) for r, c in counts.items() if c])
    rows = sorted((known.at(r, stride) for r, c in counts.items() if c))
    counters.basis_rows = len(rows)
    taken = rows[: rank * len(rows) // total]
    heads = dict.fromkeys(sizes, 0)
    for k in taken:
        heads[k.value[1]] = 1
    ceiling = taken[-1] if taken else None
    if trace:
        steps.append({"stride": stride, "cut": {r: h * stride for r, h in heads.items()}, "case": "basis"})
    while stride > 1:
        before = counters.lookups
        stride //= 2
        counters.levels += 1
        counts = {r: n // stride for r, n in sizes.items()}
        goal = rank * sum(counts.values()) // total
        heads = {r: 2 * h for r, h in heads.items()}
        doubt = [r for r, h in heads.items() if h < counts[r]] if ceiling is not None else []
        yield from known.need([(r, (heads[r] + 1) * stride) for r in doubt])
        joined = [r for r in doubt if not ceiling < known.at(r, (heads[r] + 1) * stride)]
        for r in joined:
            heads[r] += 1
        surplus = sum(heads.values()) - goal
        ceiling = yield from settle(heads, counts, stride, surplus, ceiling, known)
        counters.per_level.append(counters.lookups - before)
        if trace:
            steps.append({"stride": stride, "cut": {r: h * stride for r, h in heads.items()}, "joined": len(joined), "surplus": surplus, "ceiling": ceiling.value[0] if ceiling else None})
    return CutResult(heads, ceiling.value[0] if ceiling else None, counters, steps)


def run_searches(searches: list[Search], probe: Probe) -> list[CutResult]:
    """Advance all searches together; each round is one fetch of the union of their requests.

    Keys that the probe holds already are given without a round, so every search
    has come as far as it can before the next one.
    """
    results: list[CutResult | None] = [None] * len(searches)
    held = getattr(probe, "known", {})

    def advance(k: int, send) -> list[tuple[int, int]] | None:
        try:
            wanted = send()
            while all(w in held for w in wanted):
                wanted = searches[k].send({w: held[w] for w in wanted})
            return wanted
        except StopIteration as end:
            results[k] = end.value
            return None

    wanted = {k: ws for k, s in enumerate(searches) if (ws := advance(k, lambda s=s: next(s)))}
    while wanted:
        keys = probe.fetch({w for ws in wanted.values() for w in ws})
        wanted = {k: more for k, ws in wanted.items() if (more := advance(k, lambda k=k, ws=ws: searches[k].send({w: keys[w] for w in ws})))}
    return results


def find_cut(sizes: dict[int, int], target: Fraction | int | float, probe: Probe, trace: bool = False, ties: str = "canonical") -> CutResult:
    return run_searches([search(sizes, rank_of(target, sum(sizes.values())), trace, ties)], probe)[0]


def find_cuts(sizes: dict[int, int], targets: list[Fraction | int | float], probe: Probe, ties: str = "canonical") -> list[CutResult]:
    total = sum(sizes.values())
    return run_searches([search(sizes, rank_of(t, total), ties=ties) for t in targets], probe)


def place(run: int, size: int, most: tuple) -> Generator:
    """Rows of a run whose composite (key, run, position) is not above ``most``, by halving strides: log2 look-ups."""
    at, stride = 0, 1 << max(0, size.bit_length() - 1)
    counters = CostCounters()
    while stride and size:
        if at + stride <= size:
            counters.lookups += 1
            key = (yield [(run, at + stride)])[(run, at + stride)]
            counters.comparisons += 1
            if not most < (key, run, at + stride):
                at += stride
        stride //= 2
    return CutResult({run: at}, None, counters)


def places(sizes: dict[int, int], bounds: list[tuple], probe: Probe) -> list[CutResult]:
    """For each bound (a composite, or one that ends in infinities to take in all equal keys): rows of each run not above it."""
    found = run_searches([place(r, n, b) for b in bounds for r, n in sorted(sizes.items())], probe)
    out, m = [], len(sizes)
    for k in range(len(bounds)):
        mine, counters = found[k * m : (k + 1) * m], CostCounters()
        for x in mine:
            counters.lookups += x.counters.lookups
            counters.comparisons += x.counters.comparisons
        out.append(CutResult({r: p for x in mine for r, p in x.cut.items()}, None, counters))
    return out


def invariants(runs: dict[int, list], cut: dict[int, int]) -> tuple[int, bool]:
    """(head size, no head key above a tail key) of a cut of in-memory runs."""
    heads = [v[cut[r] - 1] for r, v in runs.items() if cut[r]]
    tails = [v[cut[r]] for r, v in runs.items() if cut[r] < len(v)]
    return sum(cut.values()), not heads or not tails or max(heads) <= min(tails)


__all__ = ["CutResult", "RunSet", "find_cut", "find_cuts", "invariants", "place", "places", "rank_of", "run_searches", "search", "settle"]
