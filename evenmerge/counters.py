"""What a cut search costs: look-ups, comparisons, levels, cases."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field
from functools import total_ordering
from typing import Any


@dataclass
class CostCounters:
    lookups: int = 0
    comparisons: int = 0
    levels: int = 0
    basis_rows: int = 0
    cases: Counter = field(default_factory=Counter)
    per_level: list[int] = field(default_factory=list)
    #: Keys fetched ahead that no step has used.
    unused: int = 0
    jobs: int = 0


@total_ordering
class Counted:
    """Composite (key, run, position) whose comparisons are counted."""

    __slots__ = ("counters", "value")

    def __init__(self, value: Any, counters: CostCounters) -> None:
        self.value, self.counters = value, counters

    def __lt__(self, other: Counted) -> bool:
        self.counters.comparisons += 1
        return self.value < other.value

    def __eq__(self, other: object) -> bool:
        return isinstance(other, Counted) and self.value == other.value

    __hash__ = None


class Bare(Counted):
    """Key without its address in comparisons: equal keys of different places are equal."""

    __slots__ = ()

    def __lt__(self, other: Counted) -> bool:
        self.counters.comparisons += 1
        return self.value[0] < other.value[0]


class Largest:
    """Heap entry: the largest comes first."""

    __slots__ = ("of",)

    def __init__(self, of: Counted) -> None:
        self.of = of

    def __lt__(self, other: Largest) -> bool:
        return other.of < self.of
