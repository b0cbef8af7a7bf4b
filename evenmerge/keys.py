"""Sort keys: column order for Spark, the same order for Python values on the driver."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import total_ordering
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

RESERVED = ("run_id", "pos", "piece_id")
#: Columns of this beginning are the engine's own.
OWN = "__em_"


@total_ordering
class Reversed:
    """Value that sorts the other way round."""

    __slots__ = ("value",)

    def __init__(self, value: Any) -> None:
        self.value = value

    def __eq__(self, other: object) -> bool:
        return isinstance(other, Reversed) and self.value == other.value

    def __lt__(self, other: Reversed) -> bool:
        return other.value < self.value

    def __hash__(self) -> int:
        return hash(self.value)


@dataclass(frozen=True)
class Part:
    """One column of a key."""

    name: str
    descending: bool = False
    nulls_first: bool = True


@dataclass(frozen=True)
class SortKey:
    """Ordered key columns; ties are broken by (run_id, pos) wherever positions are compared."""

    parts: tuple[Part, ...]

    @staticmethod
    def of(*columns: str | Part) -> SortKey:
        """``"a"``, ``"-a"`` (descending, nulls last) or a :class:`Part`."""
        parts = []
        for c in columns:
            if isinstance(c, Part):
                parts.append(c)
            elif c.startswith("-"):
                parts.append(Part(c[1:], True, False))
            else:
                parts.append(Part(c))
        return SortKey(tuple(parts))

    @property
    def names(self) -> list[str]:
        return [p.name for p in self.parts]

    def order(self) -> list[Column]:
        """Sort expressions with explicit null placement."""
        out = []
        for p in self.parts:
            c = F.col(p.name)
            if p.descending:
                out.append(c.desc_nulls_first() if p.nulls_first else c.desc_nulls_last())
            else:
                out.append(c.asc_nulls_first() if p.nulls_first else c.asc_nulls_last())
        return out

    def full_order(self) -> list[Column]:
        return [*self.order(), F.col("run_id").asc(), F.col("pos").asc()]

    def check(self, df: DataFrame) -> None:
        """Reject key columns without an order and inputs that use reserved names."""
        kinds = {f.name: f.dataType for f in df.schema.fields}
        for c in df.columns:
            if c in RESERVED or c.startswith(OWN):
                raise ValueError(f"{c} is a reserved name")
        if len(set(df.columns)) < len(df.columns):
            raise ValueError("columns need names of their own")
        for p in self.parts:
            if p.name not in kinds:
                raise ValueError(f"no column {p.name} to sort by")
            if isinstance(kinds[p.name], (T.MapType, T.VariantType)):
                raise ValueError(f"{p.name} has no order")

    def value(self, row: Any) -> tuple:
        """Python tuple of a row that compares as Spark sorts."""
        return tuple(_element(row[p.name], p) for p in self.parts)

    def normalised(self, df: DataFrame) -> DataFrame:
        """-0.0 becomes 0.0 in floating keys, so that ties are ties everywhere."""
        kinds = {f.name: f.dataType for f in df.schema.fields}
        floats = {p.name: F.col(p.name) + F.lit(0.0).cast(kinds[p.name]) for p in self.parts if isinstance(kinds.get(p.name), (T.DoubleType, T.FloatType))}
        return df.withColumns(floats) if floats else df


def added(df: DataFrame, *names: str) -> None:
    """Refuse output names that the input has."""
    for name in names:
        if name in df.columns:
            raise ValueError(f"there is a column {name} already")


def _element(v: Any, p: Part) -> tuple:
    if v is None:
        return (0 if p.nulls_first else 2,)
    plain = _plain(v)
    return (1, Reversed(plain) if p.descending else plain)


def _plain(v: Any) -> Any:
    if isinstance(v, float):
        return (1, 0.0) if math.isnan(v) else (0, v + 0.0)
    if isinstance(v, (list, tuple)):
        return tuple((0,) if x is None else (1, _plain(x)) for x in v)
    return v
