"""SQL surface: rank bounds from fences, exact percentile of groups, cuts as a table function."""

from __future__ import annotations

import bisect
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmerge.cuts.general import find_cuts, rank_of
from evenmerge.keys import SortKey
from evenmerge.probe import MemoryProbe
from evenmerge.runs import FENCE, RunSet

#: Fences that are broadcast at most.
FENCES = 1_000_000
#: Rows that ``equal_cuts`` takes at most, as one task holds their keys.
ROWS = 5_000_000
KEY = SortKey.of("key")


def rank_of_key(runs: RunSet, every: int = 64):
    """Pandas UDF: key value -> struct(low, high), bounds of the rows that are not above it.

    The bounds come from every ``every``-th key of each run and differ by less
    than ``every`` a run.
    """
    if runs.total // every > FENCES:
        raise ValueError("too many fences to broadcast; raise every")
    name = runs.key.names[0]
    rows = runs.keyed().where(F.col("pos") % every == 0).select("run_id", name).orderBy("run_id", "pos").collect()
    by_run: dict[int, list] = {}
    for r in rows:
        by_run.setdefault(r[0], []).append(r[1])
    shared = runs.spark.sparkContext.broadcast((by_run, dict(runs.sizes), every))

    @F.pandas_udf("low bigint, high bigint")
    def bounds(values: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        fences, sizes, step = shared.value
        for batch in values:
            out = []
            for v in batch:
                at = {r: bisect.bisect_right(fences.get(r, []), v) * step for r in sizes}
                out.append((sum(at.values()), sum(min(sizes[r], n + step - 1) for r, n in at.items())))
            yield pd.DataFrame(out, columns=["low", "high"])

    return bounds


def exact_percentile(column: str, numerator: int, denominator: int) -> Column:
    """Aggregate: key at rank max(1, ceil(f n)) of each group, for groups that fit a task; :func:`grouped.percentiles` has no such bound."""
    rows = F.sort_array(F.collect_list(column))
    rank = F.greatest(F.lit(1), F.ceil(F.size(rows) * F.lit(numerator) / F.lit(denominator)))
    return F.when(F.size(rows) > 0, F.element_at(rows, rank.cast("int")))


class EqualCuts:
    """Table function: rows (run_id, pos, key) of one partition -> (target_id, run_id, cut_pos) of ``pieces`` pieces.

    It refuses more than ``ROWS`` rows; the SQL of :func:`equal_cuts` has no such bound.
    """

    most = ROWS

    def __init__(self) -> None:
        self.runs: dict[int, list] = {}
        self.pieces, self.rows = 1, 0

    def eval(self, row, pieces: int) -> None:
        self.pieces, self.rows = pieces, self.rows + 1
        if self.rows > self.most:
            raise ValueError("too many rows for equal_cuts; use cuts.equal_pieces")
        self.runs.setdefault(row["run_id"], []).append((row["pos"], row["key"]))

    def terminate(self):
        lists = {r: [k for _, k in sorted(v)] for r, v in self.runs.items()}
        sizes = {r: len(v) for r, v in lists.items()}
        n = sum(sizes.values())
        found = find_cuts(sizes, [j * n // self.pieces for j in range(1, self.pieces + 1)], MemoryProbe(lists))
        for j, cut in enumerate(found, 1):
            for r, p in sorted(cut.cut.items()):
                yield j, r, p


class CutRanges:
    """Table function: fences (run_id, pos, key) of one partition -> (target_id, run_id, low, high, want).

    Fences are every ``every``-th row of each run and its last one.  The cut of a
    run lies in [low, high], and ``want`` rows of all ranges of a target belong to
    its head: a fence of rank j among the fences has between every * j and
    every * j + m * (every - 1) rows up to it.
    """

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.sizes: dict[int, int] = {}
        self.pieces, self.every = 1, 1

    def eval(self, row, pieces: int, every: int) -> None:
        run, pos = row["run_id"], row["pos"]
        self.pieces, self.every = pieces, every
        self.sizes[run] = max(pos, self.sizes.get(run, 0))
        if pos % every == 0:
            self.rows.append((KEY.value(row), run, pos))

    def terminate(self):
        self.rows.sort()
        n, m, every = sum(self.sizes.values()), len(self.sizes), self.every
        for j in range(1, self.pieces + 1) if n else ():
            rank = j * n // self.pieces
            low, high = dict.fromkeys(self.sizes, 0), dict.fromkeys(self.sizes, 0)
            for _, run, pos in self.rows[: max(0, (rank - m * (every - 1)) // every)]:
                low[run] = pos
            end = -(-rank // every)
            for _, run, pos in self.rows[:end]:
                high[run] = pos
            for run, size in sorted(self.sizes.items()):
                yield j, run, low[run], size if end > len(self.rows) else min(size, high[run] + every - 1), rank - sum(low.values())


class CutsInRanges:
    """Table function: the rows in the ranges of one target, and a row without a key for each range -> (target_id, run_id, cut_pos)."""

    def __init__(self) -> None:
        self.runs: dict[int, list] = {}
        self.low: dict[int, int] = {}
        self.target, self.want = 0, 0

    def eval(self, row) -> None:
        run = row["run_id"]
        self.target, self.want, self.low[run] = row["target_id"], row["want"], row["low"]
        if row["pos"] > row["low"]:
            self.runs.setdefault(run, []).append((row["pos"], KEY.value(row)))

    def terminate(self):
        lists = {r: [k for _, k in sorted(self.runs.get(r, []))] for r in self.low}
        found = find_cuts({r: len(v) for r, v in lists.items()}, [self.want], MemoryProbe(lists))[0] if self.low else None
        for r, p in sorted(found.cut.items()) if found else ():
            yield self.target, r, self.low[r] + p


def register(spark: SparkSession) -> None:
    """In SQL: ``equal_cuts(TABLE(runs) WITH SINGLE PARTITION, pieces)``, and for runs of any size ``cut_ranges`` and ``cuts_in_ranges``, see :func:`equal_cuts`."""
    spark.udtf.register("equal_cuts", F.udtf(EqualCuts, returnType="target_id int, run_id int, cut_pos bigint"))
    spark.udtf.register("cut_ranges", F.udtf(CutRanges, returnType="target_id int, run_id int, low bigint, high bigint, want bigint"))
    spark.udtf.register("cuts_in_ranges", F.udtf(CutsInRanges, returnType="target_id int, run_id int, cut_pos bigint"))


def equal_cuts(runs: RunSet, name: str, pieces: int, every: int = FENCE, most: int = ROWS) -> str:
    """SQL of the cuts of a view of any size with columns run_id, pos and key; it makes the view ``<name>_fences``.

    Runs of at most ``most`` rows meet in one task.  Of larger ones a task sees
    the fences, and a task for each target the rows of a few blocks.
    """
    if runs.total <= most:
        return f"SELECT target_id, run_id, cut_pos FROM equal_cuts(TABLE({name}) WITH SINGLE PARTITION, {pieces})"
    spark = runs.spark
    while runs.total // every > FENCES:
        every *= 2
    last = F.create_map(*[F.lit(x).cast(t) for pair in runs.sizes.items() for x, t in zip(pair, ("int", "bigint"), strict=True)])[F.col("run_id")]
    spark.table(name).where((F.col("pos") % every == 0) | (F.col("pos") == last)).createOrReplaceTempView(f"{name}_fences")
    # targets times runs: the size of the result
    spark.sql(f"SELECT * FROM cut_ranges(TABLE({name}_fences) WITH SINGLE PARTITION, {pieces}, {every})").createOrReplaceTempView(f"{name}_ranges")
    return f"""WITH doubt AS (SELECT /*+ BROADCAST(x) */ x.target_id, r.run_id, r.pos, r.key, x.low, x.want FROM {name} r JOIN {name}_ranges x ON r.run_id = x.run_id AND r.pos > x.low AND r.pos <= x.high
            UNION ALL SELECT target_id, run_id, low AS pos, NULL AS key, low, want FROM {name}_ranges)
        SELECT target_id, run_id, cut_pos FROM cuts_in_ranges(TABLE(doubt) PARTITION BY target_id)"""


def view(runs: RunSet, cuts: DataFrame, name: str) -> None:
    """Views ``<name>_runs`` and ``<name>_cuts`` for SQL."""
    runs.df.createOrReplaceTempView(f"{name}_runs")
    cuts.createOrReplaceTempView(f"{name}_cuts")


__all__ = ["CutRanges", "CutsInRanges", "EqualCuts", "equal_cuts", "exact_percentile", "rank_of", "rank_of_key", "register", "view"]
