"""Whole parallel external sort: runs, exact cuts, one balanced merge."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame

from evenmerge import costmodel, cuts, merge, runs as run_sets
from evenmerge.keys import SortKey
from evenmerge.runs import RunSet


def as_key(key: SortKey | str | list) -> SortKey:
    if isinstance(key, SortKey):
        return key
    return SortKey.of(*([key] if isinstance(key, str) else key))


def parallel_sort(
    df: DataFrame, key: SortKey | str | list, runs: int | None = None, pieces: int | None = None, run_by: Column | None = None, cut_method: str = "auto", engine: str = "sort", store: str | None = None
) -> DataFrame:
    """``df`` in global order over exactly balanced partitions, with run_id, pos and piece_id.

    ``runs`` and ``pieces`` follow the data where they are not given.  ``store``:
    folder for the runs, as at scale; without it they are persisted, so that cut
    search and merge do not form them again.
    """
    runs, pieces = costmodel.from_data(df, runs, pieces)
    formed = run_sets.form(df, as_key(key), run_by=run_by, num_runs=None if run_by is not None else runs)
    formed = run_sets.store(formed, store) if store else run_sets.kept(formed)
    table = cuts.equal_pieces(formed, pieces, cut_method)
    return merge.merge_pieces(formed, table, pieces, engine)


def sorted_by(key, pieces: int | None = None, runs: int | None = None):
    """For ``df.transform``."""
    return lambda df: parallel_sort(df, key, runs, pieces).drop("run_id", "pos", "piece_id")


def piecewise(df: DataFrame, key, pieces: int | None = None, runs: int | None = None, run_by: Column | None = None, combine: Callable[[DataFrame], DataFrame] | None = None) -> tuple[RunSet, DataFrame, int]:
    """(runs, rows with piece_id in the partition of their piece, number of pieces), without the order inside the pieces.

    What is grouped, windowed or joined by ``piece_id`` first needs no further
    exchange.  ``combine``: see :func:`evenmerge.runs.form`.
    """
    runs, pieces = costmodel.from_data(df, runs, pieces)
    formed = run_sets.kept(run_sets.form(df, as_key(key), run_by=run_by, num_runs=None if run_by is not None else runs, combine=combine))
    formed.cuts = cuts.equal_pieces(formed, pieces)
    return formed, merge.ship(merge.assign_piece(formed, formed.cuts), pieces), pieces


def explain_plan(df: DataFrame, key, runs: int | None = None, pieces: int | None = None, row_bytes: int = 100) -> str:
    """Expected levels, look-ups and shuffle volume, and the plan."""
    runs, pieces = costmodel.from_data(df, runs, pieces)
    n = df.count()
    longest = max(1, -(-n // runs))
    lines = [
        f"rows {n}, runs {runs}, pieces {pieces}",
        f"levels {longest.bit_length() - 1}, look-ups at most {(pieces - 1) * (3 * runs + 1) * max(1, longest.bit_length() - 1) + runs}",
        f"payload shuffled {2 * n * row_bytes} bytes (runs and pieces), {n // max(1, pieces)} rows a task",
        costmodel.as_text(n, runs, pieces),
        parallel_sort(df, key, runs, pieces)._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")),
    ]
    return "\n".join(lines)
