"""Cut tables: where to split every run so that all pieces have equal size."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge.counters import CostCounters
from evenmerge.cuts import bracket, general, padded
from evenmerge.probe import BlockProbe, MemoryProbe, Probe
from evenmerge.runs import RunSet

SCHEMA = "target_id int, num bigint, den bigint, run_id int, cut_pos bigint"


def piece_ranks(total: int, pieces: int) -> list[int]:
    """Ranks of the P-1 inner cuts and the end: sizes differ by one row at most."""
    return [(j * total) // pieces for j in range(1, pieces + 1)]


#: Targets times runs up to which cuts are searched by look-ups from the driver; beyond, by joins.
LOOKED_UP = 4096


def to_df(spark: SparkSession, cuts: list[tuple[int, int, int, dict[int, int]]]) -> DataFrame:
    """Cut table from (target, numerator, denominator, cut vector) rows; it keeps the vectors for plans that can name them."""
    rows = [(t, num, den, r, p) for t, num, den, cut in cuts for r, p in sorted(cut.items())]
    table = spark.createDataFrame(rows, SCHEMA)
    table.vectors = [cut for *_, cut in cuts] if len(rows) <= LOOKED_UP else None
    return table


def by_rank(runs: RunSet, ranks: list[int]) -> DataFrame:
    """Cut table by one global ranking: the definition, for checks and small data."""
    spark, total = runs.spark, runs.total
    place = W.orderBy(*runs.key.full_order())
    ranked = runs.keyed().select("run_id", F.row_number().over(place).alias("rank"))
    targets = spark.createDataFrame([(t, r, total) for t, r in enumerate(ranks, 1)], "target_id int, num bigint, den bigint")
    every = spark.createDataFrame([(r,) for r in sorted(runs.sizes)], "run_id int")
    counts = ranked.join(F.broadcast(targets), F.col("rank") <= F.col("num")).groupBy("target_id", "run_id").agg(F.count(F.lit(1)).alias("n"))
    return targets.crossJoin(every).join(counts, ["target_id", "run_id"], "left").select("target_id", "num", "den", "run_id", F.coalesce("n", F.lit(0)).cast("bigint").alias("cut_pos"))


def at_ranks(runs: RunSet, ranks: list[int], method: str = "auto", probe: Probe | None = None, counters: list[CostCounters] | None = None) -> DataFrame:
    """Cut table at integer ranks by ``general``, ``bracket`` or ``rank``.

    ``auto``: look-ups (``general``) for up to LOOKED_UP cut positions, else ``bracket``.
    """
    total = runs.total
    if method == "auto":
        method = "general" if len(ranks) * len(runs.sizes) <= LOOKED_UP else "bracket"
    if method == "rank":
        return by_rank(runs, ranks)
    if method == "bracket":
        return bracket.cuts(runs, ranks)
    if method != "general":
        raise ValueError(f"no method {method}")
    results = general.find_cuts(runs.sizes, list(ranks), probe or BlockProbe(runs))
    if counters is not None:
        counters += [r.counters for r in results]
    return to_df(runs.spark, [(t, r, total, x.cut) for t, (r, x) in enumerate(zip(ranks, results, strict=True), 1)])


def equal_pieces(runs: RunSet, pieces: int, method: str = "auto", probe: Probe | None = None) -> DataFrame:
    """Cut table of ``pieces`` equal pieces; the last target is the end of all runs."""
    if method == "padded":
        if pieces != len(runs.sizes):
            raise ValueError("padded cuts make as many pieces as runs")
        results = padded.find_cuts(runs.sizes, probe or BlockProbe(runs), fill=True)
        return to_df(runs.spark, [(i, i, pieces, padded.real_rows(x.cut, runs.sizes)) for i, x in enumerate(results, 1)])
    return at_ranks(runs, piece_ranks(runs.total, pieces), method, probe)


def split(runs: RunSet, fraction: Fraction | int | float, method: str = "auto") -> tuple[DataFrame, DataFrame]:
    """(head, tail) of the sorted whole at a fraction or rank; neither is sorted."""
    cut = at_ranks(runs, [general.rank_of(fraction, runs.total)], method).select("run_id", "cut_pos")
    marked = runs.df.join(cut, "run_id")
    return marked.where("pos <= cut_pos").drop("cut_pos"), marked.where("pos > cut_pos").drop("cut_pos")


__all__ = ["MemoryProbe", "at_ranks", "bracket", "by_rank", "equal_pieces", "general", "padded", "piece_ranks", "split", "to_df"]
