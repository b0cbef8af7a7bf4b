"""Exact cuts as a few joins: fences bracket each target, and only bracketed blocks are ranked.

Every ``every``-th row of each run is a fence.  The runs of fences are cut at two
ranks around each target, by the same method one level coarser, until a level is
small enough to rank outright.  A fence of global fence rank j has between
every*j and every*j + m*(every - 1) rows up to it, so the cut vector at the lower
fence rank floor((R - m (every - 1)) / every) lies wholly below the target, and
the one at ceil(R / every) wholly above.  The rows between, a few blocks a run,
are found by an equi-join on (run, block) and ranked within their target.

No job sorts all rows, nothing is collected but the level sizes, and the rows
ranked a target are at most (2 m + 2) * every, whatever the ties.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge.runs import FENCE, RunSet

#: Rows of a level that is ranked outright, in one task, at most; rows times targets there at most.
SMALL = 50_000
PRODUCT = 20_000_000


def _coarser(rows: DataFrame, every: int) -> DataFrame:
    return rows.where(F.col("pos") % every == 0).withColumn("pos", (F.col("pos") / every).cast("bigint"))


def _listed(rows: DataFrame, values: list, schema: str) -> DataFrame:
    return rows.sparkSession.createDataFrame(values, schema)


def _outright(rows: DataFrame, order: list, ranks: list[int]) -> DataFrame:
    """(rank, run_id, cut): per-run counts of the first ``rank`` rows of a small level."""
    ranked = rows.select("run_id", "pos", F.row_number().over(W.partitionBy(F.lit(0)).orderBy(*order)).cast("bigint").alias("n"))
    targets = F.broadcast(_listed(rows, [(r,) for r in ranks], "rank bigint"))
    return ranked.join(targets, F.col("n") <= F.col("rank")).groupBy("rank", "run_id").agg(F.max("pos").alias("cut"))


def _levels(rows: DataFrame, order: list, ranks: list[int], sizes: dict[int, int], every: int, small: int) -> DataFrame:
    """(rank, run_id, cut) for positive ranks; runs without a row below the cut may be missing."""
    total = sum(sizes.values())
    if total <= small or not ranks:
        return _outright(rows, order, ranks)
    coarse = {r: n // every for r, n in sizes.items()}
    fences, m = sum(coarse.values()), len(sizes)
    around = [(r, min(fences, max(0, (r - m * (every - 1)) // every)), -(-r // every)) for r in ranks]
    asked = sorted({low for _, low, _ in around if low} | {min(high, fences) for _, _, high in around if fences})
    found = _levels(_coarser(rows, every), order, asked, coarse, every, small).withColumnRenamed("rank", "at")
    sides = _listed(rows, [(r, at, side) for r, low, high in around for side, at in ((0, low), (1, min(high, fences)))], "rank bigint, at bigint, side int")
    cut_at = lambda side: F.max(F.when(F.col("side") == side, F.col("cut")))
    brackets = found.join(F.broadcast(sides), "at").groupBy("rank", "run_id").agg(cut_at(0).alias("low"), cut_at(1).alias("high"))
    # targets x runs: the size of the result
    grid = _listed(rows, [(r, int(high > fences)) for r, _, high in around], "rank bigint, past int").crossJoin(F.broadcast(_listed(rows, sorted(sizes.items()), "run_id int, size bigint")))
    last = F.ceil(F.col("size") / every)
    end = F.when(F.col("past") == 1, last).otherwise(F.least(F.coalesce("high", F.lit(0)) + 1, last))
    blocks = grid.join(brackets, ["rank", "run_id"], "left").select("rank", "run_id", F.coalesce("low", F.lit(0)).cast("bigint").alias("begin"), end.cast("bigint").alias("end"))
    blocks = blocks.withColumn("below", F.sum("begin").over(W.partitionBy("rank")) * every)
    span = F.when(F.col("end") > F.col("begin"), F.sequence(F.col("begin"), F.greatest("begin", F.col("end") - 1))).otherwise(F.array().cast("array<bigint>"))
    wanted = blocks.select("rank", "run_id", "begin", "below", F.explode(span).alias("block"))
    fetched = rows.withColumn("block", F.floor((F.col("pos") - 1) / every)).join(wanted, ["run_id", "block"])
    inside = fetched.withColumn("n", F.row_number().over(W.partitionBy("rank").orderBy(*order))).where(F.col("n") <= F.col("rank") - F.col("below"))
    ends = inside.select("rank", "run_id", F.col("pos").alias("cut")).unionByName(blocks.select("rank", "run_id", (F.col("begin") * every).alias("cut")))
    return ends.groupBy("rank", "run_id").agg(F.max("cut").alias("cut"))


def cuts(runs: RunSet, ranks: list[int], every: int = FENCE, small: int | None = None) -> DataFrame:
    """Cut table at the ranks."""
    # below some blocks of all runs a bracket is no smaller than its level
    least = 4 * (2 * len(runs.sizes) + 2) * every
    small = max(least, min(SMALL, PRODUCT // max(1, len(ranks)))) if small is None else small
    spark, sizes = runs.spark, {r: n for r, n in runs.sizes.items() if n}
    total = sum(sizes.values())
    listed = spark.createDataFrame([(t, r, total) for t, r in enumerate(ranks, 1)], "target_id int, num bigint, den bigint")
    grid = listed.crossJoin(F.broadcast(spark.createDataFrame([(r,) for r in sorted(runs.sizes)], "run_id int")))
    if not total:
        return grid.select("target_id", "num", "den", "run_id", F.lit(0).cast("bigint").alias("cut_pos"))
    found = _levels(runs.keyed(), runs.key.full_order(), sorted({r for r in ranks if r}), sizes, every, small)
    joined = grid.join(found.withColumnRenamed("rank", "num"), ["num", "run_id"], "left")
    return joined.select("target_id", "num", "den", "run_id", F.coalesce("cut", F.lit(0)).cast("bigint").alias("cut_pos"))
