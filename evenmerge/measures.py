"""Accuracy, balance and cost of cuts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge.runs import RunSet


def size_error(cuts: DataFrame) -> DataFrame:
    """target_id, error: head rows less the asked rank (num of den rows), absolute."""
    heads = cuts.groupBy("target_id", "num").agg(F.sum("cut_pos").alias("head"))
    return heads.select("target_id", F.abs(F.col("head") - F.col("num")).cast("bigint").alias("error"))


def magnitude_violations(runs: RunSet, cuts: DataFrame) -> DataFrame:
    """target_id, violations: 1 where a head key lies above a tail key, for any key.

    In a sorted run only the rows next to a cut can tell, so two rows a run and
    target are met by their address.
    """
    sides = cuts.select("target_id", "run_id", F.explode(F.array(F.struct(F.lit(True).alias("head"), F.col("cut_pos").alias("pos")), F.struct(F.lit(False).alias("head"), (F.col("cut_pos") + 1).alias("pos")))).alias("s")).select("target_id", "run_id", "s.*")
    met = runs.keyed().join(sides, ["run_id", "pos"]).select("target_id", "head", F.struct(*runs.key.names).alias("k"))
    # rows in key order, heads first among equals: a head behind a tail is a violation
    order = W.partitionBy("target_id").orderBy(*[_ordered(p) for p in runs.key.parts], F.col("head").desc())
    placed = met.withColumn("n", F.row_number().over(order))
    told = placed.groupBy("target_id").agg(F.max(F.when(F.col("head"), F.col("n"))).alias("h"), F.min(F.when(~F.col("head"), F.col("n"))).alias("t"))
    every = cuts.select("target_id").distinct()
    return every.join(told, "target_id", "left").select("target_id", F.coalesce((F.col("h") > F.col("t")).cast("int"), F.lit(0)).alias("violations"))


def _ordered(p):
    c = F.col(f"k.{p.name}")
    if p.descending:
        return c.desc_nulls_first() if p.nulls_first else c.desc_nulls_last()
    return c.asc_nulls_first() if p.nulls_first else c.asc_nulls_last()


def piece_sizes(cuts: DataFrame) -> DataFrame:
    """piece (1-based), rows: differences of consecutive head sizes."""
    heads = cuts.groupBy("target_id").agg(F.sum("cut_pos").alias("head"))
    before = F.coalesce(F.lag("head").over(W.partitionBy(F.lit(0)).orderBy("target_id")), F.lit(0))  # one row a piece
    return heads.select(F.col("target_id").alias("piece"), (F.col("head") - before).cast("bigint").alias("rows"))


def balance(sizes: DataFrame, column: str = "rows") -> DataFrame:
    """One row: pieces, largest, mean, imbalance (largest / mean)."""
    agg = sizes.agg(F.count(F.lit(1)).alias("pieces"), F.max(column).alias("largest"), F.avg(column).alias("mean"))
    return agg.withColumn("imbalance", F.col("largest") / F.col("mean"))


def speedup_bound(sizes: DataFrame) -> DataFrame:
    """One row: rows, largest piece, speed-up bound and efficiency of a merge that waits for its largest piece."""
    agg = sizes.agg(F.sum("rows").alias("rows"), F.max("rows").alias("largest"), F.count(F.lit(1)).alias("pieces"))
    bound = F.col("rows") / F.col("largest")
    return agg.select("rows", "largest", bound.alias("speedup"), (bound / F.col("pieces")).alias("efficiency"))


def rank_error(cuts: DataFrame, exact: DataFrame) -> DataFrame:
    """target_id, error: head size of approximate cuts against the exact one."""
    mine = cuts.groupBy("target_id").agg(F.sum("cut_pos").alias("a"))
    right = exact.groupBy("target_id").agg(F.sum("cut_pos").alias("b"))
    return mine.join(right, "target_id").select("target_id", F.abs(F.col("a") - F.col("b")).cast("bigint").alias("error"))


def merge_io(rows: int, passes: int, workers: int) -> float:
    """Rows read and written by one worker over all passes of a balanced merge."""
    return 2.0 * rows * passes / workers


def worker_io(report: dict) -> dict[str, int]:
    """Measured rows of the busiest worker: read and written over all passes of a merge that reported its rounds."""
    return {"passes": report["passes"], "rows": 2 * sum(report["largest"])}
