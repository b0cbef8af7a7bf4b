"""Exact percentiles of many runs, read off the cut vectors."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import cuts
from evenmerge.runs import RunSet


def at_ranks(runs: RunSet, ranks: list[int], method: str = "auto") -> DataFrame:
    """target_id, run_id, pos, key columns of the row at each rank (1-based): the largest row of each head."""
    table = cuts.at_ranks(runs, ranks, method).select("target_id", "run_id", F.col("cut_pos").alias("pos")).where("pos > 0")
    last = runs.keyed().join(table, ["run_id", "pos"])
    falling = [_down(p) for p in runs.key.parts]
    place = F.row_number().over(W.partitionBy("target_id").orderBy(*falling, F.desc("run_id")))
    return last.withColumn("__em_n", place).where("__em_n = 1").drop("__em_n")


def exact(runs: RunSet, fractions: list[Fraction], method: str = "auto") -> DataFrame:
    """num, den, rank, key columns: the key at rank max(1, ceil(f n)) for each fraction f."""
    total = runs.total
    listed = [(f.numerator, f.denominator, max(1, -(-f.numerator * total // f.denominator))) for f in map(Fraction, fractions)] if total else []
    asked = runs.spark.createDataFrame([(t, *x) for t, x in enumerate(listed, 1)], "target_id int, p_num bigint, p_den bigint, rank bigint")
    if not listed:
        return asked.select(F.col("p_num").alias("num"), F.col("p_den").alias("den"), "rank").crossJoin(runs.df.select(*runs.key.names).limit(0))
    top = at_ranks(runs, [r for _, _, r in listed], method)
    return asked.join(top, "target_id").select(F.col("p_num").alias("num"), F.col("p_den").alias("den"), "rank", *runs.key.names)


def _down(p):
    c = F.col(p.name)
    if p.descending:
        return c.asc_nulls_last() if p.nulls_first else c.asc_nulls_first()
    return c.desc_nulls_last() if p.nulls_first else c.desc_nulls_first()
