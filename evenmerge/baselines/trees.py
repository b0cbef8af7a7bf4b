"""Merging without cuts: trees of merges whose last merge is serial, a sorting network of blocks, pairwise chains.

Every round is one shuffle of all rows.  Functions return (sorted rows with
``piece_id``, report), the report holding passes and the most rows a worker had
in each round.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import cuts as cut_tables
from evenmerge import merge
from evenmerge.cuts import pairwise
from evenmerge.probe import BlockProbe
from evenmerge.runs import RunSet


def _renumbered(df: DataFrame, runs: RunSet, order) -> DataFrame:
    return df.withColumn("pos", F.row_number().over(W.partitionBy("run_id").orderBy(*order)).cast("bigint"))


def sequential(runs: RunSet) -> tuple[DataFrame, dict]:
    """One worker merges all runs."""
    merged = runs.df.withColumn("piece_id", F.lit(0)).repartitionById(1, "piece_id").sortWithinPartitions(*runs.key.full_order())
    return merged, {"passes": 1, "largest": [runs.total]}


def kway_tree(runs: RunSet, k: int = 2, p: int | None = None, pipelined: bool = False) -> tuple[DataFrame, dict]:
    """Groups of k runs merge in parallel until p runs (or one) are left, then one worker merges the rest.

    ``pipelined`` leaves all levels in one plan; otherwise each level is written
    out (persisted) before the next.  A shuffle is a barrier either way.
    """
    ids = {r: i for i, r in enumerate(sorted(runs.sizes))}
    sizes = {i: runs.sizes[r] for r, i in ids.items()}
    mapping = F.create_map(*[F.lit(x) for pair in ids.items() for x in pair])
    # the original (run, position) breaks ties through all levels
    df = runs.df.withColumn("__em_run", F.col("run_id")).withColumn("__em_pos", F.col("pos")).withColumn("run_id", mapping[F.col("run_id")].cast("int"))
    order = [*runs.key.order(), F.col("__em_run").asc(), F.col("__em_pos").asc()]
    largest, passes = [], 0
    while len(sizes) > max(1, p or 1):
        df = df.withColumn("run_id", F.floor(F.col("run_id") / k).cast("int")).repartitionById(-(-len(sizes) // k), "run_id")
        df = _renumbered(df, runs, order)
        merged: dict[int, int] = {}
        for i, n in sizes.items():
            merged[i // k] = merged.get(i // k, 0) + n
        sizes, passes = merged, passes + 1
        largest.append(max(sizes.values()))
        if not pipelined:
            df = df.persist()
    if len(sizes) > 1:
        passes += 1
        largest.append(sum(sizes.values()))
    out = df.withColumn("piece_id", F.lit(0)).repartitionById(1, "piece_id").sortWithinPartitions(*order)
    return out.withColumn("run_id", F.col("__em_run")).withColumn("pos", F.col("__em_pos")).drop("__em_run", "__em_pos"), {"passes": passes, "largest": largest}


def binary_merge(runs: RunSet) -> tuple[DataFrame, dict]:
    """Rounds of two-way merges; the last one is serial."""
    return kway_tree(runs, 2)


def block_bitonic(runs: RunSet) -> tuple[DataFrame, dict]:
    """Bitonic network over blocks: partners merge, one keeps the low half, the other the high half.

    Blocks are the runs, filled up with empty slots to equal length and to a power of two in number.
    """
    m = len(runs.sizes)
    blocks = 1 << max(0, (m - 1).bit_length())
    length = max(runs.sizes.values(), default=0)
    ids = {r: i for i, r in enumerate(sorted(runs.sizes))}
    mapping = F.create_map(*[F.lit(x) for pair in ids.items() for x in pair])
    df = runs.df.withColumn("__em_run", F.col("run_id")).withColumn("__em_pos", F.col("pos")).withColumn("__em_block", mapping[F.col("run_id")].cast("int"))
    order = [*runs.key.order(), F.col("__em_run").asc(), F.col("__em_pos").asc()]
    rounds = 0
    # rows of a pair are ranked; the first ``length`` slots are the low half.  Empty slots rank last, as above all keys.
    stage = 2
    while stage <= blocks:
        step = stage // 2
        while step >= 1:
            low = F.col("__em_block").bitwiseAND(F.lit(~step)).cast("int")
            up = low.bitwiseAND(F.lit(stage)) == 0
            place = F.row_number().over(W.partitionBy("__em_low").orderBy(*order))
            df = df.withColumn("__em_low", low).withColumn("__em_up", up).withColumn("__em_place", place)
            first = F.col("__em_place") <= length
            df = df.withColumn("__em_block", F.when(first == F.col("__em_up"), F.col("__em_low")).otherwise(F.col("__em_low") + step).cast("int")).drop("__em_low", "__em_up", "__em_place").persist()
            rounds += 1
            step //= 2
        stage *= 2
    out = df.withColumn("piece_id", F.col("__em_block")).drop("__em_block").repartitionById(blocks, "piece_id").sortWithinPartitions(*order)
    return out.drop("__em_run", "__em_pos"), {"passes": rounds, "largest": [length] * rounds, "blocks": blocks}


def pairwise_chain(runs: RunSet, pieces: int) -> tuple[DataFrame, dict]:
    """log2(m) rounds; in each, runs merge in pairs and all workers share every pair by exact two-run cuts."""
    ids = {r: i for i, r in enumerate(sorted(runs.sizes))}
    mapping = F.create_map(*[F.lit(x) for pair in ids.items() for x in pair])
    df = runs.df.withColumn("__em_run", F.col("run_id")).withColumn("__em_pos", F.col("pos")).withColumn("run_id", mapping[F.col("run_id")].cast("int"))
    sizes = {i: runs.sizes[r] for r, i in ids.items()}
    order = [*runs.key.order(), F.col("__em_run").asc(), F.col("__em_pos").asc()]
    passes, largest = 0, []
    while len(sizes) > 1:
        level = RunSet(df, runs.key, sizes)
        probe = BlockProbe(level)
        pairs = -(-len(sizes) // 2)
        each = max(1, pieces // pairs)
        cut_rows = []
        for pair in range(pairs):
            own = {r: n for r, n in sizes.items() if r // 2 == pair}
            found = pairwise.split(own, each, probe) if len(own) == 2 else None
            for j in range(1, each + 1):
                cut = found[j - 1].cut if found else {r: j * n // each for r, n in own.items()}
                cut_rows.append((j, 0, 1, cut))
        tagged = merge.assign_piece(level, cut_tables.to_df(runs.spark, cut_rows))
        tagged = tagged.withColumn("__em_task", (F.floor(F.col("run_id") / 2) * each + F.least(F.col("piece_id"), F.lit(each - 1))).cast("int")).drop("piece_id")
        df = tagged.repartitionById(pairs * each, "__em_task")
        df = df.withColumn("run_id", F.floor(F.col("run_id") / 2).cast("int")).drop("__em_task")
        df = _renumbered(df, runs, order).persist()
        merged: dict[int, int] = {}
        for r, n in sizes.items():
            merged[r // 2] = merged.get(r // 2, 0) + n
        largest.append(max(-(-n // each) for n in merged.values()))
        sizes, passes = merged, passes + 1
    total = sum(sizes.values())
    piece = F.least(F.floor((F.col("pos") - 1) * pieces / max(1, total)), F.lit(pieces - 1)).cast("int")
    out = df.withColumn("piece_id", piece).repartitionById(pieces, "piece_id").sortWithinPartitions(*order)
    return out.withColumn("run_id", F.col("__em_run")).withColumn("pos", F.col("__em_pos")).drop("__em_run", "__em_pos"), {"passes": passes, "largest": largest}
