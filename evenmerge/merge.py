"""Independent merging of pieces: tag rows, ship them to their piece's task, merge there."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge.counters import CostCounters, Counted
from evenmerge.keys import added
from evenmerge.runs import RunSet


#: Cuts from one that all rows look at to the next.
STEP = 64


def assign_piece(runs: RunSet, cuts: DataFrame) -> DataFrame:
    """Rows with ``piece_id``: 0-based number of cuts of the row's run that lie below it.

    Cuts that were found from the driver stand in the plan; others come as one
    sorted array a run, in a join with as many rows as there are runs.  A row
    looks through every ``STEP``-th of its own run's cuts, then through those from
    one of them to the next.
    """
    vectors = getattr(cuts, "vectors", None)
    if vectors and any(vectors):
        held = {r: sorted(v[r] for v in vectors if r in v) for r in sorted({r for v in vectors for r in v})}
        own = F.create_map(*[x for r, at in held.items() for x in (F.lit(r), F.array(*[F.lit(c).cast("bigint") for c in at]))])[F.col("run_id")]
        return runs.df.withColumn("piece_id", _below(own, max(map(len, held.values()))))
    lists = cuts.groupBy("run_id").agg(F.sort_array(F.collect_list("cut_pos")).alias("__em_cuts"))
    every = F.filter("__em_cuts", lambda c, i: (i + 1) % STEP == 0)
    tagged = runs.df.join(lists.withColumn("__em_every", every), "run_id")
    return tagged.withColumn("piece_id", _below(F.col("__em_cuts"), STEP + 1, F.col("__em_every"))).drop("__em_cuts", "__em_every")


def _below(cuts: Column, most: int, every: Column | None = None) -> Column:
    """How many of the sorted ``cuts``, at most ``most`` where that is known, lie below a row's position."""
    count = lambda a: F.size(F.filter(a, lambda c: c < F.col("pos")))
    if most <= STEP:
        return count(cuts).cast("int")
    skipped = count(F.filter(cuts, lambda c, i: (i + 1) % STEP == 0) if every is None else every) * STEP
    return (skipped + count(F.slice(cuts, skipped + 1, F.lit(STEP)))).cast("int")


def ship(tagged: DataFrame, pieces: int) -> DataFrame:
    """Row of piece j in partition j; ids outside 0..pieces-1 fail instead of wrapping round."""
    checked = F.when((F.col("piece_id") >= 0) & (F.col("piece_id") < pieces), F.col("piece_id")).otherwise(F.raise_error(F.lit("piece_id out of range")).cast("int"))
    return tagged.withColumn("piece_id", checked).repartitionById(pieces, "piece_id")


def merge_pieces(runs: RunSet, cuts: DataFrame, pieces: int, engine: str = "sort") -> DataFrame:
    """Sorted within partitions and across them, with ``piece_id``.

    ``sort``: the task sorts its slices (JVM, spills).  ``kway``: the task merges
    its presorted slices with a heap, one piece in memory; for measurement.
    """
    shipped = ship(assign_piece(runs, cuts), pieces)
    if engine == "sort":
        return shipped.sortWithinPartitions(*runs.key.full_order())
    if engine != "kway":
        raise ValueError(f"no engine {engine}")
    key = runs.key

    def merge(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        whole = _whole(batches)
        if whole is not None:
            yield whole.loc[_kway(whole, key, CostCounters())]

    return shipped.mapInPandas(merge, shipped.schema)


def comparisons(runs: RunSet, cuts: DataFrame, pieces: int) -> DataFrame:
    """piece_id, rows, slices, comparisons: what the k-way merge of each piece costs its worker; keys only are shipped."""
    key = runs.key
    keyed = RunSet(runs.keyed(), key, runs.sizes)
    shipped = ship(assign_piece(keyed, cuts), pieces)

    def merge(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        whole = _whole(batches)
        if whole is not None:
            counters = CostCounters()
            _kway(whole, key, counters)
            yield pd.DataFrame({"piece_id": [int(whole["piece_id"].iloc[0])], "rows": [len(whole)], "slices": [whole["run_id"].nunique()], "comparisons": [counters.comparisons]})

    return shipped.mapInPandas(merge, "piece_id int, rows bigint, slices bigint, comparisons bigint")


def _whole(batches: Iterator[pd.DataFrame]) -> pd.DataFrame | None:
    frames = [b for b in batches if len(b)]
    if not frames:
        return None
    whole = pd.concat(frames, ignore_index=True)
    return whole.astype({c: object for c, kind in whole.dtypes.items() if pd.api.types.is_string_dtype(kind)})


def _kway(whole: pd.DataFrame, key, counters: CostCounters) -> list[int]:
    """Index of the rows in merged order, by a tournament of the slices' first rows: at most ceil(log2 slices) comparisons a row."""
    slices = []
    for _, part in whole.groupby("run_id"):
        part = part.sort_values("pos")
        slices.append([(Counted(key_of(key, r), counters), i) for i, r in zip(part.index, part.to_dict("records"), strict=True)])
    leaves = 1 << max(0, (len(slices) - 1).bit_length())
    heads = [0] * len(slices)

    def better(a: int, b: int) -> int:
        if a < 0 or b < 0:
            return max(a, b)
        return b if slices[b][heads[b]][0] < slices[a][heads[a]][0] else a

    tree = [-1] * leaves + [s if s < len(slices) else -1 for s in range(leaves)]
    for node in range(leaves - 1, 0, -1):
        tree[node] = better(tree[2 * node], tree[2 * node + 1])
    order = []
    while tree[1] >= 0:
        won = tree[1]
        order.append(slices[won][heads[won]][1])
        heads[won] += 1
        node = leaves + won
        tree[node] = won if heads[won] < len(slices[won]) else -1
        while node > 1:
            node //= 2
            tree[node] = better(tree[2 * node], tree[2 * node + 1])
    return order


def key_of(key, row: dict) -> tuple:
    clean = {p.name: (None if row[p.name] is None or row[p.name] is pd.NaT else row[p.name]) for p in key.parts}
    return (*key.value(clean), row["run_id"], row["pos"])


def global_rank(merged: DataFrame, order: list[Column], name: str = "rank") -> DataFrame:
    """``name`` (1-based) over all pieces: place in the piece plus the sizes of those before; no one-task window."""
    added(merged, name)
    sizes = merged.groupBy("piece_id").agg(F.count(F.lit(1)).alias("__em_n"))
    # one row a piece
    before = sizes.withColumn("__em_before", F.coalesce(F.sum("__em_n").over(W.partitionBy(F.lit(0)).orderBy("piece_id").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    place = F.row_number().over(W.partitionBy("piece_id").orderBy(*order))
    placed = merged.withColumn("__em_place", place).join(F.broadcast(before.drop("__em_n")), "piece_id")
    return placed.withColumn(name, (F.col("__em_place") + F.col("__em_before")).cast("bigint")).drop("__em_place", "__em_before")
