"""Approximate cuts by splitter keys: from samples of all runs, from one run, from given ranges.

A row belongs left of a splitter when its key is not above it, so equal keys
never part; that is what unbalances tied keys.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import cuts, percentile
from evenmerge.cuts import general
from evenmerge.probe import BlockProbe, Probe
from evenmerge.runs import RunSet


def _name(runs: RunSet) -> str:
    if len(runs.key.parts) != 1 or runs.key.parts[0].descending:
        raise ValueError("splitters are for one ascending key column")
    return runs.key.names[0]


def locate(runs: RunSet, splitters: DataFrame, pieces: int, probe: Probe | None = None) -> DataFrame:
    """Cut table of splitter keys (target_id, splitter), the end as last target.

    Each run is searched for each splitter by halving strides, all searches in
    lockstep; where runs times splitters pass ``LOOKED_UP``, each row counts
    itself into the array of splitters instead, in one aggregate.
    """
    name, total = _name(runs), runs.total
    chosen = {r["target_id"]: r["splitter"] for r in splitters.collect()}  # pieces - 1 rows
    num = {t: t * total // pieces for t in range(1, pieces + 1)}
    if (pieces - 1) * len(runs.sizes) <= cuts.LOOKED_UP:
        infinite = float("inf")
        # composites that take in all rows of an equal key
        bounds = [(runs.key.value({name: chosen[t]}), infinite, infinite) for t in sorted(chosen)]
        found = dict(zip(sorted(chosen), general.places(runs.sizes, bounds, probe or BlockProbe(runs)), strict=True))
        return cuts.to_df(runs.spark, [(t, num[t], total, found[t].cut if t in found else dict.fromkeys(runs.sizes, 0) if t < pieces else dict(runs.sizes)) for t in range(1, pieces + 1)])
    ordered = [chosen[t] for t in sorted(chosen)]
    kind = runs.df.schema[name].dataType
    listed = F.array(*[F.lit(v).cast(kind) for v in ordered])
    # how many splitters lie below the row: it belongs left of all others
    below = F.size(F.filter(listed, lambda s: s < F.col(name)))
    steps = runs.keyed().groupBy("run_id", below.alias("below")).agg(F.count(F.lit(1)).alias("n"))
    targets = runs.spark.createDataFrame([(t, num[t], total, sorted(chosen).index(t) if t in chosen else pieces) for t in range(1, pieces + 1)], "target_id int, num bigint, den bigint, upto int")
    # the result has runs x pieces rows; each takes the rows of its run up to it
    grid = runs.spark.createDataFrame([(r,) for r in sorted(runs.sizes)], "run_id int").join(targets).withColumnsRenamed({"upto": "below"}).withColumn("n", F.lit(0).cast("bigint"))
    both = grid.unionByName(steps, allowMissingColumns=True)
    upto = W.partitionBy("run_id").orderBy("below", F.col("target_id").isNotNull()).rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("cut_pos", F.sum("n").over(upto).cast("bigint")).where(F.col("target_id").isNotNull()).select("target_id", "num", "den", "run_id", "cut_pos")


def first_run(runs: RunSet, pieces: int, from_run: int | None = None) -> DataFrame:
    """Splitters equally spaced in one run (the first by default)."""
    name, sizes = _name(runs), {r: n for r, n in runs.sizes.items() if n}
    source = min(sizes) if from_run is None else from_run
    places = [(j, -(-j * sizes[source] // pieces)) for j in range(1, pieces)]
    wanted = runs.spark.createDataFrame(places, "target_id int, pos bigint")
    rows = runs.keyed().where(F.col("run_id") == source).join(F.broadcast(wanted), "pos")  # pieces - 1 rows
    return locate(runs, rows.select("target_id", F.col(name).alias("splitter")), pieces)


def _luck(seed: int) -> Column:
    """Uniform number in [0, 1) of a row's address, the same in any engine that has md5."""
    mark = F.md5(F.concat_ws(",", F.lit(seed), "run_id", "pos"))
    return F.conv(F.substring(mark, 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))


def sample_of(runs: RunSet, every: int = 64, mode: str = "systematic", fraction: float = 0.02, size: int = 1024, seed: int = 1) -> RunSet:
    """A sample as a run set of its own: every n-th row of each run, Bernoulli, or a reservoir of fixed size."""
    if mode == "systematic":
        return RunSet(runs.level(every).withColumn("pos", (F.col("pos") / every).cast("bigint")), runs.key, {r: n // every for r, n in runs.sizes.items()})
    if mode == "bernoulli":
        taken = runs.keyed().where(_luck(seed) < fraction)
    elif mode == "reservoir":
        taken = runs.keyed().orderBy(_luck(seed), "run_id", "pos").limit(size)
    else:
        raise ValueError(f"no mode {mode}")
    place = F.row_number().over(W.partitionBy("run_id").orderBy("pos"))
    return RunSet(taken.withColumn("pos", place.cast("bigint")).persist(), runs.key)


def sampled(runs: RunSet, pieces: int, every: int = 64, mode: str = "systematic", fraction: float = 0.02, size: int = 1024, seed: int = 1) -> DataFrame:
    """Splitters at exact cuts of a sample, which is cut as a run set itself."""
    name = _name(runs)
    sample = sample_of(runs, every, mode, fraction, size, seed)
    if not sample.total:
        return locate(runs, runs.spark.createDataFrame([], runs.df.select(F.lit(1).alias("target_id"), F.col(name).alias("splitter")).schema), pieces)
    ranks = [max(1, j * sample.total // pieces) for j in range(1, pieces)]
    chosen = percentile.at_ranks(sample, ranks).select("target_id", F.col(name).alias("splitter"))
    return locate(runs, chosen, pieces)


def key_ranges(df: DataFrame, column: str, pieces: int, bounds: list | None = None) -> DataFrame:
    """Rows sorted by buckets of key ranges chosen before: given bounds, or equal widths of the observed range.

    Numbers, dates and timestamps are parted evenly; strings by their first four
    characters read as a number.  The order is exact, the balance is whatever the
    keys make of it.
    """
    if bounds is None:
        low, high = df.agg(F.min(column), F.max(column)).first()
        bounds = [] if low is None else _even(low, high, pieces)
    bucket = sum(((F.col(column) > F.lit(b)).cast("int") for b in bounds), F.lit(0)) if bounds else F.lit(0)
    tagged = df.withColumn("piece_id", F.coalesce(bucket, F.lit(0)).cast("int"))
    return tagged.repartitionById(len(bounds) + 1, "piece_id").sortWithinPartitions(F.col(column).asc_nulls_first())


def _even(low, high, pieces: int) -> list:
    if isinstance(low, str):
        code = lambda s: sum(min(ord(c), 0xD7FF) * 0xD800 ** (3 - k) for k, c in enumerate(s[:4]))
        word = lambda n: "".join(chr(n // 0xD800 ** (3 - k) % 0xD800) for k in range(4)).rstrip("\0")
        return [word(code(low) + (code(high) - code(low)) * j // pieces) for j in range(1, pieces)]
    return [low + (high - low) * j / pieces for j in range(1, pieces)]
