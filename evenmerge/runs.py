"""Sorted runs: formation, storage, loading."""

from __future__ import annotations

import json
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge.keys import RESERVED, Part, SortKey
from evenmerge.storage import written

#: Rows from one fence to the next; levels of fences are its powers.
FENCE = 128
#: Splits a run from which runs are made of the input's splits as they lie, without an exchange.
SPLITS = 2


def _is_power(n: int, base: int) -> bool:
    while n > 1 and n % base == 0:
        n //= base
    return n == 1


@dataclass
class RunSet:
    """Rows with ``run_id`` and ``pos`` (1-based, dense in the run, in key order)."""

    df: DataFrame
    key: SortKey
    _sizes: dict[int, int] | None = field(default=None, repr=False)
    path: str | None = None
    #: Cut table of the pieces the rows were sent to, if they were.
    cuts: DataFrame | None = field(default=None, repr=False)

    @property
    def sizes(self) -> dict[int, int]:
        """Rows of each run; one aggregate job, then kept."""
        if self._sizes is None:
            self._sizes = {r[0]: r[1] for r in self.df.groupBy("run_id").agg(F.max("pos")).collect()}
        return self._sizes

    @property
    def total(self) -> int:
        return sum(self.sizes.values())

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def keyed(self) -> DataFrame:
        """run_id, pos and key columns: all that a cut search reads."""
        return self.df.select("run_id", "pos", *self.key.names)

    def level(self, stride: int) -> DataFrame:
        """Every ``stride``-th row of each run; from the stored fences where there are some of that stride."""
        if self.path and stride >= FENCE and stride <= max(self.sizes.values(), default=0) and _is_power(stride, FENCE):
            return self.spark.read.parquet(f"{self.path}/fences/{stride}").select("run_id", "pos", *self.key.names)
        return self.keyed() if stride == 1 else self.keyed().where(F.col("pos") % stride == 0)

    def release(self) -> None:
        """Let go of persisted rows."""
        self.df.unpersist()


def _ties(df: DataFrame, key: SortKey, tie_cols: Sequence[str] | None) -> list[Column]:
    names = [c for c in (df.columns if tie_cols is None else tie_cols) if c not in key.names and c not in RESERVED]
    kinds = dict(df.dtypes)
    return [F.col(f"`{c}`").asc_nulls_first() for c in names if "map<" not in kinds[c] and "variant" not in kinds[c]]


def _in_place(df: DataFrame) -> bool:
    """Whether a task that runs again finds its rows in the same order: scans and narrow steps, no shuffle."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return "Exchange" not in plan and "Python" not in plan and "Pandas" not in plan


def _splits(df: DataFrame) -> int:
    return df._jdf.queryExecution().toRdd().getNumPartitions()


def dealt(df: DataFrame, num_runs: int) -> DataFrame:
    """``run_id`` of ``num_runs`` equal runs, whatever the rows hold: by partition and place in it, like cards.

    The place of a row must not change when its task runs again, see :func:`_fixed`.
    """
    at = F.monotonically_increasing_id()
    place = F.shiftright(at, 33) + at.bitwiseAND(F.lit((1 << 33) - 1))
    return df.withColumn("run_id", F.pmod(place, F.lit(num_runs)).cast("int"))


def _fixed(df: DataFrame) -> DataFrame:
    """Rows whose place may change when a task runs again are written first."""
    return df if _in_place(df) else written(df, "rows")


def _by_split(df: DataFrame, num_runs: int) -> DataFrame:
    """``run_id`` of at most ``num_runs`` runs of whole splits: what a task sends on goes to one run."""
    return df.withColumn("run_id", F.pmod(F.spark_partition_id(), F.lit(num_runs)).cast("int"))


def _numbered(rows: DataFrame, key: SortKey, ties: list[Column], tasks: int) -> DataFrame:
    """Positions of rows that have a run id: one exchange by it, one sort."""
    order = W.partitionBy("run_id").orderBy(*key.order(), *ties)
    return rows.repartitionById(tasks, "run_id").withColumn("pos", F.row_number().over(order).cast("bigint"))


def _where_they_lie(rows: DataFrame, key: SortKey, ties: list[Column]) -> DataFrame:
    """A run of each partition: one sort, no exchange."""
    at = F.monotonically_increasing_id()
    own = {"run_id": F.shiftright(at, 33).cast("int"), "pos": at.bitwiseAND(F.lit((1 << 33) - 1)) + 1}
    return rows.sortWithinPartitions(*key.order(), *ties).withColumns(own)


def form(df: DataFrame, key: SortKey, run_by: Column | None = None, num_runs: int | None = None, tie_cols: Sequence[str] | None = None, combine: Callable[[DataFrame], DataFrame] | None = None) -> RunSet:
    """Runs by an expression, by ``num_runs`` equal shares, or by the partitions that are there.

    An input of many splits is sorted where it lies: a run is some neighbouring
    splits, and only the pieces are exchanged.  Otherwise one exchange by run id
    places the rows and one sort numbers them.  The order inside a run is the key,
    then all remaining columns, so positions do not change when a task runs again.

    ``combine``: groups the rows by run id and key, so that no exchange carries more
    than a row for each key of a split and run id.  Where keys hardly repeat this
    costs an exchange more.
    """
    key.check(df)
    df = key.normalised(df)
    ties = _ties(df, key, tie_cols)
    if run_by is not None:
        # ids wrap round the partitions; several runs in one are numbered apart
        tasks = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        return RunSet(_numbered(df.withColumn("run_id", run_by.cast("int")), key, ties, tasks), key)
    df = _fixed(df)
    many = num_runs is None or _splits(df) >= SPLITS * num_runs
    if combine is not None:
        num_runs = num_runs or _splits(df)
        # partitions of the groups' own exchange may be put together at run time, so they cannot be the runs
        rows, ties = combine(_by_split(df, num_runs) if many else dealt(df, num_runs)), []
    elif not many:
        rows = dealt(df, num_runs)
    if combine is not None or not many:
        # each run is a partition, so the sort need not begin with the run id
        return RunSet(_where_they_lie(rows.repartitionById(num_runs, "run_id"), key, ties), key)
    return RunSet(_where_they_lie(df if num_runs is None else df.coalesce(num_runs), key, ties), key)


def heads(df: DataFrame, key: SortKey, k: int, num_runs: int) -> RunSet:
    """Runs of which only the first ``k`` rows are there, enough for ranks up to ``k``.

    A task sends on the first ``k`` of its own rows only, where Spark limits groups
    before their exchange (``spark.sql.optimizer.windowGroupLimitThreshold``).
    """
    key.check(df)
    df = _fixed(key.normalised(df))
    order = W.partitionBy("run_id").orderBy(*key.order(), *_ties(df, key, None))
    first = _by_split(df, num_runs).withColumn("__em_n", F.row_number().over(order)).where(F.col("__em_n") <= k)
    return RunSet(first.withColumn("pos", F.col("__em_n").cast("bigint")).drop("__em_n"), key)


def kept(runs: RunSet) -> RunSet:
    """The same runs, persisted in memory and on disk for the jobs that follow; :meth:`RunSet.release` ends it."""
    return RunSet(runs.df.persist(), runs.key, runs._sizes, runs.path)


def store(runs: RunSet, path: str) -> RunSet:
    """Write runs as one directory a run, in order, with a manifest of sizes and key, and fences.

    ``fences``: every ``FENCE``-th row of each run, every ``FENCE`` ** 2-th and so
    on, one folder a level, so that a look-up reads a few blocks a level.
    """
    spark = runs.spark
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = runs.df.repartitionById(tasks, "run_id").sortWithinPartitions("run_id", "pos")
    placed.write.mode("overwrite").partitionBy("run_id").option("parquet.block.size", 32 << 20).parquet(f"{path}/rows")
    rows = spark.read.parquet(f"{path}/rows").withColumn("run_id", F.col("run_id").cast("int"))
    stored = RunSet(rows, runs.key, path=path)
    stride, longest = FENCE, max(stored.sizes.values(), default=0)
    while stride <= longest:
        stored.keyed().where(F.col("pos") % stride == 0).repartitionById(tasks, "run_id").sortWithinPartitions("run_id", "pos").write.mode("overwrite").parquet(f"{path}/fences/{stride}")
        stride *= FENCE
    manifest = [(json.dumps([[p.name, p.descending, p.nulls_first] for p in runs.key.parts]), json.dumps(sorted(stored.sizes.items())))]
    spark.createDataFrame(manifest, "key string, sizes string").coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")
    return stored


def load(spark: SparkSession, path: str) -> RunSet:
    """Runs written by :func:`store`."""
    row = spark.read.parquet(f"{path}/manifest").first()
    key = SortKey(tuple(Part(*p) for p in json.loads(row["key"])))
    rows = spark.read.parquet(f"{path}/rows").withColumn("run_id", F.col("run_id").cast("int"))
    return RunSet(rows, key, {int(r): int(n) for r, n in json.loads(row["sizes"])}, path)


def from_lists(spark: SparkSession, lists: dict[int, list], name: str = "key", kind: str = "int") -> RunSet:
    """Small runs given in order; for examples and tests."""
    rows = [(r, p, v) for r, values in lists.items() for p, v in enumerate(values, 1)]
    return RunSet(spark.createDataFrame(rows, f"run_id int, pos bigint, {name} {kind}"), SortKey.of(name), {r: len(v) for r, v in lists.items()})
