"""Ordered retrieval, top-k, slices, index, global windows.

``pieces`` and ``runs`` follow the data where they are not given.  Output columns
must have names that the input does not have.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import costmodel, cuts, merge, runs as run_sets, sort
from evenmerge.keys import SortKey, added

TAGS = ("run_id", "pos", "piece_id")
#: Ranks up to which a slice reads the heads of runs only.
HEAD = 1000


def order_by(df: DataFrame, key, pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Rows in global order, partition by partition."""
    return sort.parallel_sort(df, key, runs, pieces).drop(*TAGS)


def slice_by_rank(df: DataFrame, key, low: int, high: int, runs: int | None = None) -> DataFrame:
    """Rows of ranks low..high (1-based, ends included); only rows between two cuts are read on.

    Up to rank ``HEAD`` runs are formed of their first rows only.
    """
    runs, by = costmodel.from_data(df, runs)[0], sort.as_key(key)
    formed = run_sets.kept(run_sets.heads(df, by, high, runs) if high <= HEAD else run_sets.form(df, by, num_runs=runs))
    n = formed.total
    low, high = max(1, low), min(n, high)
    if low > high:
        return df.limit(0)
    table = cuts.at_ranks(formed, [low - 1, high])
    ends = table.groupBy("run_id").agg(F.min("cut_pos").alias("__em_lo"), F.max("cut_pos").alias("__em_hi"))
    inside = formed.df.join(F.broadcast(ends), "run_id").where("pos > __em_lo and pos <= __em_hi")  # one row a run
    return inside.drop("__em_lo", "__em_hi", "run_id", "pos")


def top_k(df: DataFrame, key, k: int, runs: int | None = None) -> DataFrame:
    """The k first rows: each run's share of them is known from one cut."""
    return slice_by_rank(df, key, 1, k, runs)


def _ranked(df: DataFrame, key, pieces: int | None, runs: int | None, name: str = "__em_rank") -> tuple[SortKey, DataFrame, int]:
    formed, tagged, pieces = sort.piecewise(df, key, pieces, runs)
    return formed.key, merge.global_rank(tagged, formed.key.full_order(), name), pieces


def row_number(df: DataFrame, key, pieces: int | None = None, runs: int | None = None, name: str = "row_number") -> DataFrame:
    """Global row numbers, without a window over all rows in one task."""
    added(df, name)
    return _ranked(df, key, pieces, runs, name)[1].drop(*TAGS)


def _piece_sums(tagged: DataFrame, value: Column, name: str) -> DataFrame:
    """(piece_id, name): sum of ``value`` over the pieces before; one row a piece."""
    totals = tagged.groupBy("piece_id").agg(F.sum(value).alias("__em_t"))
    before = W.partitionBy(F.lit(0)).orderBy("piece_id").rowsBetween(W.unboundedPreceding, -1)
    return F.broadcast(totals.select("piece_id", F.coalesce(F.sum("__em_t").over(before), F.lit(0)).alias(name)))


def rank(df: DataFrame, key, pieces: int | None = None, runs: int | None = None, name: str = "rank", dense: bool = False) -> DataFrame:
    """Global rank or dense rank of the key columns.

    The first row of a key knows its rank; rows after it in the piece take it over.
    A piece that begins inside a key takes over the last first row before it: one
    row a piece is carried.
    """
    added(df, name)
    key_, ranked, _ = _ranked(df, key, pieces, runs)
    value = F.struct(*key_.names)
    order = W.partitionBy("piece_id").orderBy("__em_rank")
    seen = ranked.withColumn("__em_prev", F.lag(value).over(order))
    ends = ranked.groupBy("piece_id").agg(F.max_by(value, "__em_rank").alias("__em_end"))
    carried = ends.withColumn("__em_last", F.lag("__em_end").over(W.partitionBy(F.lit(0)).orderBy("piece_id"))).select("piece_id", "__em_last")
    seen = seen.join(F.broadcast(carried), "piece_id")  # one row a piece
    fresh = F.coalesce(~value.eqNullSafe(F.coalesce("__em_prev", "__em_last")), F.lit(True))
    seen = seen.withColumn("__em_new", fresh.cast("int"))
    upto = order.rowsBetween(W.unboundedPreceding, 0)
    if dense:
        before = _piece_sums(seen, F.col("__em_new"), "__em_before")
        out = seen.join(before, "piece_id").withColumn(name, (F.sum("__em_new").over(upto) + F.col("__em_before")).cast("bigint"))
        return out.drop("__em_rank", "__em_prev", "__em_last", "__em_new", "__em_before", *TAGS)
    first = F.when(F.col("__em_new") == 1, F.col("__em_rank"))
    lasts = seen.groupBy("piece_id").agg(F.max(first).alias("__em_f"))
    earlier = W.partitionBy(F.lit(0)).orderBy("piece_id").rowsBetween(W.unboundedPreceding, -1)
    carry = F.broadcast(lasts.select("piece_id", F.max("__em_f").over(earlier).alias("__em_carry")))  # one row a piece
    out = seen.join(carry, "piece_id").withColumn(name, F.coalesce(F.max(first).over(upto), F.col("__em_carry")).cast("bigint"))
    return out.drop("__em_rank", "__em_prev", "__em_last", "__em_new", "__em_carry", *TAGS)


def ntile(df: DataFrame, key, buckets: int, runs: int | None = None, name: str = "ntile") -> DataFrame:
    """Quantile bucket (1-based); the first buckets take the rows left over."""
    added(df, name)
    formed = run_sets.kept(run_sets.form(df, sort.as_key(key), num_runs=costmodel.from_data(df, runs)[0]))
    n = formed.total
    ends, at = [], 0
    for b in range(buckets):
        at += n // buckets + (b < n % buckets)
        ends.append(at)
    tagged = merge.assign_piece(formed, cuts.at_ranks(formed, ends))
    return tagged.withColumn(name, F.col("piece_id") + 1).drop(*TAGS)


def lag(df: DataFrame, key, column: str, offset: int = 1, pieces: int | None = None, runs: int | None = None, name: str = "lag") -> DataFrame:
    """Value ``offset`` rows before (after, if negative) in the global order; each piece borrows its neighbours' edge rows."""
    return _framed(df, key, column, (-offset, -offset), lambda values, frame: F.first(values).over(frame), pieces, runs, name)


def lead(df: DataFrame, key, column: str, offset: int = 1, pieces: int | None = None, runs: int | None = None, name: str = "lead") -> DataFrame:
    return lag(df, key, column, -offset, pieces, runs, name)


def moving_sum(df: DataFrame, key, column: str, before: int, after: int, pieces: int | None = None, runs: int | None = None, name: str = "moving_sum") -> DataFrame:
    """Sum over ROWS before..after in the global order; each piece borrows its neighbours' edge rows."""
    return _framed(df, key, column, (-before, after), lambda values, frame: F.sum(values).over(frame), pieces, runs, name)


def _framed(df: DataFrame, key, column: str, rows: tuple[int, int], over, pieces: int | None, runs: int | None, name: str) -> DataFrame:
    """A ROWS frame: the rows of a frame that lie in other pieces are copied to the piece that needs them."""
    added(df, name)
    _, ranked, pieces = _ranked(df, key, pieces, runs)
    low, high = rows
    bounds = ranked.groupBy("piece_id").agg(F.min("__em_rank").alias("__em_lo"), F.max("__em_rank").alias("__em_hi"))
    # a row goes to each other piece whose frames reach it; one row a piece is broadcast
    near = (F.col("__em_rank") >= F.col("__em_lo") + min(low, 0)) & (F.col("__em_rank") <= F.col("__em_hi") + max(high, 0)) & (F.col("own") != F.col("piece_id"))
    halo = ranked.select(F.col("piece_id").alias("own"), "__em_rank", F.col(column).alias("__em_v")).join(F.broadcast(bounds), near)
    mine = ranked.withColumn("__em_v", F.col(column)).withColumn("__em_own", F.lit(True))
    both = mine.unionByName(halo.select("piece_id", "__em_rank", "__em_v", F.lit(False).alias("__em_own")), allowMissingColumns=True).repartitionById(pieces, "piece_id")
    # ranks are dense, so a RANGE of ranks is a frame of rows, also where a halo ends
    frame = W.partitionBy("piece_id").orderBy("__em_rank").rangeBetween(low, high)
    out = both.withColumn(name, over(F.col("__em_v"), frame)).where("__em_own")
    return out.drop("__em_rank", "__em_v", "__em_own", *TAGS)


def running_sum(df: DataFrame, key, column: str, pieces: int | None = None, runs: int | None = None, name: str = "running_sum") -> DataFrame:
    """Sum of all rows up to this one: prefix in the piece plus totals of the pieces before."""
    added(df, name)
    formed, tagged, _ = sort.piecewise(df, key, pieces, runs)
    order = W.partitionBy("piece_id").orderBy(*formed.key.full_order()).rowsBetween(W.unboundedPreceding, 0)
    summed = tagged.withColumn("__em_s", F.sum(column).over(order)).join(_piece_sums(tagged, F.col(column), "__em_before"), "piece_id")
    return summed.withColumn(name, F.coalesce("__em_s", F.lit(0)) + F.col("__em_before")).drop("__em_s", "__em_before", *TAGS)


def range_sum(df: DataFrame, key: str, column: str, before, after, pieces: int | None = None, runs: int | None = None, name: str = "range_sum") -> DataFrame:
    """Sum over RANGE before..after of one ascending numeric key; rows whose key lies in reach of another piece are copied to it.

    A row with a null key sums the rows with a null key.
    """
    added(df, name)
    _, tagged, pieces = sort.piecewise(df, key, pieces, runs)
    k = F.col(key)
    bounds = tagged.groupBy("piece_id").agg(F.min(key).alias("__em_lo"), F.max(key).alias("__em_hi"), F.max(k.isNull()).alias("__em_nulls"))
    reach = (k >= F.col("__em_lo") - F.lit(before)) & (k <= F.col("__em_hi") + F.lit(after))
    near = (F.coalesce(reach, F.lit(False)) | (k.isNull() & F.col("__em_nulls"))) & (F.col("own") != F.col("piece_id"))
    halo = tagged.select(F.col("piece_id").alias("own"), key, F.col(column).alias("__em_v")).join(F.broadcast(bounds), near)  # one row a piece
    mine = tagged.withColumn("__em_v", F.col(column)).withColumn("__em_own", F.lit(True))
    both = mine.unionByName(halo.select("piece_id", key, "__em_v", F.lit(False).alias("__em_own")), allowMissingColumns=True).repartitionById(pieces, "piece_id")
    frame = W.partitionBy("piece_id").orderBy(F.col(key).asc_nulls_first()).rangeBetween(-before, after)
    return both.withColumn(name, F.sum("__em_v").over(frame)).where("__em_own").drop("__em_v", "__em_own", *TAGS)


def share_of_total(df: DataFrame, key, column: str, pieces: int | None = None, runs: int | None = None, name: str = "share") -> DataFrame:
    """Value over the sum of the whole partition (ROWS unbounded on both sides): piece totals are summed, never rows in one task."""
    added(df, name)
    _, tagged, _ = sort.piecewise(df, key, pieces, runs)
    totals = tagged.groupBy("piece_id").agg(F.sum(column).alias("__em_t")).agg(F.sum("__em_t").alias("__em_all"))
    return tagged.join(F.broadcast(totals)).withColumn(name, F.col(column) / F.col("__em_all")).drop("__em_all", *TAGS)  # one row


def build_index(df: DataFrame, key, path: str, pieces: int | None = None, runs: int | None = None) -> None:
    """Sorted pieces as Parquet, and a fence table of the least and largest key of each."""
    k = sort.as_key(key)
    merged = sort.parallel_sort(df, k, runs, pieces)
    merged.drop("run_id", "pos").write.mode("overwrite").partitionBy("piece_id").parquet(f"{path}/rows")
    stored = df.sparkSession.read.parquet(f"{path}/rows")
    name = k.names[0]
    stored.groupBy("piece_id").agg(F.min(name).alias("low"), F.max(name).alias("high"), F.count(F.lit(1)).alias("rows")).coalesce(1).write.mode("overwrite").parquet(f"{path}/fences")


def index_range(spark: SparkSession, path: str, column: str, low, high) -> DataFrame:
    """Rows with low <= key <= high: pieces are pruned by the fences, row groups by their statistics."""
    fences = spark.read.parquet(f"{path}/fences").where((F.col("high") >= F.lit(low)) & (F.col("low") <= F.lit(high)))
    wanted = [r["piece_id"] for r in fences.select("piece_id").collect()]  # pieces at most
    rows = spark.read.parquet(f"{path}/rows")
    return rows.where(F.col("piece_id").isin(wanted) & (F.col(column) >= F.lit(low)) & (F.col(column) <= F.lit(high))).drop("piece_id")


def index_lookup(spark: SparkSession, path: str, column: str, key) -> DataFrame:
    """Rows of one key."""
    return index_range(spark, path, column, key, key)
