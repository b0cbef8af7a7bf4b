"""Runs fed by a stream, and exact percentiles of event-time windows."""

from __future__ import annotations

import json
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from evenmerge import cuts, merge, percentile, runs as run_sets
from evenmerge.keys import SortKey
from evenmerge.operators import grouped
from evenmerge.runs import RunSet


def _manifest(spark: SparkSession, path: str) -> dict[str, list]:
    """Latest manifest: {"runs": {run id: rows}, "at": folder}; empty before the first batch."""
    try:
        rows = spark.read.schema("version bigint, body string").json(f"{path}/manifest").orderBy(F.desc("version")).limit(1).collect()
    except Exception as missing:
        if "PATH_NOT_FOUND" not in str(missing):
            raise
        rows = []
    return json.loads(rows[0]["body"]) | {"version": rows[0]["version"]} if rows else {"version": 0, "runs": {}}


def _commit(spark: SparkSession, path: str, manifest: dict) -> None:
    body = json.dumps({k: v for k, v in manifest.items() if k != "version"})
    spark.createDataFrame([(manifest["version"] + 1, body)], "version bigint, body string").coalesce(1).write.mode("append").json(f"{path}/manifest")


def add_run(batch: DataFrame, batch_id: int, key: SortKey, path: str) -> None:
    """One micro-batch as one sorted run; a batch that is already in the manifest is left alone."""
    spark = batch.sparkSession
    manifest = _manifest(spark, path)
    if str(batch_id) in manifest["runs"]:
        return
    formed = run_sets.form(batch, key, run_by=F.lit(batch_id))
    formed.df.coalesce(1).sortWithinPartitions("pos").write.mode("overwrite").parquet(f"{path}/runs/{batch_id}")
    rows = spark.read.parquet(f"{path}/runs/{batch_id}").count()
    manifest["runs"][str(batch_id)] = {"rows": rows, "at": f"runs/{batch_id}"}
    _commit(spark, path, manifest)


def ingest_runs(stream: DataFrame, key: SortKey, path: str, checkpoint: str):
    """Streaming query that appends each micro-batch as a run; the caller awaits it."""
    return stream.writeStream.foreachBatch(lambda batch, batch_id: add_run(batch, batch_id, key, path)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_runs(spark: SparkSession, path: str, key: SortKey) -> RunSet:
    """All runs of the manifest as one run set."""
    manifest = _manifest(spark, path)
    held = {int(r): v for r, v in manifest["runs"].items() if v["rows"]}
    if not held:
        raise ValueError("no run has been written")
    rows = spark.read.parquet(*sorted({f"{path}/{v['at']}" for v in held.values()}))
    return RunSet(rows, key, {r: v["rows"] for r, v in held.items()})


def compact(spark: SparkSession, path: str, key: SortKey, pieces: int = 8, most: int = 16) -> bool:
    """Merge all runs into ``pieces`` runs when there are more than ``most``; the manifest swaps in one write."""
    manifest = _manifest(spark, path)
    if len(manifest["runs"]) <= most:
        return False
    held = stream_runs(spark, path, key)
    merged = merge.merge_pieces(held, cuts.equal_pieces(held, pieces), pieces)
    place = F.row_number().over(W.partitionBy("run_id").orderBy(*key.order(), "_run", "_pos")).cast("bigint")
    renumbered = merged.withColumn("_run", F.col("run_id")).withColumn("_pos", F.col("pos")).withColumn("run_id", -1 - F.col("piece_id")).withColumn("pos", place).drop("_run", "_pos", "piece_id")
    folder = f"runs/compact-{manifest['version']}"
    renumbered.write.mode("overwrite").parquet(f"{path}/{folder}")
    sizes = {r[0]: r[1] for r in spark.read.parquet(f"{path}/{folder}").groupBy("run_id").count().collect()}
    # batch ids stay in the manifest with no rows, so that a replayed batch is still known
    kept = {r: {"rows": 0, "at": folder} for r in manifest["runs"]}
    manifest["runs"] = kept | {str(r): {"rows": n, "at": folder} for r, n in sizes.items()}
    _commit(spark, path, manifest)
    return True


def event_time(df: DataFrame, column: str) -> DataFrame:
    """Timestamps without zone as instants of the session zone: watermarks need those."""
    if isinstance(df.schema[column].dataType, T.TimestampNTZType):
        return df.withColumn(column, F.col(column).cast("timestamp"))
    return df


def windowed_percentile(df: DataFrame, time: str, value: str, fraction: float, window: str = "1 day", slide: str | None = None, delay: str = "1 hour", session: str | None = None) -> DataFrame:
    """Exact percentile of each event-time window (tumbling, sliding or session), batch or stream.

    Rows later than the watermark are dropped by a stream; the key is the one at
    rank ceil(fraction * rows).
    """
    rows = event_time(df, time)
    rows = rows.withWatermark(time, delay) if df.isStreaming else rows
    frame = F.session_window(time, session) if session else F.window(time, window, slide) if slide else F.window(time, window)
    found = rows.groupBy(frame.alias("w")).agg(F.count(value).alias("rows"), F.expr(f"percentile_disc({fraction}) WITHIN GROUP (ORDER BY {value})").alias("key"))
    return found.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "rows", "key")


def windowed_percentile_by_cuts(df: DataFrame, time: str, value: str, numerator: int, denominator: int, window: str = "1 day", pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """The same key of each tumbling window, by exact ranks over pieces: no window's rows are gathered, whatever share of all rows it has.

    For closed windows, as stored runs or batches hold them.
    """
    rows = event_time(df, time).select(F.window(time, window)["start"].alias("start"), value)
    return grouped.percentiles(rows, ["start"], value, numerator, denominator, pieces, runs, "key")


def run_percentile(spark: SparkSession, path: str, key: SortKey, fractions: list[Fraction]) -> DataFrame:
    """Exact percentiles of all that a stream has brought so far, by cuts of its runs."""
    return percentile.exact(stream_runs(spark, path, key), fractions)
