"""Readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

READERS = ("parquet", "csv", "json", "orc", "text")


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """Parquet table ``name`` of a folder."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Any of READERS, with a stated schema where the format has none."""
    if kind not in READERS:
        raise ValueError(f"no reader {kind}")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(kind).load(path)


def stream(spark: SparkSession, path: str, schema: str, kind: str = "parquet", files_per_batch: int | None = None) -> DataFrame:
    """File stream of a folder."""
    reader = spark.readStream.format(kind).schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).load(path)


def write_pieces(df: DataFrame, path: str, kind: str = "parquet", mode: str = "overwrite") -> None:
    """One directory a piece, rows in the order they have."""
    df.write.mode(mode).partitionBy("piece_id").format(kind).save(path)


def sink_noop(df: DataFrame) -> None:
    """Run the plan without output; for measurement."""
    df.write.format("noop").mode("overwrite").save()
