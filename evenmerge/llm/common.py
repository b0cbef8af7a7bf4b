"""Shared plumbing of the training-data operators.

Intermediate tables that are read more than once, or that end an iteration, are
written to the folder named by ``spark.checkpoint.dir`` so that a lost executor
costs only the tasks it ran.  Where that setting is absent, the warehouse is
used, which a cluster shares too; only a ``local[n]`` session without it takes a
temporary folder of its one machine.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """Folder for intermediate tables, the same for driver and executors."""
    set_dir = spark.conf.get("spark.checkpoint.dir", None)
    if set_dir:
        return set_dir.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/evenmerge"
    if "dir" not in _LOCAL:
        _LOCAL["dir"] = tempfile.mkdtemp(prefix="evenmerge-")
    return _LOCAL["dir"]


def stage_table(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and return a scan of what was written."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/stage/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stage_path = path
    return out


def with_row(df: DataFrame, name: str, column: str) -> DataFrame:
    """``df`` with a number of its own for each row, fixed by writing the table."""
    return stage_table(df.withColumn(column, F.monotonically_increasing_id()), name)


def drop_stage(df: DataFrame) -> None:
    """Delete a stage table that no later plan reads."""
    path = getattr(df, "_stage_path", None)
    if path:
        jvm = df.sparkSession._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(where, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_remainder(doc_id: str | Column, modulus: int) -> Column:
    """crc32 of the id's decimal text modulo ``modulus``; -1 for a null id."""
    col = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.coalesce(F.crc32(col.cast("string")) % modulus, F.lit(-1)).cast("int")


def fraction_hash(*cols: str | Column, seed: int = 0) -> Column:
    """Deterministic uniform number in [0, 1) from the given columns."""
    top = F.shiftrightunsigned(F.xxhash64(F.lit(seed), *cols), 11)
    return top.cast("double") / F.lit(float(1 << 53))
