"""Leading terms of the costs of all methods, base-2 logarithms."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession

COLUMNS = "method string, comparisons double, ios double, passes double"


def rows(n: int, m: int, p: int, k: int = 4, longest: int | None = None, imbalance: float = 1.0, largest_bucket: int | None = None) -> list[tuple[str, float, float, float]]:
    """(method, comparisons a worker, rows read or written a worker, passes over the data).

    ``n`` rows in ``m`` runs for ``p`` workers, fan-in ``k`` of merge trees;
    ``imbalance`` is the measured largest over mean piece of approximate cuts.
    """
    log = lambda x: math.log2(x) if x > 1 else 0.0
    longest = longest or max(1, -(-n // m))
    rounds = max(1, math.ceil(log(m)))
    share = sum(n / max(1, min(p, m / 2**r)) for r in range(1, rounds + 1))
    groups = max(0.0, log(max(1, m / p)) / log(k)) if k > 1 else 0.0
    bucket = largest_bucket or n / p
    return [
        ("exact_cut_search", m * log(m) * log(longest), m * log(longest), 0.0),
        ("exact_cuts_merge", n * log(m) / p, n / p, 1.0),
        ("pairwise_chain", n * log(m) / p, n * log(p) / p, log(p)),
        ("approximate_splitters_merge", n * log(p) / p * imbalance, n / p * imbalance, 1.0),
        ("sequential_merge", n * log(m), float(n), 1.0),
        ("binary_merge_tree", share, share, float(rounds)),
        ("kway_tree", groups * n * log(k) / p + n * log(p), groups * n / p + n, groups + 1),
        ("pipelined_kway_tree", groups * n * log(k) / p + n * log(p), groups * n / p + n, 1.0),
        ("block_bitonic", n / p * log(p) * (log(p) + 1) / 2, n / p * log(p) * (log(p) + 1) / 2, log(p) * (log(p) + 1) / 2),
        ("key_range_buckets", bucket * log(bucket), float(bucket), 1.0),
    ]


def table(spark: SparkSession, n: int, m: int, p: int, **more) -> DataFrame:
    return spark.createDataFrame(rows(n, m, p, **more), COLUMNS)


def as_text(n: int, m: int, p: int) -> str:
    return "\n".join(f"{name}: {c:.0f} comparisons, {i:.0f} rows of I/O, {q:.1f} passes" for name, c, i, q in rows(n, m, p))


def choose_runs(n: int, row_bytes: int, memory_bytes: int, p: int) -> tuple[int, int, int]:
    """(runs, pieces, merge passes): runs that fit a worker's memory, as few as its readers serve.

    With exact cuts any number of runs merges in one pass; beyond what a task can
    read at once (one buffer of 1 MB a run) a second pass is needed.
    """
    per_run = max(1, memory_bytes // (2 * max(1, row_bytes)))
    m = max(1, p, -(-n // per_run))
    fan_in = max(2, memory_bytes // (1 << 20))
    passes = max(1, math.ceil(math.log(m, fan_in))) if m > 1 else 1
    return m, max(1, p), passes


#: Bytes of a run or piece that a task sorts, bytes below which a core is not worth a task, and runs at most.
TASK_BYTES = 256 << 20
LEAST_BYTES = 4 << 20
MOST = 4096


def from_data(df: DataFrame, runs: int | None = None, pieces: int | None = None) -> tuple[int, int]:
    """(runs, pieces) for a DataFrame: what is given, else from the size its plan estimates and the cores there are.

    So many that a task sorts about TASK_BYTES, at least one a core unless that
    leaves a task less than LEAST_BYTES, at most MOST: cuts are runs times pieces.
    """
    if runs is not None and pieces is not None:
        return runs, pieces
    size = min(int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()), MOST * TASK_BYTES)  # joins multiply estimates
    cores = min(df.sparkSession.sparkContext.defaultParallelism, max(8, -(-size // LEAST_BYTES)))
    row = 100
    m, p, _ = choose_runs(size // row, row, 2 * TASK_BYTES, cores)
    m = min(m, MOST)
    return m if runs is None else runs, max(min(p, MOST), m) if pieces is None else pieces
