"""Pieces of equal pages for rows of variable length.

A run is a sequence of pages; a page's key is that of its last row.  The runs of
pages are cut exactly at equal numbers of pages, and each run is cut at the row
that ends its last page.  A piece holds equal pages, up to one page in all; its
rows need not be below those of the next piece inside the page at a cut, so the
row-exact form moves each cut to the key of the cut page.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import cuts as cut_tables
from evenmerge.cuts import general
from evenmerge.probe import BlockProbe
from evenmerge.runs import RunSet


def pages(runs: RunSet, page_bytes: int, size_col: str) -> DataFrame:
    """run_id, pos (page number, 1-based, dense), last (row that holds the page's last byte) and its key.

    A row longer than a page is the last row of several pages; the rest of a run
    after its last full page is a page of its own.
    """
    upto = W.partitionBy("run_id").orderBy("pos").rowsBetween(W.unboundedPreceding, 0)
    whole = W.partitionBy("run_id")
    ended = runs.df.select("run_id", F.col("pos").alias("last"), "pos", *runs.key.names, F.coalesce(F.col(size_col), F.lit(0)).alias("_b"))
    ended = ended.withColumn("_end", F.sum("_b").over(upto)).withColumn("_all", F.sum("_b").over(whole)).withColumn("_rows", F.max("pos").over(whole))
    first, full = F.floor((F.col("_end") - F.col("_b")) / page_bytes) + 1, F.floor(F.col("_end") / page_bytes)
    rest = (F.col("pos") == F.col("_rows")) & (F.col("_all") % page_bytes != 0)
    until = full + rest.cast("int")
    numbered = ended.withColumn("_first", first.cast("bigint")).withColumn("_until", until.cast("bigint")).where("_until >= _first")
    return numbered.select("run_id", F.explode(F.sequence("_first", "_until")).alias("page"), "last", *runs.key.names).select("run_id", F.col("page").alias("pos"), "last", *runs.key.names)


def equal_page_pieces(runs: RunSet, pieces: int, page_bytes: int, size_col: str, method: str = "auto") -> DataFrame:
    """Cut table in rows: piece j ends, in every run, with the pages of the first j/pieces of all pages, rows brought in order.

    The largest page key of each page cut is where the rows are cut: every run is
    searched for it by halving strides, all searches in lockstep.
    """
    page_runs = RunSet(pages(runs, page_bytes, size_col).persist(), runs.key)
    total = page_runs.total
    ranks = cut_tables.piece_ranks(total, pieces)
    ends = page_runs.df.join(cut_tables.at_ranks(page_runs, ranks, method).select("target_id", "run_id", F.col("cut_pos").alias("pos")), ["run_id", "pos"])
    # one row a run and target
    ceilings: dict[int, tuple] = {}
    for row in ends.collect():
        ceilings[row["target_id"]] = max(ceilings.get(row["target_id"], ()), (runs.key.value(row), row["run_id"], row["last"]))
    page_runs.release()
    targets = sorted(ceilings)
    found = dict(zip(targets, general.places(runs.sizes, [ceilings[t] for t in targets], BlockProbe(runs)), strict=True))
    none = dict.fromkeys(runs.sizes, 0)
    return cut_tables.to_df(runs.spark, [(t, r, total, found[t].cut if t in found else none) for t, r in enumerate(ranks, 1)])
