"""Times the headline queries and prints one JSON line.

BENCH_SF_DIR: folder of the tables; BENCH_CPUS: local cores.  Each query is run
to the end without output (noop sink): once on the smallest tables beside
BENCH_SF_DIR, which compiles its code, then timed.  ``native`` are Spark's own
operators for the same results.  ``merge_seconds`` times the merge of a tied key
alone, for more and more pieces of exact and of first-run cuts.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import cuts, measures, merge, sort
from evenmerge.baselines import splitters, trees
from evenmerge.operators import grouped, joins, ordered
from evenmerge.plans.queries import run_set
from evenmerge.sources import sink_noop, table

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "4"))


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(max(4, CPUS)))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "4g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def headline(spark: SparkSession, folder: str) -> dict:
    lines = table(spark, folder, "lineitem")
    narrow = lines.select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_returnflag", "l_linestatus")
    orders = table(spark, folder, "orders").select(F.col("o_orderkey").alias("k"), "o_totalprice")
    keyed = lines.select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_quantity")
    p = max(4, CPUS)
    held = lambda name: run_set(spark, folder, name)
    return {
        "sort_exact_price": lambda: sort.parallel_sort(lines, "l_extendedprice", 8, p),
        "sort_exact_flag": lambda: sort.parallel_sort(lines, "l_returnflag", 8, p),
        "sort_native_price": lambda: lines.orderBy("l_extendedprice"),
        "sort_native_flag": lambda: lines.orderBy("l_returnflag"),
        "sort_first_run_flag": lambda: merge.merge_pieces(r := held("lineitem_returnflag"), splitters.first_run(r, p), p),
        "sort_binary_merge_orders": lambda: trees.binary_merge(held("orders_price"))[0],
        "cuts_bracket": lambda: cuts.equal_pieces(held("lineitem_price"), p, "bracket"),
        "cuts_general": lambda: cuts.equal_pieces(held("lineitem_price"), p, "general"),
        "top_k": lambda: ordered.top_k(narrow, "-l_extendedprice", 100),
        "top_k_native": lambda: narrow.orderBy(F.desc("l_extendedprice")).limit(100),
        "distinct_part_supp": lambda: grouped.distinct(lines, ["l_partkey", "l_suppkey"], p),
        "distinct_native": lambda: lines.select("l_partkey", "l_suppkey").distinct(),
        "group_part": lambda: grouped.group_agg(narrow, ["l_partkey"], {"rows": ("count", "*"), "qty": ("sum", "l_quantity")}, p),
        "group_native": lambda: narrow.groupBy("l_partkey").agg(F.count(F.lit(1)).alias("rows"), F.sum("l_quantity").alias("qty")),
        "merge_join_orders": lambda: joins.merge_join(orders, keyed, ["k"], "inner", p),
        "merge_join_native": lambda: orders.hint("merge").join(keyed, "k"),
        "row_number": lambda: ordered.row_number(orders, "k", p),
        "row_number_native": lambda: orders.withColumn("row_number", F.row_number().over(W.orderBy("k"))),
    }


def seconds_of(query) -> float:
    start = time.perf_counter()
    sink_noop(query())
    return round(time.perf_counter() - start, 3)


def merge_seconds(spark: SparkSession) -> dict:
    """Seconds of the merge alone, by method and number of pieces."""
    held, out = run_set(spark, SF_DIR, "lineitem_returnflag"), {}
    for method, fn in (("exact", cuts.equal_pieces), ("first_run", splitters.first_run)):
        for p in (1, 2, 4, 8):
            table_ = fn(held, p)
            out.setdefault(method, {})[str(p)] = min(seconds_of(lambda t=table_, p=p: merge.merge_pieces(held, t, p)) for _ in range(2))
    spark.catalog.clearCache()
    return out


def main() -> None:
    spark = session()
    small = os.path.join(os.path.dirname(SF_DIR.rstrip("/")), "sf0.001")
    for query in headline(spark, small if os.path.isdir(small) else SF_DIR).values():
        sink_noop(query())
        spark.catalog.clearCache()
    seconds = {}
    for name, query in headline(spark, SF_DIR).items():
        seconds[name] = seconds_of(query)
        spark.catalog.clearCache()
    held = run_set(spark, SF_DIR, "lineitem_returnflag")
    imbalance = {
        name: round(measures.balance(measures.piece_sizes(table_)).first()["imbalance"], 3)
        for name, table_ in (("exact", cuts.equal_pieces(held, 8)), ("first_run", splitters.first_run(held, 8)), ("sampled", splitters.sampled(held, 8)))
    }
    spark.catalog.clearCache()
    scaling = merge_seconds(spark)
    print(json.dumps({"metric": "total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "imbalance_returnflag": imbalance, "merge_seconds": scaling, "sf": os.path.basename(SF_DIR.rstrip("/"))}))


if __name__ == "__main__":
    main()
