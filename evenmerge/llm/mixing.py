"""Mixing sources to target weights by pivotal dependent rounding (native).

Every document of a source should appear ``target / source_size`` times.  The
whole part is given to all; the fractional parts are rounded by pairing
documents and moving words between the two until one of them is settled, so a
source's total stays put while each document keeps its expectation.  Pairing
runs inside bounded chunks; the one open document of each chunk goes on to the
next level of a reduction tree whose height is logarithmic in the largest
source.  A source that holds a third of all rows is thus many equal chunks.

Defined cases: null text has size 0 and takes nothing; a null source is a
source of its own, ordered last; identical (doc_id, source, size) rows are one
unit with a row count and come back as so many rows, of which the first ones
take the extra copies; null ids are values like others; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge.llm.common import stage_table

#: Documents that one fold of the reduction tree settles, on average.
CHUNK = 192
WORD = r"[^\x20\x09-\x0D]+"

_UNIT = "struct<doc_id:bigint,size:bigint,rows:bigint,base:bigint,whole:bigint,p:double>"
_SETTLED = "struct<doc_id:bigint,size:bigint,rows:bigint,base:bigint,whole:bigint,bit:int>"


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source, size: number of whitespace-free runs in the text."""
    return docs.select(
        F.col("doc_id").cast("bigint").alias("doc_id"),
        F.col("source").cast("string").alias("source"),
        F.coalesce(F.regexp_count(F.col("text"), F.lit(WORD)), F.lit(0)).cast("bigint").alias("size"),
    )


def source_targets(totals: DataFrame, weights: tuple[int, ...] = (1, 2, 3), cap: float = 3.0) -> DataFrame:
    """Target words of each source, from ``totals`` (source, source_size, units).

    Weights repeat over the sources in code-point order, null last.  The
    targets are the water level at which capped sources (``cap`` times their
    size) and the others, in proportion to their weights, add up to all words.
    One row a source: the windows see the aggregate, never documents.
    """
    everywhere = W.partitionBy(F.lit(1))
    by_name = everywhere.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (((F.row_number().over(by_name) - 1) % len(weights)) + 1).cast("int"))
    weighed = totals.withColumn("weight", weight).withColumn("limit", F.col("source_size") * F.lit(float(cap)))
    by_room = everywhere.orderBy((F.col("limit") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = by_room.rowsBetween(W.unboundedPreceding, -1)
    levels = (
        weighed.withColumn("all_words", F.sum("source_size").over(everywhere).cast("double"))
        .withColumn("limits_before", F.coalesce(F.sum("limit").over(before), F.lit(0.0)))
        .withColumn("weights_left", F.sum("weight").over(everywhere) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("level", (F.col("all_words") - F.col("limits_before")) / F.col("weights_left"))
        # the first source, by room for its weight, that its level fits into sets the level of all after it
        .withColumn("fits", F.col("level") * F.col("weight") <= F.col("limit"))
    )
    water = F.min(F.when(F.col("fits"), F.struct("limits_before", "level"))).over(everywhere)["level"]
    target = F.when(F.col("source_size") == 0, F.lit(0.0)).otherwise(F.least(F.col("limit"), F.coalesce(water, F.lit(0.0)) * F.col("weight")))
    return levels.select("source", "source_size", "units", target.alias("target"))


def _fold(seed: int) -> str:
    """SQL of one chunk's fold: array of open units -> settled units and the open one."""
    i, j = "acc.open", "x"
    chance = f"(shiftrightunsigned(xxhash64({seed}L, {i}.doc_id, {i}.size, {j}.doc_id, {j}.size), 11) / {float(1 << 53)!r}D)"
    mass_i, mass_j = f"({i}.p * {i}.size)", f"({j}.p * {j}.size)"
    room_i, room_j = f"((1D - {i}.p) * {i}.size)", f"((1D - {j}.p) * {j}.size)"
    up, down = f"least({room_i}, {mass_j})", f"least({mass_i}, {room_j})"
    settle = lambda u, bit: f"named_struct('doc_id', {u}.doc_id, 'size', {u}.size, 'rows', {u}.rows, 'base', {u}.base, 'whole', {u}.whole, 'bit', {bit})"
    carry = lambda u, words: f"named_struct('doc_id', {u}.doc_id, 'size', {u}.size, 'rows', {u}.rows, 'base', {u}.base, 'whole', {u}.whole, 'p', greatest(0D, least(1D, ({words}) / {u}.size)))"
    step = lambda out, bit, on, words: f"named_struct('open', {carry(on, words)}, 'settled', concat(acc.settled, array({settle(out, bit)})))"
    return f"""aggregate(units, named_struct('open', CAST(NULL AS {_UNIT}), 'settled', CAST(array() AS array<{_SETTLED}>)),
        (acc, x) -> CASE
            WHEN acc.open IS NULL THEN named_struct('open', x, 'settled', acc.settled)
            WHEN {chance} * ({up} + {down}) < {down} THEN
                CASE WHEN {room_i} <= {mass_j} THEN {step(i, 1, j, f'{mass_j} - {room_i}')}
                     ELSE {step(j, 0, i, f'{mass_i} + {mass_j}')} END
            ELSE
                CASE WHEN {mass_i} <= {room_j} THEN {step(i, 0, j, f'{mass_j} + {mass_i}')}
                     ELSE {step(j, 1, i, f'{mass_i} - {room_j}')} END
        END)"""


def mix(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), cap: float = 3.0, seed: int = 20, chunk: int = CHUNK) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, copies, taken."""
    units = stage_table(sized(docs).groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("rows")), "mix-units")
    totals = units.groupBy("source").agg(F.sum(F.col("size") * F.col("rows")).alias("source_size"), F.count(F.lit(1)).alias("units"))
    targets = stage_table(source_targets(totals, weights, cap), "mix-targets")
    largest = targets.agg(F.max("units")).first()[0] or 0

    copies = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    planned = (
        units.join(targets.withColumnRenamed("source", "of"), F.col("source").eqNullSafe(F.col("of")))
        .withColumn("base", F.floor(copies))
        .withColumn("extra", (copies - F.col("base")) * F.col("rows"))
        .withColumn("whole", F.floor("extra"))
        .withColumn("p", F.col("extra") - F.col("whole"))
        .select("source", "doc_id", "size", "rows", "base", "whole", "p", F.ceil(F.col("units") / chunk).alias("chunks"))
    )
    sure = (F.col("p") <= 1e-12) | (F.col("size") == 0)
    decided = [planned.where(sure).select("source", "doc_id", "size", "rows", "base", "whole", F.lit(0).alias("bit"))]
    open_units = planned.where(~sure).select("source", "chunks", F.struct("doc_id", "size", "rows", "base", "whole", "p").cast(_UNIT).alias("unit"))

    levels = max(1, math.ceil(math.log(max(largest, 2), chunk) + 1e-9))
    for level in range(levels):
        place = F.pmod(F.xxhash64(F.lit(seed + level), "unit.doc_id", "unit.size"), F.col("chunks"))
        place = F.lit(0).cast("bigint") if level == levels - 1 else place
        order = F.xxhash64(F.lit(seed - level - 1), "unit.doc_id", "unit.size")
        folded = (
            open_units.groupBy("source", "chunks", place.alias("place"))
            .agg(F.transform(F.array_sort(F.collect_list(F.struct(order.alias("o"), "unit"))), lambda e: e["unit"]).alias("units"))
            .select("source", "chunks", F.expr(_fold(seed + 7 * level)).alias("f"))
        )
        folded = stage_table(folded.select("source", "chunks", "f.open", "f.settled"), f"mix-level{level}")
        decided.append(folded.select("source", F.explode("settled").alias("s")).select("source", "s.*"))
        open_units = folded.select("source", F.ceil(F.col("chunks") / chunk).alias("chunks"), F.col("open").alias("unit"))
    last = F.xxhash64(F.lit(seed + 99), "unit.doc_id", "unit.size")
    luck = F.shiftrightunsigned(last, 11).cast("double") / F.lit(float(1 << 53))
    decided.append(open_units.select("source", "unit.doc_id", "unit.size", "unit.rows", "unit.base", "unit.whole", (luck < F.col("unit.p")).cast("int").alias("bit")))

    every = decided[0]
    for part in decided[1:]:
        every = every.unionByName(part)
    rows = every.select("*", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("rows"))).alias("nth"))
    count = F.col("base") + (F.col("nth") <= F.col("whole") + F.col("bit")).cast("bigint")
    return rows.join(targets.select(F.col("source").alias("of"), "source_size", "target"), F.col("source").eqNullSafe(F.col("of"))).select(
        "doc_id", "source", "size", "source_size", "target", count.alias("copies"), (F.col("size") * count).alias("taken")
    )


def op6_pivotal_mix(spark, sf_dir):
    """The mix of all documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken", "source", "copies")
