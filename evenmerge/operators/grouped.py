"""Duplicate elimination, grouping, set operations by a sorted pass over exact pieces.

Rows are aggregated a run and key before their first exchange, so a hot key is a few
rows a split there, and a run holds one row a key.  These lie in their piece's task, so
groups are put together there without another exchange.  Only the keys at cuts can reach into several pieces; their partial
results, a few a cut, are put together afterwards.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evenmerge import sort
from evenmerge.keys import added
from evenmerge.runs import RunSet


def _sd(parts: Column, ddof: int) -> Column:
    """Standard deviation from a few (rows, mean, variance) structs."""
    n = F.aggregate(parts, F.lit(0.0), lambda s, p: s + p["n"])
    mean = F.aggregate(parts, F.lit(0.0), lambda s, p: s + p["n"] * F.coalesce(p["m"], F.lit(0.0))) / n
    square = F.aggregate(parts, F.lit(0.0), lambda s, p: s + F.when(p["n"] > 0, p["n"] * (p["v"] + (p["m"] - mean) * (p["m"] - mean))).otherwise(0.0))
    return F.when(n > ddof, F.sqrt(square / (n - ddof)))


def _moments(c: str) -> Column:
    return F.struct(F.count(c).cast("double").alias("n"), F.avg(c).alias("m"), F.var_pop(c).alias("v"))


def _ends(pick):
    def partial(c) -> Column:
        value, by = c
        return F.struct(pick(F.struct(F.col(value).alias("v")), F.col(by)).alias("x"), pick(F.col(by), F.col(by)).alias("by"))

    return partial


#: name -> (partial of a piece, final of the partials of several pieces, result of a final partial)
AGGREGATES = {
    "count": (lambda c: F.count(F.lit(1) if c == "*" else c), F.sum, lambda p: p),
    "sum": (lambda c: F.sum(c), F.sum, lambda p: p),
    "min": (lambda c: F.min(c), F.min, lambda p: p),
    "max": (lambda c: F.max(c), F.max, lambda p: p),
    "avg": (lambda c: F.struct(F.sum(c).alias("s"), F.count(c).alias("n")), lambda p: F.struct(F.sum(F.col(p)["s"]).alias("s"), F.sum(F.col(p)["n"]).alias("n")), lambda p: p["s"] / p["n"]),
    # partials of a group are as many as the runs and pieces it spans
    "stddev": (lambda c: F.array(_moments(c)), lambda p: F.flatten(F.collect_list(p)), lambda p: _sd(p, 1)),
    "stddev_pop": (lambda c: F.array(_moments(c)), lambda p: F.flatten(F.collect_list(p)), lambda p: _sd(p, 0)),
    # ("first", (value, order column)), and so "last" and "list"
    "first": (_ends(F.min_by), lambda p: F.min_by(F.col(p), F.col(p)["by"]), lambda p: p["x"]["v"]),
    "last": (_ends(F.max_by), lambda p: F.max_by(F.col(p), F.col(p)["by"]), lambda p: p["x"]["v"]),
    # all values of a group, nulls too, in order: one row of the result holds them
    "list": (lambda c: F.collect_list(F.struct(F.col(c[1]).alias("by"), F.col(c[0]).alias("v"))), lambda p: F.flatten(F.collect_list(p)), lambda p: F.transform(F.sort_array(p), lambda x: x["v"])),
}


def _at_cuts(formed: RunSet, keys: list[str]) -> DataFrame:
    """Keys of the rows before the cuts, one a run and cut: the largest of a cut is the only key that can go on in the next piece."""
    ends = formed.cuts.select("run_id", F.col("cut_pos").alias("pos"))
    last = formed.keyed().join(F.broadcast(ends), ["run_id", "pos"])  # cuts times runs rows
    return F.broadcast(last.select(*[F.col(c).alias(f"__em_k{i}") for i, c in enumerate(keys)]).distinct())


def _merged(parts: dict[str, str]) -> list[Column]:
    """Partials, name -> function, of several rows of a group as one."""
    return [AGGREGATES[fn][1](p).alias(p) for p, fn in parts.items()] or [F.lit(1).alias("__em_p")]


def _sorted_pass(df: DataFrame, keys: list[str], aggs: list[tuple[str, str]], pieces: int | None, runs: int | None) -> tuple[DataFrame, DataFrame, dict[str, str]]:
    """(groups of one piece, groups at cuts, names of the partials with their functions) for ``aggs`` of (function, column)."""
    parts = {f"__em_p{i}": fn for i, (fn, _) in enumerate(aggs)}
    first = [AGGREGATES[fn][0](c).alias(p) for p, (fn, c) in zip(parts, aggs, strict=True)] or [F.lit(1).alias("__em_p")]
    formed, tagged, _ = sort.piecewise(df, keys, pieces, runs, combine=lambda rows: rows.groupBy("run_id", *keys).agg(*first))
    groups = tagged.groupBy("piece_id", *keys).agg(*_merged(parts))
    edges = _at_cuts(formed, keys)
    same = reduce(lambda a, b: a & b, (F.col(c).eqNullSafe(F.col(f"__em_k{i}")) for i, c in enumerate(keys)))
    return groups.join(edges, same, "left_anti"), groups.join(edges, same, "left_semi"), parts


def group_agg(df: DataFrame, keys: list[str], aggs: dict[str, tuple[str, str]], pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Group by keys.

    ``aggs``: output name -> (function of AGGREGATES, column), "*" for all rows;
    "count_distinct" too, which takes a pass of its own over distinct pairs.
    """
    added(df.select(*keys), *aggs)
    plain = {n: a for n, a in aggs.items() if a[0] != "count_distinct"}
    used = {c for _, c in plain.values() for c in (c if isinstance(c, tuple) else (c,))} - {"*"}
    rows = df.select(*dict.fromkeys([*keys, *sorted(used)]))
    whole, cut, parts = _sorted_pass(rows, keys, list(plain.values()), pieces, runs)
    joined = cut.groupBy(*keys).agg(*_merged(parts))
    both = whole.select(*keys, *parts).unionByName(joined.select(*keys, *parts))
    out = both.select(*keys, *[AGGREGATES[fn][2](F.col(p)).alias(n) for n, (p, fn) in zip(plain, parts.items(), strict=True)])
    for name, (fn, column) in aggs.items():
        if fn == "count_distinct":
            pairs = distinct(df.select(*keys, F.col(column).alias("__x")), None, pieces, runs)
            counted = group_agg(pairs, keys, {"__y": ("count", "__x")}, pieces, runs).select(*[F.col(c).alias(f"__k{i}") for i, c in enumerate(keys)], F.col("__y").alias(name))
            same = reduce(lambda a, b: a & b, (F.col(c).eqNullSafe(F.col(f"__k{i}")) for i, c in enumerate(keys)))
            out = out.join(counted, same).drop(*[f"__k{i}" for i in range(len(keys))])
    return out.select(*keys, *aggs)


def distinct(df: DataFrame, columns: list[str] | None = None, pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Distinct values of the columns: one row a group, in the piece where the group lies."""
    columns = columns or df.columns
    whole, cut, _ = _sorted_pass(df.select(*columns), columns, [], pieces, runs)
    return whole.select(*columns).unionByName(cut.select(*columns).distinct())


def percentiles(df: DataFrame, keys: list[str], value: str, numerator: int, denominator: int, pieces: int | None = None, runs: int | None = None, name: str = "percentile") -> DataFrame:
    """Value at rank max(1, ceil(f n)) of the non-null values of each group, from global ranks: no group is gathered in one task."""
    from evenmerge.operators.ordered import row_number

    added(df.select(*keys), name)
    ranked = row_number(df.select(*keys, value).where(F.col(value).isNotNull()), [*keys, value], pieces, runs, "__r")
    spans = ranked.groupBy(*keys).agg(F.min("__r").alias("__lo"), F.count(F.lit(1)).alias("__n"))
    at = F.col("__lo") + F.greatest(F.lit(1), F.ceil(F.col("__n") * numerator / denominator)) - 1
    wanted = spans.select(at.cast("bigint").alias("__at"))
    return ranked.join(wanted, F.col("__r") == F.col("__at")).select(*keys, F.col(value).alias(name))


def grouping_sets(df: DataFrame, keys: list[str], sets: list[list[str]], aggs: dict[str, tuple[str, str]], pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Totals of the given subsets of the keys, from the partials of the finest groups of one sorted pass.

    Keys left out of a set are null.  "count_distinct" is not among the aggregates here.
    """
    used = {c for _, c in aggs.values() for c in (c if isinstance(c, tuple) else (c,))} - {"*"}
    whole, cut, parts = _sorted_pass(df.select(*dict.fromkeys([*keys, *sorted(used)])), keys, list(aggs.values()), pieces, runs)
    fine = whole.unionByName(cut)
    # a row of the finest groups stands in every set; sets are few, and so are fine groups against rows
    marks = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), *[(F.col(k) if k in s else F.lit(None)).cast(dict(df.dtypes)[k]).alias(k) for k in keys]) for i, s in enumerate(sets)]))
    spread = fine.select(marks.alias("__em_s"), *parts)
    summed = spread.groupBy("__em_s").agg(*_merged(parts))
    return summed.select(*[F.col("__em_s")[k].alias(k) for k in keys], *[AGGREGATES[fn][2](F.col(p)).alias(n) for n, (p, fn) in zip(aggs, parts.items(), strict=True)])


def rollup(df: DataFrame, keys: list[str], aggs: dict[str, tuple[str, str]], pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Totals of every prefix of the keys."""
    return grouping_sets(df, keys, [keys[:n] for n in range(len(keys), -1, -1)], aggs, pieces, runs)


def cube(df: DataFrame, keys: list[str], aggs: dict[str, tuple[str, str]], pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Totals of every subset of the keys."""
    return grouping_sets(df, keys, [[k for i, k in enumerate(keys) if bits >> i & 1] for bits in range(1 << len(keys))], aggs, pieces, runs)


def _counted(left: DataFrame, right: DataFrame, pieces: int | None, runs: int | None) -> DataFrame:
    both = left.withColumn("__l", F.lit(1)).withColumn("__r", F.lit(0)).unionByName(right.withColumn("__l", F.lit(0)).withColumn("__r", F.lit(1)))
    return group_agg(both, left.columns, {"__ln": ("sum", "__l"), "__rn": ("sum", "__r")}, pieces, runs)


def union(left: DataFrame, right: DataFrame, all: bool = False, pieces: int | None = None, runs: int | None = None) -> DataFrame:
    both = left.unionByName(right)
    return both if all else distinct(both, left.columns, pieces, runs)


def _copies(counted: DataFrame, columns: list[str], n: Column) -> DataFrame:
    return counted.withColumn("__n", n).where("__n > 0").select(*columns, F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("__n"))).alias("__i")).drop("__i")


def intersect(left: DataFrame, right: DataFrame, all: bool = False, pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Rows of both sides; ``all`` keeps as many copies as the side with fewer."""
    counted = _counted(left, right, pieces, runs)
    if all:
        return _copies(counted, left.columns, F.least("__ln", "__rn"))
    return counted.where("__ln > 0 and __rn > 0").select(*left.columns)


def except_(left: DataFrame, right: DataFrame, all: bool = False, pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Rows of the left side only; ``all`` keeps the copies the right side does not match."""
    counted = _counted(left, right, pieces, runs)
    if all:
        return _copies(counted, left.columns, F.col("__ln") - F.col("__rn"))
    return counted.where("__ln > 0 and __rn = 0").select(*left.columns)
