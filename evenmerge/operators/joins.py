"""Joins over one sorted run set of both sides."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import sort
from evenmerge.keys import added


def _all(conditions) -> Column:
    out = F.lit(True)
    for c in conditions:
        out = out & c
    return out


def _both_sides(left: DataFrame, right: DataFrame, on: list[str], pieces: int | None, runs: int | None):
    """(pieces of left, pieces of right, right rows once each, spans): both sides cut as one sorted whole, each row in its piece's partition.

    The cuts balance the rows of both sides.  Rows of a key that straddles cuts
    keep their left rows where they are; its right rows go to every piece of its
    span, at most ``pieces`` copies and only for such keys.
    """
    pack = lambda df, side: df.select(*on, F.lit(side).alias("__side"), F.struct(*[F.col(c) for c in df.columns]).alias("__l" if side == 0 else "__r"))
    tagged_l, tagged_r = pack(left, 0), pack(right, 1)
    whole = tagged_l.unionByName(tagged_r, allowMissingColumns=True).where(_all(F.col(c).isNotNull() for c in on))
    _, placed, pieces = sort.piecewise(whole, on, pieces, runs)
    lefts = placed.where("__side = 0").select("piece_id", *on, "__l")
    # keys at the ends of pieces are the only ones that can straddle: two rows a piece
    ends = placed.groupBy("piece_id").agg(F.min(F.struct(*on)).alias("lo"), F.max(F.struct(*on)).alias("hi"))
    edge = ends.select("piece_id", "lo.*").unionByName(ends.select("piece_id", "hi.*"))
    span = edge.groupBy(*on).agg(F.min("piece_id").alias("__from"), F.max("piece_id").alias("__to")).where(F.col("__from") < F.col("__to"))
    single = placed.where("__side = 1").select("piece_id", *on, "__r").join(F.broadcast(span), on, "left")  # two keys a piece at most
    first, last = F.coalesce("__from", "piece_id"), F.coalesce("__to", "piece_id")
    # a key is copied from its rows, wherever they lie, to all pieces of its span
    rights = single.withColumn("piece_id", F.explode(F.sequence(first, last))).drop("__from", "__to")
    return lefts, rights.repartitionById(pieces, "piece_id"), single, span


def merge_join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Equi-join inside exactly balanced pieces; inner, left, right, full, semi, anti.

    Both sides lie in the partition of their piece, so the join has no exchange of
    its own.  Key columns come once, then the other columns of both sides (names
    must differ); rows with a null key match nothing.
    """
    if how == "right":
        swapped = merge_join(right, left, on, "left", pieces, runs)
        return swapped.select(*on, *[c for c in left.columns if c not in on], *[c for c in right.columns if c not in on])
    if how not in ("inner", "left", "full", "semi", "anti"):
        raise ValueError(f"no join {how}")
    l_rest, r_rest = [c for c in left.columns if c not in on], [c for c in right.columns if c not in on]
    if set(l_rest) & set(r_rest) and how not in ("semi", "anti"):
        raise ValueError("columns of both sides need names of their own")
    lefts, rights, single, span = _both_sides(left, right, on, pieces, runs)
    by = ["piece_id", *on]
    nulls = lambda df: df.where(~_all(F.col(c).isNotNull() for c in on))
    if how in ("semi", "anti"):
        out = lefts.join(rights, by, f"left_{how}").select("__l.*")
        return out.unionByName(nulls(left)) if how == "anti" else out
    out = lefts.join(rights, by, "inner" if how == "inner" else "left")
    out = out.select(*[F.col(f"__l.{c}") for c in left.columns], *[F.col(f"__r.{c}") for c in r_rest]).select(*on, *l_rest, *r_rest)
    if how in ("left", "full"):
        out = out.unionByName(nulls(left), allowMissingColumns=True)
    if how == "full":
        # right rows without a left one: in their piece, or for the few keys of several pieces in any of them
        there = F.broadcast(lefts.join(F.broadcast(span), on, "left_semi").select(*on).distinct())  # two keys a piece at most
        alone = single.where(F.col("__from").isNull()).join(lefts, by, "left_anti").unionByName(single.where(F.col("__from").isNotNull()).join(there, on, "left_anti"))
        out = out.unionByName(alone.select("__r.*").unionByName(nulls(right)).select(*on, *r_rest), allowMissingColumns=True)
    return out


def not_in(left: DataFrame, right: DataFrame, column: str, other: str, pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Rows of ``column NOT IN (SELECT other ...)`` by SQL's null rule.

    A null among the right values leaves nothing; a null on the left stays only if
    the right side has no rows.
    """
    values = right.select(F.col(other).alias(column))
    told = values.agg(F.count(F.lit(1)).alias("n"), F.max(F.col(column).isNull()).alias("null")).first()
    if not told["n"]:
        return left
    if told["null"]:
        return left.limit(0)
    return merge_join(left.where(F.col(column).isNotNull()), values, [column], "anti", pieces, runs)


def asof_join(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, pieces: int | None = None, runs: int | None = None, name: str = "asof") -> DataFrame:
    """Latest right ``value`` of the same ``by`` with right.on <= left.on; null without one.

    Both sides are one run set in the order (by, on, right before left).  Inside a
    piece the last right row is carried; what a piece begins with takes the last
    right row of the pieces before it, if that has the same ``by``.
    """
    added(left, name)
    lefts = left.select(*[F.col(c) for c in left.columns], F.lit(1).alias("__side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"))
    rights = right.select(*by, on, F.lit(0).alias("__side"), F.col(value).alias("__v"))
    whole = lefts.unionByName(rights, allowMissingColumns=True)
    formed, placed, _ = sort.piecewise(whole, [*by, on, "__side"], pieces, runs)
    mark = F.when(F.col("__side") == 0, F.struct(*by, "__v"))
    order = W.partitionBy("piece_id").orderBy(*formed.key.full_order())
    seen = placed.withColumn("__last", F.last(mark, ignorenulls=True).over(order.rowsBetween(W.unboundedPreceding, 0)))
    ends = placed.where("__side = 0").groupBy("piece_id").agg(F.max_by(F.struct(*by, "__v"), F.struct(*[F.struct(F.col(c).isNotNull(), F.col(c)) for c in [*by, on]], "run_id", "pos")).alias("__end"))
    every = placed.select("piece_id").distinct().join(ends, "piece_id", "left")
    before = every.withColumn("__carry", F.last("__end", ignorenulls=True).over(W.partitionBy(F.lit(0)).orderBy("piece_id").rowsBetween(W.unboundedPreceding, -1))).select("piece_id", "__carry")
    best = F.coalesce("__last", "__carry")
    same = _all(F.col(c) == best[c] for c in by)
    return seen.join(F.broadcast(before), "piece_id").where("__side = 1").select(*left.columns, F.when(same, best["__v"]).alias(name))


def range_join(points: DataFrame, bands: DataFrame, point: str, low: str, high: str, pieces: int | None = None, runs: int | None = None) -> DataFrame:
    """Points with low <= point < high: bands are copied to the pieces of the points they overlap, then an equi-join on the piece."""
    _, placed, _ = sort.piecewise(points, point, pieces, runs)
    placed = placed.where(F.col(point).isNotNull())
    ranges = placed.groupBy("piece_id").agg(F.min(point).alias("__lo"), F.max(point).alias("__hi"))
    spread = bands.join(F.broadcast(ranges), (F.col(low) <= F.col("__hi")) & (F.col(high) > F.col("__lo"))).drop("__lo", "__hi")  # one row a piece is broadcast
    hit = (F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))
    return placed.join(spread, "piece_id").where(hit).drop("run_id", "pos", "piece_id")
