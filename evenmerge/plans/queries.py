"""The methods, baselines, measures and operators as queries over the given tables, with equivalent SQL."""

from __future__ import annotations

import math
from collections.abc import Callable
from datetime import datetime
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import costmodel, cuts, functions, measures, merge, percentile, sort, streaming
from evenmerge import runs as run_sets
from evenmerge.baselines import splitters, trees
from evenmerge.cuts import bracket, general, padded, paged, pairwise
from evenmerge.keys import SortKey
from evenmerge.operators import grouped, joins, ordered
from evenmerge.probe import AverageSizeProbe, BlockProbe, FenceIndexProbe, MemoryProbe, RowIndexProbe, TableProbe
from evenmerge.runs import RunSet
from evenmerge.sources import table
from evenmerge.storage import new_path

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

#: name -> (table, key column, run expression (same in Spark and SQL), pieces, columns kept (all if None))
RUN_SETS = {
    "lineitem_price": ("lineitem", "l_extendedprice", "l_orderkey % 8", 8),
    "lineitem_shipdate": ("lineitem", "l_shipdate", "l_orderkey % 8", 8),
    "lineitem_quantity": ("lineitem", "l_quantity", "l_orderkey % 8", 8),
    "lineitem_discount": ("lineitem", "l_discount", "l_orderkey % 8", 8),
    "lineitem_returnflag": ("lineitem", "l_returnflag", "l_orderkey % 8", 8),
    "lineitem_line": ("lineitem", "l_extendedprice", "l_linenumber", 7),
    "orders_price": ("orders", "o_totalprice", "year(o_orderdate) - 1995", 7),
    "orders_date": ("orders", "o_orderdate", "year(o_orderdate) - 1995", 7),
    "events_value": ("events", "value", "user_id % 8", 8),
    "events_day": ("events", "ts", "day(ts) % 8", 8),
    "documents_chars": ("documents", "n_chars", "doc_id % 8", 8),
    "documents_lang": ("documents", "n_chars", "CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END", 4),
}


def run_set(spark: SparkSession, sf_dir: str, name: str) -> RunSet:
    source, key, run, _ = RUN_SETS[name]
    df = table(spark, sf_dir, source)
    df = df.drop("text") if source == "documents" else df
    return run_sets.kept(run_sets.form(df, SortKey.of(key), run_by=F.expr(run)))


def _sql_runs(name: str) -> str:
    """CTEs r (run_id, k, pos) and g (with the global rank rk)."""
    source, key, run, _ = RUN_SETS[name]
    k = f"({key} + 0.0)" if key in ("l_discount", "l_extendedprice", "l_quantity", "o_totalprice", "value") else key
    return f"""base AS (SELECT ({run})::INT AS run_id, {k} AS k FROM {source}),
        r AS (SELECT run_id, k, row_number() OVER (PARTITION BY run_id ORDER BY k NULLS FIRST) AS pos FROM base),
        g AS (SELECT run_id, k, pos, row_number() OVER (ORDER BY k NULLS FIRST, run_id, pos) AS rk FROM r),
        total AS (SELECT count(*) AS n FROM r), runs AS (SELECT DISTINCT run_id FROM r)"""


def _sql_targets(pieces: int) -> str:
    return f"targets AS (SELECT j::INT AS target_id, (j * n) // {pieces} AS num, n AS den FROM total, range(1, {pieces + 1}) AS x(j))"


def _sql_cuts(name: str) -> str:
    pieces = RUN_SETS[name][3]
    return f"""WITH {_sql_runs(name)}, {_sql_targets(pieces)}
        SELECT target_id, num::BIGINT AS num, den::BIGINT AS den, runs.run_id,
               (SELECT count(*) FROM g WHERE g.run_id = runs.run_id AND rk <= num)::BIGINT AS cut_pos
        FROM targets, runs"""


def _sql_splitter_cuts(name: str, chosen: str) -> str:
    """Cut table of splitter keys given by CTE text defining s(target_id, splitter)."""
    pieces = RUN_SETS[name][3]
    return f"""WITH {_sql_runs(name)}, {_sql_targets(pieces)}, {chosen},
        cut AS (SELECT s.target_id, r.run_id, count(*) FILTER (WHERE k <= splitter) AS c FROM r, s GROUP BY ALL
                UNION ALL SELECT {pieces}, run_id, count(*) FROM r GROUP BY run_id)
        SELECT cut.target_id::INT AS target_id, num::BIGINT AS num, den::BIGINT AS den, run_id, c::BIGINT AS cut_pos
        FROM cut JOIN targets ON cut.target_id = targets.target_id"""


def _sql_first(name: str) -> str:
    pieces = RUN_SETS[name][3]
    return _sql_splitter_cuts(name, f"""f AS (SELECT min(run_id) AS run_id FROM r), fn AS (SELECT count(*) AS n1 FROM r WHERE run_id = (SELECT run_id FROM f)),
        s AS (SELECT j AS target_id, k AS splitter FROM r, fn, range(1, {pieces}) AS x(j) WHERE run_id = (SELECT run_id FROM f) AND pos = (j * n1 + {pieces} - 1) // {pieces})""")


def _sql_sampled(name: str, chosen: str = "pos % 64 = 0", more: str = "") -> str:
    """``chosen``: which rows are the sample; ``more``: what follows, an order and a limit."""
    pieces = RUN_SETS[name][3]
    return _sql_splitter_cuts(name, f"""taken AS (SELECT * FROM r WHERE {chosen} {more}), q AS (SELECT k, row_number() OVER (ORDER BY k NULLS FIRST, run_id, pos) AS n, count(*) OVER () AS every FROM taken),
        s AS (SELECT j AS target_id, k AS splitter FROM q, range(1, {pieces}) AS x(j) WHERE n = greatest(1, (j * every) // {pieces}))""")


#: A row's luck in samples: the first 32 bits of a hash of seed, run and position.
_SQL_LUCK = "(('0x' || substr(md5('1,' || run_id || ',' || pos), 1, 8))::BIGINT / 4294967296.0)"


def register(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


# exact cuts, all methods, and approximate ones
def _register_cuts() -> None:
    for name in RUN_SETS:
        pieces = RUN_SETS[name][3]
        register(f"cuts_bracket_{name}", _sql_cuts(name))(lambda s, d, n=name, p=pieces: cuts.equal_pieces(run_set(s, d, n), p, "bracket"))
        register(f"cuts_first_run_{name}", _sql_first(name))(lambda s, d, n=name, p=pieces: splitters.first_run(run_set(s, d, n), p))
        register(f"cuts_sampled_{name}", _sql_sampled(name))(lambda s, d, n=name, p=pieces: splitters.sampled(run_set(s, d, n), p))
    for name in ("lineitem_price", "lineitem_returnflag", "lineitem_discount", "orders_date", "orders_price", "events_day", "documents_lang"):
        pieces = RUN_SETS[name][3]
        register(f"cuts_general_{name}", _sql_cuts(name))(lambda s, d, n=name, p=pieces: cuts.equal_pieces(run_set(s, d, n), p, "general"))
    for name in ("lineitem_price", "lineitem_returnflag", "orders_date", "events_day"):
        # levels and brackets at their smallest, so that the recursion is two levels deep and more
        register(f"cuts_bracket_deep_{name}", _sql_cuts(name))(lambda s, d, n=name, p=RUN_SETS[name][3]: bracket.cuts(r := run_set(s, d, n), cuts.piece_ranks(r.total, p), every=8, small=100))
    register("cuts_rank_orders_price", _sql_cuts("orders_price"))(lambda s, d: cuts.equal_pieces(run_set(s, d, "orders_price"), 7, "rank"))
    for name in ("lineitem_returnflag", "orders_date"):
        pieces = RUN_SETS[name][3]
        # two approximate methods against the exact one
        for kind, fn, sql in (("first_run", splitters.first_run, _sql_first(name)), ("sampled", splitters.sampled, _sql_sampled(name))):
            register(f"rank_error_{kind}_{name}", f"SELECT target_id, abs(sum(cut_pos) - num)::BIGINT AS error FROM ({sql}) GROUP BY target_id, num")(
                lambda s, d, n=name, p=pieces, f=fn: measures.rank_error(f(r := run_set(s, d, n), p), cuts.equal_pieces(r, p))
            )


_register_cuts()


def _sql_sizes(sql: str) -> str:
    return f"SELECT target_id AS piece, (head - coalesce(lag(head) OVER (ORDER BY target_id), 0))::BIGINT AS rows FROM (SELECT target_id, sum(cut_pos) AS head FROM ({sql}) GROUP BY target_id)"


for _name in ("lineitem_price", "lineitem_returnflag", "orders_date"):
    register(f"cuts_bernoulli_{_name}", _sql_sampled(_name, f"{_SQL_LUCK} < 0.05"))(lambda s, d, n=_name: splitters.sampled(run_set(s, d, n), RUN_SETS[n][3], mode="bernoulli", fraction=0.05))
    register(f"cuts_reservoir_{_name}", _sql_sampled(_name, more=f"ORDER BY {_SQL_LUCK}, run_id, pos LIMIT 500", chosen="true"))(lambda s, d, n=_name: splitters.sampled(run_set(s, d, n), RUN_SETS[n][3], mode="reservoir", size=500))


METHODS = (("exact", lambda r, p: cuts.equal_pieces(r, p), _sql_cuts), ("first_run", splitters.first_run, _sql_first), ("sampled", splitters.sampled, _sql_sampled))
IMBALANCE_ORACLE = " UNION ALL ".join(
    f"SELECT '{name}' AS run_set, '{method}' AS method, round(max(rows) / avg(rows), 6) AS imbalance FROM ({_sql_sizes(sql(name))})" for name in RUN_SETS for method, _, sql in METHODS
)


@register("imbalance_table", IMBALANCE_ORACLE)
def imbalance_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest over mean piece of exact, first-run and sampled cuts, all run sets."""
    out = None
    for name in RUN_SETS:
        held = run_set(spark, sf_dir, name)
        for method, fn, _ in METHODS:
            row = measures.balance(measures.piece_sizes(fn(held, RUN_SETS[name][3]))).select(F.lit(name).alias("run_set"), F.lit(method).alias("method"), F.round("imbalance", 6).alias("imbalance"))
            out = row if out is None else out.unionByName(row)
    return out


@register("piece_sizes_lineitem_returnflag", _sql_sizes(_sql_cuts("lineitem_returnflag")))
def piece_sizes_flag(spark, sf_dir):
    return measures.piece_sizes(cuts.equal_pieces(run_set(spark, sf_dir, "lineitem_returnflag"), 8))


@register("speedup_bound_orders_date", f"SELECT sum(rows)::BIGINT AS rows, max(rows)::BIGINT AS largest, round(sum(rows) / max(rows), 6) AS speedup, round(sum(rows) / max(rows) / count(*), 6) AS efficiency FROM ({_sql_sizes(_sql_first('orders_date'))})")
def speedup_bound(spark, sf_dir):
    """Speed-up that first-run splitting allows where runs differ."""
    found = measures.speedup_bound(measures.piece_sizes(splitters.first_run(run_set(spark, sf_dir, "orders_date"), 7)))
    return found.select("rows", "largest", F.round("speedup", 6).alias("speedup"), F.round("efficiency", 6).alias("efficiency"))


def _with_pieces(sql: str, p: int) -> str:
    """A cut table's SQL for p pieces instead of eight."""
    for of, to in (("(j * n) // 8", f"(j * n) // {p}"), ("range(1, 9)", f"range(1, {p + 1})"), ("range(1, 8)", f"range(1, {p})"), ("j * n1 + 8 - 1) // 8", f"j * n1 + {p} - 1) // {p}"), ("UNION ALL SELECT 8,", f"UNION ALL SELECT {p},")):
        sql = sql.replace(of, to)
    return sql


def _speedups(name: str, workers: tuple[int, ...]) -> None:
    sql = " UNION ALL ".join(f"SELECT {p} AS processors, '{m}' AS method, round(sum(rows) / max(rows), 6) AS speedup FROM ({_sql_sizes(_with_pieces(of(name), p))})" for p in workers for m, of in (("exact", _sql_cuts), ("first_run", _sql_first)))

    def query(spark, sf_dir):
        """Balance-bound speed-up against the number of workers, exact and first-run cuts."""
        held, out = run_set(spark, sf_dir, name), None
        for p in workers:
            for method, fn in (("exact", cuts.equal_pieces), ("first_run", splitters.first_run)):
                row = measures.speedup_bound(measures.piece_sizes(fn(held, p))).select(F.lit(p).alias("processors"), F.lit(method).alias("method"), F.round("speedup", 6).alias("speedup"))
                out = row if out is None else out.unionByName(row)
        return out

    register("speedup_by_processors" if name == "lineitem_quantity" else f"speedup_by_processors_{name}", sql)(query)


for _name in ("lineitem_quantity", "lineitem_price", "lineitem_returnflag"):
    _speedups(_name, (1, 2, 4, 8, 10, 16, 32))


# the sweep over runs, targets and pieces
SWEPT_RUNS, SWEPT_PIECES = (1, 2, 3, 5, 8, 16), (1, 2, 4, 7, 8, 16)
SWEPT_FRACTIONS = (Fraction(0), *(Fraction(n, 100) for n in (1, 10, 25)), Fraction(1, 3), *(Fraction(n, 100) for n in (50, 75, 99)), Fraction(1))


def _sql_orders(m: int, key: str) -> str:
    return f"""r AS (SELECT (o_orderkey % {m})::INT AS run_id, {key} AS k, row_number() OVER (PARTITION BY o_orderkey % {m} ORDER BY {key}) AS pos FROM orders),
        g AS (SELECT run_id, row_number() OVER (ORDER BY k, run_id, pos) AS rk FROM r), total AS (SELECT count(*) AS n FROM r)"""


def _sweep_runs(key: str) -> None:
    listed = ", ".join(f"({i}, {f.numerator}, {f.denominator})" for i, f in enumerate(SWEPT_FRACTIONS, 1))
    sql = " UNION ALL ".join(f"""SELECT * FROM (WITH {_sql_orders(m, key)}, f(target_id, a, b) AS (VALUES {listed}), t AS (SELECT target_id, (2 * a * n + b) // (2 * b) AS num FROM f, total)
        SELECT {m} AS runs, target_id, num::BIGINT AS rank, u::INT AS run_id, (SELECT count(*) FROM g WHERE run_id = u AND rk <= num)::BIGINT AS cut_pos FROM t, range(0, {m}) AS x(u))""" for m in SWEPT_RUNS)

    def query(spark, sf_dir):
        """Cut vectors of the general method for every number of runs and every fraction."""
        out = None
        for m in SWEPT_RUNS:
            held = run_sets.kept(run_sets.form(table(spark, sf_dir, "orders").select("o_orderkey", key), SortKey.of(key), run_by=F.expr(f"o_orderkey % {m}")))
            found = cuts.at_ranks(held, [general.rank_of(f, held.total) for f in SWEPT_FRACTIONS], "general")
            part = found.select(F.lit(m).alias("runs"), "target_id", F.col("num").alias("rank"), "run_id", "cut_pos")
            out = part if out is None else out.unionByName(part)
        return out

    register(f"sweep_runs_{key}", sql)(query)


for _key in ("o_totalprice", "o_orderstatus"):
    _sweep_runs(_key)


@register("sweep_pieces", " UNION ALL ".join(
    f"SELECT {m} AS runs, {p} AS pieces, (n // {p})::BIGINT AS least, ((n + {p} - 1) // {p})::BIGINT AS most FROM (SELECT count(*) AS n FROM orders)" for m in SWEPT_RUNS for p in SWEPT_PIECES))
def sweep_pieces(spark, sf_dir):
    """Smallest and largest piece for every number of runs and pieces, on a key of three values."""
    out = None
    for m in SWEPT_RUNS:
        held = run_sets.kept(run_sets.form(table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus"), SortKey.of("o_orderstatus"), run_by=F.expr(f"o_orderkey % {m}")))
        for p in SWEPT_PIECES:
            sizes = measures.piece_sizes(cuts.equal_pieces(held, p))
            row = sizes.agg(F.min("rows").alias("least"), F.max("rows").alias("most")).select(F.lit(m).alias("runs"), F.lit(p).alias("pieces"), "least", "most")
            out = row if out is None else out.unionByName(row)
    return out


@register("run_sizes_of_three_values", "SELECT 8::BIGINT AS runs, (count(*) // 8)::BIGINT AS least, ((count(*) + 7) // 8)::BIGINT AS most FROM lineitem")
def run_sizes(spark, sf_dir):
    """Runs of rows that hold nothing but a key of three values are equal all the same."""
    formed = run_sets.form(table(spark, sf_dir, "lineitem").select("l_returnflag"), SortKey.of("l_returnflag"), num_runs=8)
    sizes = formed.df.groupBy("run_id").agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg(F.count(F.lit(1)).alias("runs"), F.min("n").alias("least"), F.max("n").alias("most"))


@register("loose_ties_returnflag", "SELECT j::INT AS target_id, 0::BIGINT AS error, 0 AS violations FROM range(1, 9) AS x(j)")
def loose_ties(spark, sf_dir):
    """Cuts that compare bare keys: any valid ones, so what is checked is their size and order."""
    held = run_set(spark, sf_dir, "lineitem_returnflag")
    ranks = cuts.piece_ranks(held.total, 8)
    found = general.find_cuts(held.sizes, ranks, BlockProbe(held), ties="loose")
    made = cuts.to_df(spark, [(t, r, held.total, x.cut) for t, (r, x) in enumerate(zip(ranks, found, strict=True), 1)])
    return measures.size_error(made).join(measures.magnitude_violations(held, made), "target_id")


@register("size_error_lineitem_discount", "SELECT j::INT AS target_id, 0::BIGINT AS error FROM range(1, 9) AS x(j)")
def size_error(spark, sf_dir):
    return measures.size_error(cuts.equal_pieces(run_set(spark, sf_dir, "lineitem_discount"), 8))


@register("magnitude_violations_lineitem_discount", "SELECT j::INT AS target_id, 0 AS violations FROM range(1, 9) AS x(j)")
def magnitude(spark, sf_dir):
    held = run_set(spark, sf_dir, "lineitem_discount")
    return measures.magnitude_violations(held, cuts.equal_pieces(held, 8))


# equal runs with pads: all events, runs filled up to a power of two
@register("cuts_padded_events", """WITH r AS (SELECT (event_id % 8)::INT AS run_id, value AS k, row_number() OVER (PARTITION BY event_id % 8 ORDER BY value NULLS FIRST) AS pos FROM events),
    len AS (SELECT (2 ** (floor(log2(max(pos))) + 1))::BIGINT AS l, count(*) AS n FROM r),
    g AS (SELECT run_id, row_number() OVER (ORDER BY k NULLS FIRST, run_id, pos) AS rk FROM r)
    SELECT i::INT AS target_id, i::BIGINT AS num, 8::BIGINT AS den, u::INT AS run_id, (SELECT count(*) FROM g WHERE run_id = u AND rk <= least(greatest(i * (l + 1) - 8, 0), n))::BIGINT AS cut_pos
    FROM len, range(1, 9) AS x(i), range(0, 8) AS y(u)""")
def cuts_padded(spark, sf_dir):
    held = run_sets.kept(run_sets.form(table(spark, sf_dir, "events"), SortKey.of("value"), run_by=F.expr("event_id % 8")))
    return cuts.equal_pieces(held, 8, "padded")


_PAIR = """r AS (SELECT (o_orderkey % 2)::INT AS run_id, o_totalprice AS k, row_number() OVER (PARTITION BY o_orderkey % 2 ORDER BY o_totalprice) AS pos FROM orders),
    g AS (SELECT run_id, row_number() OVER (ORDER BY k, run_id, pos) AS rk FROM r), total AS (SELECT count(*) AS n FROM r)"""


@register("cuts_pairwise_orders", f"""WITH {_PAIR} SELECT j::INT AS target_id, ((j * n) // 5)::BIGINT AS num, n::BIGINT AS den, u::INT AS run_id, (SELECT count(*) FROM g WHERE run_id = u AND rk <= (j * n) // 5)::BIGINT AS cut_pos
    FROM total, range(1, 6) AS x(j), range(0, 2) AS y(u)""")
def cuts_pairwise(spark, sf_dir):
    held = run_sets.kept(run_sets.form(table(spark, sf_dir, "orders"), SortKey.of("o_totalprice"), run_by=F.expr("o_orderkey % 2")))
    found = pairwise.split(held.sizes, 5, TableProbe(held))
    return cuts.to_df(spark, [(j, j * held.total // 5, held.total, x.cut) for j, x in enumerate(found, 1)])


@register("cuts_halve_orders", f"""WITH {_PAIR} SELECT u::INT AS run_id, (SELECT count(*) FROM g WHERE run_id = u AND rk <= n // 2)::BIGINT AS cut_pos FROM total, range(0, 2) AS y(u)""")
def cuts_halve(spark, sf_dir):
    held = run_sets.kept(run_sets.form(table(spark, sf_dir, "orders"), SortKey.of("o_totalprice"), run_by=F.expr("o_orderkey % 2")))
    found = pairwise.halve(held.sizes, BlockProbe(held))
    return spark.createDataFrame(sorted(found.cut.items()), "run_id int, cut_pos bigint")


# every way to look a row up gives the same cuts
def _probe_cuts(spark, sf_dir, name: str, make) -> DataFrame:
    held = run_set(spark, sf_dir, name)
    return cuts.equal_pieces(held, RUN_SETS[name][3], "general", make(held))


def _stored(held: RunSet) -> RunSet:
    return run_sets.store(held, new_path(held.spark, "runs"))


def _sized(held: RunSet) -> RunSet:
    return RunSet(held.df.withColumn("__em_bytes", F.length("o_orderpriority") * 10 + F.length("o_orderstatus")), held.key, held.sizes)


for _kind, _make in {
    "table": TableProbe, "block": lambda h: BlockProbe(h, budget=2_000), "fence": lambda h: FenceIndexProbe(h, 16, budget=500), "stored": lambda h: BlockProbe(_stored(h), budget=200),
    "row_index": lambda h: RowIndexProbe(_stored(h), budget=200), "average_size": lambda h: AverageSizeProbe(_sized(h), "__em_bytes"), "memory": MemoryProbe.of,
}.items():
    register(f"probe_{_kind}_orders_price", _sql_cuts("orders_price"))(lambda s, d, f=_make: _probe_cuts(s, d, "orders_price", f))


@register("split_orders_tenth", """WITH g AS (SELECT row_number() OVER (ORDER BY o_totalprice) AS rk, count(*) OVER () AS n, o_totalprice AS k FROM orders)
    SELECT CASE WHEN rk <= (2 * n + 10) // 20 THEN 'head' ELSE 'tail' END AS part, count(*)::BIGINT AS rows, min(k) AS least, max(k) AS largest FROM g GROUP BY 1""")
def split_tenth(spark, sf_dir):
    head, tail = cuts.split(run_set(spark, sf_dir, "orders_price"), Fraction(1, 10))
    told = lambda df, name: df.agg(F.lit(name).alias("part"), F.count(F.lit(1)).alias("rows"), F.min("o_totalprice").alias("least"), F.max("o_totalprice").alias("largest"))
    return told(head, "head").unionByName(told(tail, "tail"))


# percentiles
def _sql_percentiles(name: str) -> str:
    key = RUN_SETS[name][1]
    return f"""WITH {_sql_runs(name)}, f(num, den) AS (VALUES (1, 100), (1, 10), (1, 4), (1, 3), (1, 2), (3, 4), (99, 100))
        SELECT f.num::BIGINT AS num, f.den::BIGINT AS den, rk::BIGINT AS rank, k AS {key} FROM f, total, g WHERE rk = greatest(1, (f.num * n + f.den - 1) // f.den)"""


FRACTIONS = [Fraction(1, 100), Fraction(1, 10), Fraction(1, 4), Fraction(1, 3), Fraction(1, 2), Fraction(3, 4), Fraction(99, 100)]
for _name in ("lineitem_price", "lineitem_quantity", "lineitem_shipdate", "events_value", "documents_lang"):
    register(f"percentiles_exact_{_name}", _sql_percentiles(_name))(lambda s, d, n=_name: percentile.exact(run_set(s, d, n), FRACTIONS))


for _name in ("lineitem_quantity", "events_value"):
    register(f"percentiles_general_{_name}", _sql_percentiles(_name))(lambda s, d, n=_name: percentile.exact(run_set(s, d, n), FRACTIONS, "general"))
    register(f"percentiles_bracket_{_name}", _sql_percentiles(_name))(lambda s, d, n=_name: percentile.exact(run_set(s, d, n), FRACTIONS, "bracket"))


@register("percentile_comparators", """WITH f(num, den) AS (VALUES (1, 10), (1, 4), (1, 2), (3, 4), (99, 100)), g AS (SELECT o_totalprice AS k, row_number() OVER (ORDER BY o_totalprice) AS rk, count(*) OVER () AS n FROM orders)
    SELECT f.num::BIGINT AS num, f.den::BIGINT AS den, k AS exact, k AS disc, true AS approx_near FROM f, g WHERE rk = greatest(1, (f.num * n + f.den - 1) // f.den)""")
def percentile_comparators(spark, sf_dir):
    """Exact percentiles by cuts, by Spark's percentile_disc, and whether approx_percentile comes within a hundredth of the ranks."""
    held = run_set(spark, sf_dir, "orders_price")
    fractions = [Fraction(1, 10), Fraction(1, 4), Fraction(1, 2), Fraction(3, 4), Fraction(99, 100)]
    price, shares = F.col("o_totalprice"), [float(f) for f in fractions]
    # all fractions in one pass each
    disc = [F.expr(f"percentile_disc({f}) WITHIN GROUP (ORDER BY o_totalprice)").alias(f"disc{i}") for i, f in enumerate(shares)]
    told = held.df.agg(*disc, F.approx_percentile("o_totalprice", shares, 10_000).alias("approx")).first()
    upto = held.df.agg(*[F.sum((price <= F.lit(told["approx"][i])).cast("int")).alias(f"n{i}") for i in range(len(shares))]).first()
    near = [(f.numerator, f.denominator, told[f"disc{i}"], abs(upto[i] / held.total - float(f)) <= 0.01) for i, f in enumerate(fractions)]
    compared = spark.createDataFrame(near, "num bigint, den bigint, disc double, approx_near boolean")
    return percentile.exact(held, fractions).select("num", "den", price.alias("exact")).join(compared, ["num", "den"])


# whole sorts: every method gives the same global order
def _ranked(held: RunSet, merged: DataFrame) -> DataFrame:
    """Global rank and key of rows that lie sorted in pieces."""
    rows = merge.global_rank(merged, held.key.full_order())
    return rows.select("rank", *held.key.names)


def _sql_sorted(name: str) -> str:
    key = RUN_SETS[name][1]
    return f"WITH {_sql_runs(name)} SELECT rk::BIGINT AS rank, k AS {key} FROM g"


for _name in ("lineitem_price", "lineitem_returnflag", "events_value", "documents_chars", "orders_date"):
    register(f"sorted_{_name}", _sql_sorted(_name))(lambda s, d, n=_name: _ranked(h := run_set(s, d, n), merge.merge_pieces(h, cuts.equal_pieces(h, 8), 8)))
register("sorted_general_lineitem_price", _sql_sorted("lineitem_price"))(lambda s, d: _ranked(h := run_set(s, d, "lineitem_price"), merge.merge_pieces(h, cuts.equal_pieces(h, 8, "general"), 8)))
register("sorted_bracket_lineitem_returnflag", _sql_sorted("lineitem_returnflag"))(lambda s, d: _ranked(h := run_set(s, d, "lineitem_returnflag"), merge.merge_pieces(h, cuts.equal_pieces(h, 8, "bracket"), 8)))
register("sorted_stored_orders_price", "SELECT row_number() OVER (ORDER BY o_totalprice)::BIGINT AS rank, o_totalprice FROM orders")(
    lambda s, d: merge.global_rank(sort.parallel_sort(table(s, d, "orders").select("o_totalprice"), "o_totalprice", 5, 6, store=new_path(s, "runs")), [F.col("o_totalprice").asc(), F.col("run_id"), F.col("pos")]).select("rank", "o_totalprice"))
register("sorted_native_orders_price", "SELECT o_totalprice FROM orders")(lambda s, d: table(s, d, "orders").select("o_totalprice").orderBy("o_totalprice"))
register("sorted_kway_orders_price", _sql_sorted("orders_price"))(lambda s, d: _ranked(h := run_set(s, d, "orders_price"), merge.merge_pieces(h, cuts.equal_pieces(h, 4), 4, "kway")))
for _name, _sorted in {
    "sequential": lambda r: trees.sequential(r)[0], "binary_merge": lambda r: trees.binary_merge(r)[0], "kway_tree": lambda r: trees.kway_tree(r, 3, 2)[0],
    "pipelined_kway_tree": lambda r: trees.kway_tree(r, 3, 2, pipelined=True)[0], "block_bitonic": lambda r: trees.block_bitonic(r)[0], "pairwise_chain": lambda r: trees.pairwise_chain(r, 4)[0],
    "first_run": lambda r: merge.merge_pieces(r, splitters.first_run(r, 7), 7), "sampled": lambda r: merge.merge_pieces(r, splitters.sampled(r, 7), 7),
}.items():
    register(f"sorted_{_name}_orders_price", _sql_sorted("orders_price"))(lambda s, d, f=_sorted: _ranked(h := run_set(s, d, "orders_price"), f(h)))


@register("sorted_key_ranges_orders_price", "SELECT row_number() OVER (ORDER BY o_totalprice)::BIGINT AS rank, o_totalprice FROM orders")
def sorted_key_ranges(spark, sf_dir):
    ranged = splitters.key_ranges(table(spark, sf_dir, "orders"), "o_totalprice", 8)
    return merge.global_rank(ranged, [F.col("o_totalprice").asc()]).select("rank", "o_totalprice")


# pages
def _sql_pages(source: str, key: str, ident: str, text: str, page: int = 4096) -> str:
    """Rows and bytes of four pieces of equal pages: page by page in SQL."""
    return f"""WITH r AS (SELECT ({ident} % 4)::INT AS run_id, {key} AS k, coalesce(strlen({text}), 0) AS b, row_number() OVER w AS pos, sum(coalesce(strlen({text}), 0)) OVER w AS upto FROM {source} WINDOW w AS (PARTITION BY {ident} % 4 ORDER BY {key}, {ident} ROWS UNBOUNDED PRECEDING)),
        last AS (SELECT run_id, max(pos) AS rows, max(upto) AS bytes FROM r GROUP BY run_id),
        p AS (SELECT run_id, k, pos, unnest(range(((upto - b) // {page})::BIGINT + 1, (upto // {page} + CASE WHEN pos = rows AND bytes % {page} <> 0 THEN 1 ELSE 0 END)::BIGINT + 1)) AS page FROM r JOIN last USING (run_id)),
        g AS (SELECT *, row_number() OVER (ORDER BY k, run_id, page) AS rk, count(*) OVER () AS n FROM p),
        ceiling AS (SELECT k, run_id, pos FROM g, range(1, 5) AS x(j) WHERE rk = j * n // 4),
        placed AS (SELECT r.*, (SELECT count(*) FROM ceiling c WHERE (c.k, c.run_id, c.pos) < (r.k, r.run_id, r.pos)) AS piece FROM r)
        SELECT piece::INT AS piece_id, count(*)::BIGINT AS rows, sum(b)::BIGINT AS bytes, min(k) AS least, max(k) AS largest FROM placed GROUP BY 1"""


def _paged(spark, sf_dir, source: str, key: str, ident: str, text: str) -> DataFrame:
    """Rows and bytes of pieces with equal pages of 4 KiB."""
    rows = table(spark, sf_dir, source).select(ident, key, F.octet_length(text).cast("bigint").alias("bytes"))
    held = run_sets.kept(run_sets.form(rows, SortKey.of(key), run_by=F.expr(f"{ident} % 4")))
    placed = merge.assign_piece(held, paged.equal_page_pieces(held, 4, 4096, "bytes"))
    return placed.groupBy("piece_id").agg(F.count(F.lit(1)).alias("rows"), F.sum("bytes").cast("bigint").alias("bytes"), F.min(key).alias("least"), F.max(key).alias("largest"))


register("pages_documents", _sql_pages("documents", "n_chars", "doc_id", "text"))(lambda s, d: _paged(s, d, "documents", "n_chars", "doc_id", "text"))
register("pages_pages", _sql_pages("pages", "url", "page_id", "html"))(lambda s, d: _paged(s, d, "pages", "url", "page_id", "html"))


# cost model with measured rows and imbalance, costs of merging, and the worked example
@register("cost_model", f"""WITH s AS (SELECT sum(rows) AS n, max(rows) / avg(rows) AS x FROM ({_sql_sizes(_sql_first('lineitem_returnflag'))})), longest AS (SELECT max(c) AS l FROM (SELECT count(*) AS c FROM lineitem GROUP BY l_orderkey % 8))
    SELECT method, round(comparisons, 3) AS comparisons, round(ios, 3) AS ios, passes FROM (
        SELECT 'exact_cut_search' AS method, 24 * log2(l) AS comparisons, 8 * log2(l) AS ios, 0::DOUBLE AS passes FROM longest
        UNION ALL SELECT 'exact_cuts_merge', n * 3 / 8, n / 8, 1 FROM s UNION ALL SELECT 'pairwise_chain', n * 3 / 8, n * 3 / 8, 3 FROM s
        UNION ALL SELECT 'approximate_splitters_merge', n * 3 / 8 * x, n / 8 * x, 1 FROM s UNION ALL SELECT 'sequential_merge', n * 3, n, 1 FROM s
        UNION ALL SELECT 'binary_merge_tree', n / 4 + n / 2 + n, n / 4 + n / 2 + n, 3 FROM s UNION ALL SELECT 'kway_tree', n * 3, n, 1 FROM s
        UNION ALL SELECT 'pipelined_kway_tree', n * 3, n, 1 FROM s UNION ALL SELECT 'block_bitonic', n / 8 * 6, n / 8 * 6, 6 FROM s
        UNION ALL SELECT 'key_range_buckets', n / 8 * x * log2(n / 8 * x), n / 8 * x, 1 FROM s)""")
def cost_model(spark, sf_dir):
    """All methods' costs for lineitem in eight runs and pieces; the imbalance of splitters is that measured on l_returnflag."""
    held = run_set(spark, sf_dir, "lineitem_returnflag")
    told = measures.balance(measures.piece_sizes(splitters.first_run(held, 8))).first()
    found = costmodel.table(spark, held.total, 8, 8, longest=max(held.sizes.values()), imbalance=told["imbalance"], largest_bucket=told["largest"])
    return found.select("method", F.round("comparisons", 3).alias("comparisons"), F.round("ios", 3).alias("ios"), "passes")


def _sql_busiest(name: str) -> str:
    """Rows of the busiest worker of each merge, by the sizes of the runs."""
    return f"""WITH n AS (SELECT run_id, count(*) AS c, row_number() OVER (ORDER BY run_id) - 1 AS i FROM (SELECT ({RUN_SETS[name][2]})::INT AS run_id FROM {RUN_SETS[name][0]}) GROUP BY run_id),
        a AS (SELECT sum(c) AS n, max(c) AS l, count(*) AS m FROM n), two AS (SELECT max(c) AS l FROM (SELECT sum(c) AS c FROM n GROUP BY i // 2)), four AS (SELECT max(c) AS l FROM (SELECT sum(c) AS c FROM n GROUP BY i // 4))
        SELECT method, passes::BIGINT AS passes, (2 * rows)::BIGINT AS rows FROM (SELECT 'exact_cuts' AS method, 1 AS passes, (n + 7) // 8 AS rows FROM a UNION ALL SELECT 'sequential', 1, n FROM a
            UNION ALL SELECT 'binary_merge', 3, two.l + four.l + n FROM a, two, four UNION ALL SELECT 'block_bitonic', 6, 6 * l FROM a)"""


@register("merge_io", _sql_busiest("orders_price"))
def merge_io(spark, sf_dir):
    """Rows that the busiest worker reads and writes over all passes: one pass over its piece with exact cuts, more and more rows in trees."""
    held = run_set(spark, sf_dir, "orders_price")
    pieces = measures.piece_sizes(cuts.equal_pieces(held, 8)).agg(F.max("rows")).first()[0]
    told = {"exact_cuts": {"passes": 1, "largest": [pieces]}, "sequential": trees.sequential(held)[1], "binary_merge": trees.binary_merge(held)[1], "block_bitonic": trees.block_bitonic(held)[1]}
    return spark.createDataFrame([(m, w["passes"], w["rows"]) for m, r in told.items() for w in (measures.worker_io(r),)], "method string, passes bigint, rows bigint")


@register("merge_comparisons", """SELECT j::INT AS piece_id, (((j + 1) * n) // 4 - (j * n) // 4)::BIGINT AS rows, 7::BIGINT AS slices, true AS within FROM (SELECT count(*) AS n FROM orders), range(0, 4) AS x(j)""")
def merge_comparisons(spark, sf_dir):
    """Comparisons of each worker's k-way merge, counted; within: at most ceil(log2 slices) a row, and no fewer than rows less one slice's."""
    held = run_set(spark, sf_dir, "orders_price")
    told = merge.comparisons(held, cuts.equal_pieces(held, 4), 4)
    within = (F.col("comparisons") <= (F.col("rows") + F.col("slices")) * F.ceil(F.log2("slices"))) & (F.col("comparisons") >= F.col("rows"))
    return told.select("piece_id", "rows", "slices", within.alias("within"))


@register("worked_example_padded", """WITH r AS (SELECT (event_id % 4)::INT AS u, value AS k, row_number() OVER (PARTITION BY event_id % 4 ORDER BY value NULLS FIRST) AS p FROM events),
    len AS (SELECT (2 ** (floor(log2(max(p))) + 1))::BIGINT AS l FROM r), s AS (SELECT (l >> j)::BIGINT AS stride FROM len, range(0, 62) AS x(j) WHERE l >> j >= 1),
    e AS (SELECT places.u, places.p, k, CASE WHEN r.p IS NULL THEN 2 ELSE 1 END AS kind FROM (SELECT u::INT AS u, unnest(range(1, l + 1)) AS p FROM len, range(0, 4) AS y(u)) AS places LEFT JOIN r ON r.u = places.u AND r.p = places.p),
    g AS (SELECT stride, u, p, k, row_number() OVER (PARTITION BY stride ORDER BY kind, k NULLS FIRST, u, p) AS rk FROM e, s WHERE p % stride = 0),
    c AS (SELECT stride, u, count(*) FILTER (WHERE rk <= 2 * l // stride - 2) * stride AS cut FROM g, len GROUP BY stride, u),
    top AS (SELECT stride, u, p, k FROM g, len WHERE rk = 2 * l // stride - 2),
    up AS (SELECT s.stride, c.u, c.cut AS before, t.rk AS most FROM s JOIN c ON c.stride = 2 * s.stride LEFT JOIN top ON top.stride = 2 * s.stride LEFT JOIN g t ON t.stride = s.stride AND t.u = top.u AND t.p = top.p),
    over AS (SELECT up.stride, sum(before // up.stride + coalesce((rk <= most)::INT, 0)) - (2 * l // up.stride - 2) AS surplus FROM up CROSS JOIN len LEFT JOIN g ON g.stride = up.stride AND g.u = up.u AND g.p = before + up.stride GROUP BY up.stride, l)
    SELECT c.stride::INT AS stride, (max(cut) FILTER (WHERE c.u = 0))::INT AS cut1, (max(cut) FILTER (WHERE c.u = 1))::INT AS cut2, (max(cut) FILTER (WHERE c.u = 2))::INT AS cut3, (max(cut) FILTER (WHERE c.u = 3))::INT AS cut4,
        any_value(top.k) AS ceiling, coalesce(any_value(surplus), 0)::INT AS surplus FROM c LEFT JOIN top ON top.stride = c.stride LEFT JOIN over ON over.stride = c.stride GROUP BY c.stride""")
def worked_example(spark, sf_dir):
    """All events in four runs, cut in the middle level by level: cut positions, ceiling and what the correction had to settle."""
    held = run_sets.kept(run_sets.form(table(spark, sf_dir, "events").select("event_id", "value"), SortKey.of("value"), run_by=F.expr("event_id % 4")))
    found = padded.find_cut(held.sizes, 2, BlockProbe(held), trace=True, fill=True)
    value = lambda c: c[0][1][1] if c and len(c[0]) > 1 else None
    rows = [(x["stride"], *[x["cut"][r] for r in range(4)], value(x["ceiling"]), x.get("surplus", 0)) for x in found.trace]
    return spark.createDataFrame(rows, "stride int, cut1 int, cut2 int, cut3 int, cut4 int, ceiling double, surplus int")


@register("search_cost_lineitem_price", """WITH n AS (SELECT count(*) AS c FROM lineitem GROUP BY l_orderkey % 8), top AS (SELECT floor(log2(max(c)))::INT AS levels FROM n)
    SELECT j::INT AS target_id, levels, (SELECT count(*) FROM n, top t WHERE c >= 2 ** t.levels)::BIGINT AS basis_rows, true AS few_lookups, true AS few_comparisons FROM top, range(1, 8) AS x(j)""")
def search_cost(spark, sf_dir):
    """Levels and basis of the general method for eight pieces; look-ups at most 3 m + 1 a level, comparisons of order m log m."""
    held, spent = run_set(spark, sf_dir, "lineitem_price"), []
    cuts.at_ranks(held, cuts.piece_ranks(held.total, 8)[:-1], "general", counters=spent)
    m = len(held.sizes)
    rows = [(t, c.levels, c.basis_rows, all(n <= 3 * m + 1 for n in c.per_level) and c.lookups <= (3 * m + 1) * c.levels + m, c.comparisons <= 6 * m * math.ceil(math.log2(m)) * (c.levels + 1)) for t, c in enumerate(spent, 1)]
    return spark.createDataFrame(rows, "target_id int, levels int, basis_rows bigint, few_lookups boolean, few_comparisons boolean")


@register("nation_three_runs", """WITH r AS (SELECT n_name, (n_regionkey % 3)::INT AS run_id, row_number() OVER (PARTITION BY n_regionkey % 3 ORDER BY n_name) AS pos FROM nation),
    g AS (SELECT run_id, row_number() OVER (ORDER BY n_name, run_id, pos) AS rk FROM r), total AS (SELECT count(*) AS n FROM r)
    SELECT j::INT AS target_id, ((j * n) // 3)::BIGINT AS num, n::BIGINT AS den, u::INT AS run_id, (SELECT count(*) FROM g WHERE run_id = u AND rk <= (j * n) // 3)::BIGINT AS cut_pos FROM total, range(1, 4) AS x(j), range(0, 3) AS y(u)""")
def nation_three_runs(spark, sf_dir):
    held = run_sets.form(table(spark, sf_dir, "nation"), SortKey.of("n_name"), run_by=F.expr("n_regionkey % 3"))
    return cuts.equal_pieces(held, 3, "general", MemoryProbe.of(held))


# relational operators
_LI = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_returnflag", "l_linestatus"]
register("op_order_by_price", "SELECT l_extendedprice, l_orderkey FROM lineitem")(lambda s, d: ordered.order_by(table(s, d, "lineitem").select("l_extendedprice", "l_orderkey"), "l_extendedprice"))
register("op_top_k", "SELECT l_extendedprice FROM lineitem ORDER BY 1 DESC LIMIT 100")(lambda s, d: ordered.top_k(table(s, d, "lineitem").select("l_extendedprice"), "-l_extendedprice", 100))
register("op_slice_by_rank", "SELECT o_totalprice FROM orders ORDER BY 1 LIMIT 51 OFFSET 99")(lambda s, d: ordered.slice_by_rank(table(s, d, "orders").select("o_totalprice"), "o_totalprice", 100, 150))
register("op_distinct_part_supp", "SELECT DISTINCT l_partkey, l_suppkey FROM lineitem")(lambda s, d: grouped.distinct(table(s, d, "lineitem"), ["l_partkey", "l_suppkey"]))
register("op_distinct_flag", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")(lambda s, d: grouped.distinct(table(s, d, "lineitem"), ["l_returnflag", "l_linestatus"]))
register("op_distinct_text", "SELECT DISTINCT text FROM documents")(lambda s, d: grouped.distinct(table(s, d, "documents"), ["text"]))
_AGGS = {"rows": ("count", "*"), "qty": ("sum", "l_quantity"), "low": ("min", "l_extendedprice"), "high": ("max", "l_extendedprice"), "mean_qty": ("avg", "l_quantity")}
_AGG_SQL = "count(*)::BIGINT AS rows, sum(l_quantity) AS qty, min(l_extendedprice) AS low, max(l_extendedprice) AS high, avg(l_quantity) AS mean_qty"
register("op_group_flag", f"SELECT l_returnflag, l_linestatus, {_AGG_SQL} FROM lineitem GROUP BY 1, 2")(lambda s, d: grouped.group_agg(table(s, d, "lineitem").select(*_LI), ["l_returnflag", "l_linestatus"], _AGGS))
register("op_group_part", f"SELECT l_partkey, {_AGG_SQL} FROM lineitem GROUP BY 1")(lambda s, d: grouped.group_agg(table(s, d, "lineitem").select(*_LI), ["l_partkey"], _AGGS))
register("op_rollup", "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS rows, sum(l_quantity) AS qty FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")(
    lambda s, d: grouped.rollup(table(s, d, "lineitem").select(*_LI), ["l_returnflag", "l_linestatus"], {"rows": ("count", "*"), "qty": ("sum", "l_quantity")}))
register("op_cube", "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS rows, sum(l_quantity) AS qty FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")(
    lambda s, d: grouped.cube(table(s, d, "lineitem").select(*_LI), ["l_returnflag", "l_linestatus"], {"rows": ("count", "*"), "qty": ("sum", "l_quantity")}))

_MORE = {"rows": ("count", "*"), "sizes": ("count_distinct", "p_size"), "sd": ("stddev", "p_retailprice"), "sd_pop": ("stddev_pop", "p_retailprice"), "cheapest": ("first", ("p_name", "p_partkey")), "last": ("last", ("p_name", "p_partkey"))}
register("op_group_more", "SELECT p_brand, count(*)::BIGINT AS rows, count(DISTINCT p_size)::BIGINT AS sizes, round(stddev_samp(p_retailprice), 6) AS sd, round(stddev_pop(p_retailprice), 6) AS sd_pop, arg_min(p_name, p_partkey) AS cheapest, arg_max(p_name, p_partkey) AS last FROM part GROUP BY 1")(
    lambda s, d: grouped.group_agg(table(s, d, "part"), ["p_brand"], _MORE, pieces=7).withColumns({"sd": F.round("sd", 6), "sd_pop": F.round("sd_pop", 6)}))
register("op_group_list", "SELECT p_brand, count(*)::BIGINT AS rows, string_agg(p_partkey::VARCHAR, ',' ORDER BY p_retailprice, p_partkey) AS parts FROM part GROUP BY 1")(
    lambda s, d: grouped.group_agg(table(s, d, "part").select("p_brand", F.col("p_partkey").cast("string").alias("part"), F.struct("p_retailprice", "p_partkey").alias("by")), ["p_brand"], {"rows": ("count", "*"), "parts": ("list", ("part", "by"))}, pieces=7).withColumn("parts", F.array_join("parts", ",")))
register("op_grouping_sets", "SELECT l_returnflag, l_linestatus, l_linenumber, count(*)::BIGINT AS rows, max(l_quantity) AS most FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linenumber), ())")(
    lambda s, d: grouped.grouping_sets(table(s, d, "lineitem").select(*_LI), ["l_returnflag", "l_linestatus", "l_linenumber"], [["l_returnflag", "l_linestatus"], ["l_linenumber"], []], {"rows": ("count", "*"), "most": ("max", "l_quantity")}))
register("op_group_percentile", "SELECT l_linenumber, quantile_disc(l_extendedprice, 0.9) AS p90 FROM lineitem GROUP BY 1")(lambda s, d: grouped.percentiles(table(s, d, "lineitem"), ["l_linenumber"], "l_extendedprice", 9, 10, name="p90"))
register("op_not_in", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey % 3 > 0)")(
    lambda s, d: joins.not_in(table(s, d, "customer").select("c_custkey"), table(s, d, "orders").where("o_custkey % 3 > 0"), "c_custkey", "o_custkey"))
register("op_not_in_with_null", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT CASE WHEN o_custkey % 7 > 0 THEN o_custkey END FROM orders)")(
    lambda s, d: joins.not_in(table(s, d, "customer").select("c_custkey"), table(s, d, "orders").select(F.expr("CASE WHEN o_custkey % 7 > 0 THEN o_custkey END").alias("k")), "c_custkey", "k"))
register("op_range_sum", "SELECT p_partkey, sum(p_size) OVER (ORDER BY p_retailprice RANGE BETWEEN 20 PRECEDING AND 5 FOLLOWING)::BIGINT AS range_sum FROM part")(
    lambda s, d: ordered.range_sum(table(s, d, "part").select("p_partkey", "p_size", "p_retailprice"), "p_retailprice", "p_size", 20, 5).select("p_partkey", "range_sum"))
register("op_share_of_total", "SELECT o_orderkey, round(o_custkey / sum(o_custkey) OVER (), 12) AS share FROM orders")(
    lambda s, d: ordered.share_of_total(table(s, d, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey").select("o_orderkey", F.round("share", 12).alias("share")))


def _indexed(spark, sf_dir) -> str:
    path = new_path(spark, "index")
    ordered.build_index(table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate"), "o_orderdate", path, 8, 4)
    return path


register("op_index_range", "SELECT o_orderkey, o_orderdate FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1997-01-01' AND TIMESTAMP '1998-06-30'")(
    lambda s, d: ordered.index_range(s, _indexed(s, d), "o_orderdate", datetime(1997, 1, 1), datetime(1998, 6, 30)))
register("op_index_lookup", "SELECT o_orderkey, o_orderdate FROM orders WHERE o_orderdate = TIMESTAMP '1998-03-04'")(
    lambda s, d: ordered.index_lookup(s, _indexed(s, d), "o_orderdate", datetime(1998, 3, 4)))

_ORDERS = lambda s, d: table(s, d, "orders").select(F.col("o_orderkey").alias("k"), "o_totalprice")
_LINES = lambda s, d: table(s, d, "lineitem").select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_quantity")
_L, _R = "(SELECT o_orderkey AS k, o_totalprice FROM orders) a", "(SELECT l_orderkey AS k, l_linenumber, l_quantity FROM lineitem) b"
for _how, _sql in {
    "inner": f"SELECT a.k, o_totalprice, l_linenumber, l_quantity FROM {_L} JOIN {_R} ON a.k = b.k",
    "left": f"SELECT a.k, o_totalprice, l_linenumber, l_quantity FROM {_L} LEFT JOIN {_R} ON a.k = b.k",
    "right": f"SELECT b.k, o_totalprice, l_linenumber, l_quantity FROM {_L} RIGHT JOIN {_R} ON a.k = b.k",
    "full": f"SELECT coalesce(a.k, b.k) AS k, o_totalprice, l_linenumber, l_quantity FROM {_L} FULL JOIN {_R} ON a.k = b.k",
    "semi": f"SELECT a.k, o_totalprice FROM {_L} WHERE EXISTS (SELECT 1 FROM {_R} WHERE a.k = b.k)",
    "anti": f"SELECT a.k, o_totalprice FROM {_L} WHERE NOT EXISTS (SELECT 1 FROM {_R} WHERE a.k = b.k)",
}.items():
    register(f"op_merge_join_{_how}", _sql)(lambda s, d, h=_how: joins.merge_join(_ORDERS(s, d), _LINES(s, d), ["k"], h))
register("op_merge_join_hot_key", "SELECT n_nationkey AS k, n_name, c_custkey FROM nation JOIN customer ON c_nationkey % 3 = n_nationkey")(
    lambda s, d: joins.merge_join(table(s, d, "customer").select((F.col("c_nationkey") % 3).alias("k"), "c_custkey"), table(s, d, "nation").select(F.col("n_nationkey").alias("k"), "n_name"), ["k"], "inner").select("k", "n_name", "c_custkey"))
register("op_asof_join", """SELECT a.event_id, a.user_id, a.ts, (SELECT max_by(b.value, b.ts) FROM events b WHERE b.event_type = 'purchase' AND b.user_id = a.user_id AND b.ts <= a.ts) AS asof FROM events a WHERE a.event_type <> 'purchase'""")(
    lambda s, d: joins.asof_join(table(s, d, "events").where("event_type <> 'purchase'").select("event_id", "user_id", "ts"), table(s, d, "events").where("event_type = 'purchase'").select("user_id", "ts", "value"), "ts", ["user_id"], "value"))
register("op_range_join", "SELECT p_partkey, p_retailprice, band FROM part JOIN (SELECT j AS band, j * 100.0 AS low, j * 100.0 + 150.0 AS high FROM range(0, 40) AS x(j)) ON p_retailprice >= low AND p_retailprice < high")(
    lambda s, d: joins.range_join(table(s, d, "part").select("p_partkey", "p_retailprice"), s.range(40).select(F.col("id").alias("band"), (F.col("id") * 100.0).alias("low"), (F.col("id") * 100.0 + 150.0).alias("high")), "p_retailprice", "low", "high").select("p_partkey", "p_retailprice", "band"))

register("op_ntile", "SELECT o_orderkey, ntile(7) OVER (ORDER BY o_orderkey)::INT AS ntile FROM orders")(lambda s, d: ordered.ntile(table(s, d, "orders").select("o_orderkey"), "o_orderkey", 7))
register("op_row_number", "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey)::BIGINT AS row_number FROM orders")(lambda s, d: ordered.row_number(table(s, d, "orders").select("o_orderkey"), "o_orderkey"))
register("op_rank", "SELECT o_orderkey, rank() OVER (ORDER BY o_orderdate)::BIGINT AS rank FROM orders")(lambda s, d: ordered.rank(table(s, d, "orders").select("o_orderkey", "o_orderdate"), "o_orderdate").select("o_orderkey", "rank"))
register("op_dense_rank", "SELECT o_orderkey, dense_rank() OVER (ORDER BY o_orderdate)::BIGINT AS rank FROM orders")(lambda s, d: ordered.rank(table(s, d, "orders").select("o_orderkey", "o_orderdate"), "o_orderdate", dense=True).select("o_orderkey", "rank"))
register("op_lag", "SELECT o_orderkey, lag(o_totalprice, 3) OVER (ORDER BY o_orderkey) AS lag FROM orders")(lambda s, d: ordered.lag(table(s, d, "orders").select("o_orderkey", "o_totalprice"), "o_orderkey", "o_totalprice", 3).select("o_orderkey", "lag"))
register("op_lead", "SELECT o_orderkey, lead(o_totalprice, 1) OVER (ORDER BY o_orderkey) AS lead FROM orders")(lambda s, d: ordered.lead(table(s, d, "orders").select("o_orderkey", "o_totalprice"), "o_orderkey", "o_totalprice", 1).select("o_orderkey", "lead"))
register("op_running_sum", "SELECT o_orderkey, sum(o_custkey) OVER (ORDER BY o_orderkey)::BIGINT AS running_sum FROM orders")(lambda s, d: ordered.running_sum(table(s, d, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey").select("o_orderkey", F.col("running_sum").cast("bigint").alias("running_sum")))
register("op_moving_sum", "SELECT o_orderkey, sum(o_custkey) OVER (ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND 3 FOLLOWING)::BIGINT AS moving_sum FROM orders")(lambda s, d: ordered.moving_sum(table(s, d, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey", 2, 3).select("o_orderkey", "moving_sum"))

_D = lambda s, d, t: table(s, d, t).select((F.col("doc_id") % 50).alias("x"))
for _op, _all_, _sql in (("union", False, "UNION"), ("union", True, "UNION ALL"), ("intersect", False, "INTERSECT"), ("intersect", True, "INTERSECT ALL"), ("except_", False, "EXCEPT"), ("except_", True, "EXCEPT ALL")):
    register(f"op_{_op.rstrip('_')}{'_all' if _all_ else ''}", f"SELECT doc_id % 50 AS x FROM documents {_sql} SELECT doc_id % 50 AS x FROM labels WHERE quality = 1")(
        lambda s, d, o=_op, a=_all_: getattr(grouped, o)(_D(s, d, "documents"), table(s, d, "labels").where("quality = 1").select((F.col("doc_id") % 50).alias("x")), a))


# percentiles of event-time windows, SQL functions, stored and streamed runs
@register("windowed_percentile", """SELECT date_trunc('day', ts) AS start, count(value)::BIGINT AS rows, quantile_disc(value, 0.9) AS key FROM events GROUP BY 1""")
def windowed(spark, sf_dir):
    """90th percentile of each day."""
    found = streaming.windowed_percentile(table(spark, sf_dir, "events"), "ts", "value", 0.9)
    return found.select(F.col("start").cast("timestamp_ntz").alias("start"), "rows", "key")


@register("windowed_percentile_by_cuts", """SELECT date_trunc('day', ts) AS start, quantile_disc(value, 0.9) AS key FROM events GROUP BY 1""")
def windowed_by_cuts(spark, sf_dir):
    """90th percentile of each day, by exact ranks."""
    found = streaming.windowed_percentile_by_cuts(table(spark, sf_dir, "events"), "ts", "value", 9, 10)
    return found.select(F.col("start").cast("timestamp_ntz").alias("start"), "key")


@register("group_percentile", "SELECT event_type, count(*)::BIGINT AS rows, quantile_disc(value, 0.5) AS median FROM events GROUP BY 1")
def group_percentile(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("rows"), functions.exact_percentile("value", 1, 2).alias("median"))


@register("rank_bounds", "SELECT count(*)::BIGINT AS rows, count(*)::BIGINT AS inside FROM orders")
def rank_bounds(spark, sf_dir):
    """Orders whose true rank lies in the bounds that fences give."""
    held = run_set(spark, sf_dir, "orders_price")
    ranked = held.df.select("o_totalprice").groupBy("o_totalprice").count()
    total = ranked.withColumn("upto", F.sum("count").over(W.orderBy("o_totalprice")))
    told = total.withColumn("b", functions.rank_of_key(held, 64)("o_totalprice"))
    return told.agg(F.sum("count").cast("bigint").alias("rows"), F.sum(F.when((F.col("upto") >= F.col("b.low")) & (F.col("upto") <= F.col("b.high")), F.col("count"))).cast("bigint").alias("inside"))


@register("sql_equal_cuts", _sql_cuts("orders_price").replace("SELECT target_id, num::BIGINT AS num, den::BIGINT AS den, runs.run_id,", "SELECT target_id, runs.run_id,"))
def sql_equal_cuts(spark, sf_dir):
    functions.register(spark)
    held = run_set(spark, sf_dir, "orders_price")
    held.df.selectExpr("run_id", "pos", "o_totalprice AS key").createOrReplaceTempView("orders_runs")
    return spark.sql(functions.equal_cuts(held, "orders_runs", 7))
