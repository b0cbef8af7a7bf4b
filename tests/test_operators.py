"""Operators on odd inputs: clashing names, nulls, ties over cuts, look-up bounds, run formation."""

import math
import random

import pytest
from conftest import SMALL
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge import costmodel, cuts, functions, measures, merge, probe, runs as run_sets, sort
from evenmerge.baselines import splitters
from evenmerge.cuts import bracket, general
from evenmerge.keys import SortKey
from evenmerge.operators import grouped, joins, ordered
from evenmerge.probe import BlockProbe, MemoryProbe
from evenmerge.sources import table


def rows_of(df):
    return sorted((tuple(r) for r in df.collect()), key=lambda r: tuple((x is not None, str(type(x)), x) if x is not None else (False, "", 0) for x in r))


#: Names the engine once used for columns of its own.
CLASHING = ["rank", "_place", "_before", "_n", "_lo", "_hi", "_cuts", "_run", "_s", "_row", "_first", "_at", "_v", "_own", "n", "pos_", "row"]


@pytest.fixture(scope="module")
def clashing(spark):
    rng = random.Random(4)
    rows = [(rng.randint(0, 5), i, *[100 * i + k for k in range(len(CLASHING))]) for i in range(120)]
    return spark.createDataFrame(rows, ", ".join(["k int", "id int", *[f"{c} int" for c in CLASHING]]))


def test_columns_of_the_input_come_through(clashing):
    df, whole = clashing, rows_of(clashing)
    back = lambda out: rows_of(out.select(*df.columns))
    assert back(ordered.order_by(df, "k", 4, 3)) == whole
    assert back(ordered.row_number(df, "k", 4, 3)) == whole
    assert back(ordered.rank(df, "k", 4, 3, name="r1")) == whole
    assert back(ordered.rank(df, "k", 4, 3, name="r2", dense=True)) == whole
    assert back(ordered.ntile(df, "k", 7, 3)) == whole
    assert back(ordered.running_sum(df, "k", "rank", 4, 3)) == whole
    assert back(ordered.moving_sum(df, "id", "rank", 2, 2, 4, 3)) == whole
    assert back(ordered.range_sum(df, "k", "rank", 1, 1, 4, 3)) == whole
    assert back(ordered.share_of_total(df, "k", "rank", 4, 3)) == whole
    assert rows_of(ordered.top_k(df, "id", 120, 3).select(*df.columns)) == whole
    assert rows_of(grouped.distinct(df, None, 4, 3)) == whole
    assert rows_of(grouped.intersect(df, df, pieces=4, runs=3)) == whole
    other = df.select("id", F.col("rank").alias("theirs"))
    for how in ("inner", "left", "full", "semi"):
        assert rows_of(joins.merge_join(df, other, ["id"], how, 4, 3).select(*df.columns)) == whole
    lagged = ordered.lag(df, "id", "rank", 1, 4, 3)
    assert {r.id: r.lag for r in lagged.collect()} == {i: None if i == 0 else 100 * (i - 1) for i in range(120)}


def test_names_that_cannot_be_given(clashing):
    for fn in (lambda: ordered.rank(clashing, "k"), lambda: ordered.row_number(clashing, "k", name="rank"), lambda: ordered.lag(clashing, "k", "rank", name="row"), lambda: ordered.ntile(clashing, "k", 3, name="n"), lambda: ordered.running_sum(clashing, "k", "rank", name="_n")):
        with pytest.raises(ValueError, match="already"):
            fn()
    for name in ("run_id", "pos", "piece_id", "__em_rank"):
        with pytest.raises(ValueError, match="reserved"):
            ordered.order_by(clashing.withColumnRenamed("rank", name), "k")
    with pytest.raises(ValueError, match="names of their own"):
        joins.merge_join(clashing, clashing, ["id"])


def test_runs_are_equal_whatever_the_rows_hold(spark):
    same = spark.range(1000).select(F.lit("x").alias("k"))
    for rows in (same, same.repartition(3), same.groupBy("k").agg(F.lit(1).alias("n")).crossJoin(spark.range(1000))):
        formed = run_sets.form(rows, SortKey.of("k"), num_runs=7)
        sizes = list(formed.sizes.values())
        assert len(sizes) == 7 and sum(sizes) == 1000 and max(sizes) - min(sizes) <= 8
    plan = run_sets.form(table(spark, SMALL, "orders"), SortKey.of("o_totalprice"), num_runs=5).df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and plan.count("Sort") == 1
    grouped_plan = grouped.group_agg(table(spark, SMALL, "lineitem"), ["l_partkey"], {"n": ("count", "*")}, 4, 4)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(piece_id" not in grouped_plan


def test_inputs_of_many_splits_are_sorted_where_they_lie(spark):
    lines = spark.range(0, 6000, 1, 9).select((F.col("id") % 3).alias("flag"), (F.col("id") * 7919 % 5003).alias("price"), "id")
    for column in ("flag", "price"):
        held = run_sets.kept(run_sets.form(lines, SortKey.of(column), num_runs=3))
        again = run_sets.form(lines, SortKey.of(column), num_runs=3)
        assert "Exchange" not in again.df._jdf.queryExecution().executedPlan().toString()
        assert rows_of(again.keyed()) == rows_of(held.keyed())
        assert held.total == 6000 and len(held.sizes) == 3
        ranks = cuts.piece_ranks(6000, 4)
        assert rows_of(cuts.at_ranks(held, ranks)) == rows_of(cuts.by_rank(held, ranks))
        done = sort.parallel_sort(lines, column, 3, 4)
        assert [r[0] for r in done.select(column).collect()] == [r[0] for r in lines.select(column).orderBy(column).collect()]
        sizes = [r["count"] for r in done.groupBy("piece_id").count().collect()]
        assert len(sizes) == 4 and max(sizes) - min(sizes) <= 1


def test_groups_are_combined_before_their_exchange(spark, tmp_path):
    hot = spark.range(0, 3000, 1, 9).select(F.when(F.col("id") % 3 == 0, 7).otherwise(F.col("id") % 50).alias("k"), F.col("id").alias("v"))
    hot.repartition(8).write.parquet(str(tmp_path / "in"))
    for rows in (hot, spark.read.parquet(str(tmp_path / "in"))):
        held, _, _ = sort.piecewise(rows, ["k"], 4, 4, combine=lambda d: d.groupBy("run_id", "k").agg(F.sum("v").alias("v")))
        assert held.total <= 4 * 50 and held.df.agg(F.sum("v")).first()[0] == 3000 * 2999 // 2
        got = grouped.group_agg(rows, ["k"], {"s": ("sum", "v"), "n": ("count", "*")}, 4, 4)
        assert rows_of(got) == rows_of(hot.groupBy("k").agg(F.sum("v").alias("s"), F.count(F.lit(1)).alias("n")))
        plan = grouped.group_agg(rows, ["k"], {"s": ("sum", "v")}, 4, 4)._jdf.queryExecution().executedPlan().toString()
        assert "partial_sum" in plan and "hashpartitioning(piece_id" not in plan
        late = grouped.group_agg(rows, ["k"], {"s": ("sum", "v"), "n": ("count", "*")}, 4, 4)
        spark.catalog.clearCache()  # runs that are formed anew are the same
        assert rows_of(late) == rows_of(got)


def test_heads_of_runs_give_the_first_rows(spark, tmp_path):
    rows = spark.range(0, 4000, 1, 9).select((F.col("id") * 7 % 90).alias("k"), F.when(F.col("id") % 11 > 0, F.col("id") % 13).alias("x"))
    rows.repartition(6).write.parquet(str(tmp_path / "in"))
    for df in (rows, spark.read.parquet(str(tmp_path / "in"))):
        for key in ("k", "-x", ["x", "-k"]):
            want = sort.parallel_sort(df, key, 3, 2).select("k", "x").collect()
            name = (key if isinstance(key, str) else key[0]).lstrip("-")
            for low, high in ((1, 5), (40, 60), (3990, 9000), (990, 1010)):
                got = [r[name] for r in ordered.slice_by_rank(df, key, low, high, 3).collect()]
                assert sorted(got, key=str) == sorted((r[name] for r in want[low - 1 : high]), key=str)
    assert ordered.top_k(rows, "k", 9000, 3).count() == 4000
    assert ordered.top_k(rows.limit(0), "k", 3).count() == 0
    plan = run_sets.heads(rows, SortKey.of("k"), 10, 3).df._jdf.queryExecution().executedPlan().toString()
    assert plan.index("Exchange") < plan.rindex("WindowGroupLimit")  # limited below the exchange too


def test_counts_follow_the_data(spark):
    df = table(spark, SMALL, "orders")
    p = spark.sparkContext.defaultParallelism
    assert costmodel.from_data(df) == (p, p) and costmodel.from_data(df, 3) == (3, p) and costmodel.from_data(df, 3, 2) == (3, 2)
    big = spark.range(1 << 40)
    m, pieces = costmodel.from_data(big)
    assert pieces == m == costmodel.MOST


def test_look_ups_stay_in_their_bound_and_few_jobs(spark, tmp_path):
    held = run_sets.kept(run_sets.form(table(spark, SMALL, "lineitem"), SortKey.of("l_extendedprice"), num_runs=6))
    ranks = cuts.piece_ranks(held.total, 9)
    want = [x.cut for x in general.find_cuts(held.sizes, ranks, MemoryProbe.of(held))]
    stored = run_sets.store(held, str(tmp_path / "r"))
    for probe, most in ((BlockProbe(held), 1), (BlockProbe(held, budget=400), 6), (BlockProbe(stored, budget=10), 8)):
        found = general.find_cuts(held.sizes, ranks, probe)
        assert [x.cut for x in found] == want
        assert all(n <= 3 * 6 + 1 for x in found for n in x.counters.per_level)
        assert probe.counters.jobs <= most
    many = BlockProbe(held, budget=100)
    many.RANGES = 3
    assert [x.cut for x in general.find_cuts(held.sizes, ranks, many)] == want


def test_brackets_recurse(spark, monkeypatch):
    held = run_sets.kept(run_sets.form(table(spark, SMALL, "lineitem"), SortKey.of("l_quantity"), num_runs=3))
    depth = []
    level = bracket._levels
    monkeypatch.setattr(bracket, "_levels", lambda *a: (depth.append(sum(a[3].values())), level(*a))[1])
    got = bracket.cuts(held, [700, 4000], every=8, small=50)
    want = general.find_cuts(held.sizes, [700, 4000], MemoryProbe.of(held))
    assert {(r.target_id, r.run_id): r.cut_pos for r in got.collect()} == {(t, r): p for t, x in enumerate(want, 1) for r, p in x.cut.items()}
    assert len(depth) >= 3


def test_loose_ties_keep_both_rules():
    rng = random.Random(8)
    for _ in range(200):
        runs = {r: sorted(rng.randint(0, 3) for _ in range(rng.randint(0, 40))) for r in range(rng.randint(1, 6))}
        sizes = {r: len(v) for r, v in runs.items()}
        rank = rng.randint(0, sum(sizes.values()))
        found = general.find_cut(sizes, rank, MemoryProbe(runs), ties="loose")
        assert general.invariants(runs, found.cut) == (rank, True)


def test_places_of_bounds():
    runs = {0: [1, 2, 2, 2, 5], 1: [], 2: [2], 3: [3, 4]}
    sizes = {r: len(v) for r, v in runs.items()}
    inf = float("inf")
    found = general.places(sizes, [(2, inf, inf), (2, 0, 2), (0, inf, inf), (9, inf, inf)], MemoryProbe(runs))
    assert [x.cut for x in found] == [{0: 4, 1: 0, 2: 1, 3: 0}, {0: 2, 1: 0, 2: 0, 3: 0}, {0: 0, 1: 0, 2: 0, 3: 0}, sizes]


def test_splitters_beyond_the_driver_are_the_same(spark, monkeypatch):
    held = run_sets.kept(run_sets.form(table(spark, SMALL, "lineitem"), SortKey.of("l_quantity"), num_runs=4))
    cut = lambda df: sorted((r.target_id, r.run_id, r.num, r.cut_pos) for r in df.collect())
    want = cut(splitters.first_run(held, 6))
    monkeypatch.setattr(cuts, "LOOKED_UP", 0)
    assert cut(splitters.first_run(held, 6)) == want
    assert cut(splitters.sampled(held, 6, mode="bernoulli", fraction=0.0))[-1][3] == held.sizes[3]


def test_key_ranges_of_strings_and_dates(spark):
    for name, column in (("nation", "n_name"), ("orders", "o_orderdate"), ("documents", "text"), ("region", "r_regionkey")):
        df = table(spark, SMALL, name).select(column)
        got = [r[0] for r in splitters.key_ranges(df, column, 5).collect()]
        assert got == sorted(got) and len(got) == df.count()


def test_magnitude_violations_are_seen(spark):
    held = run_sets.from_lists(spark, {0: [1, 2, 9], 1: [3, 4, 5]})
    wrong = cuts.to_df(spark, [(1, 4, 6, {0: 3, 1: 1}), (2, 3, 6, {0: 2, 1: 1}), (3, 0, 6, {0: 0, 1: 0})])
    assert {r.target_id: r.violations for r in measures.magnitude_violations(held, wrong).collect()} == {1: 1, 2: 0, 3: 0}
    falling = run_sets.RunSet(held.df.withColumn("key", -F.col("key")), SortKey.of("-key"), held.sizes)
    assert {r.target_id: r.violations for r in measures.magnitude_violations(falling, wrong).collect()} == {1: 1, 2: 0, 3: 0}


def test_many_cuts_are_searched_in_steps(spark):
    held = run_sets.kept(run_sets.form(table(spark, SMALL, "orders").select("o_orderkey"), SortKey.of("o_orderkey"), num_runs=3))
    ends = [*range(0, 1500, 7), 1500, 1500]
    named = cuts.at_ranks(held, ends, "general")
    joined = named.select("*")  # a plan that cannot name the vectors
    assert named.vectors and not hasattr(joined, "vectors")
    want = {k: sum(e < k for e in ends) for k in range(1, 1501)}
    place = {r.o_orderkey: n for n, r in enumerate(held.df.orderBy("o_orderkey", "run_id", "pos").select("o_orderkey").collect(), 1)}
    for cut in (named, joined):
        assert {place[r.o_orderkey]: r.piece_id for r in merge.assign_piece(held, cut).collect()} == want


def test_merge_comparisons(spark):
    held = run_sets.kept(run_sets.form(table(spark, SMALL, "orders").select("o_totalprice"), SortKey.of("o_totalprice"), num_runs=5))
    told = merge.comparisons(held, cuts.equal_pieces(held, 3), 3).collect()
    assert sum(r.rows for r in told) == 1500
    assert all(r.rows <= r.comparisons <= (r.rows + 5) * math.ceil(math.log2(5)) for r in told)


def test_grouping_over_cuts_and_nulls(spark):
    rows = [(None if i % 11 == 0 else i % 3, i % 2, None if i % 5 == 0 else float(i % 7), i) for i in range(500)]
    df = spark.createDataFrame(rows, "k int, g int, x double, id int")
    aggs = {"n": ("count", "*"), "nx": ("count", "x"), "s": ("sum", "x"), "lo": ("min", "x"), "hi": ("max", "x"), "m": ("avg", "x"), "d": ("count_distinct", "x"), "sd": ("stddev", "x"), "f": ("first", ("x", "id")), "l": ("last", ("id", "id"))}
    plain = [F.count(F.lit(1)), F.count("x"), F.sum("x"), F.min("x"), F.max("x"), F.avg("x"), F.countDistinct("x"), F.stddev("x"), F.min_by("x", "id"), F.max_by("id", "id")]
    for pieces in (1, 4, 9):
        got = grouped.group_agg(df, ["k"], aggs, pieces, 3).withColumns({"m": F.round("m", 9), "sd": F.round("sd", 9)})
        want = df.groupBy("k").agg(*[c.alias(n) for c, n in zip(plain, aggs, strict=True)]).withColumns({"m": F.round("m", 9), "sd": F.round("sd", 9)})
        assert rows_of(got) == rows_of(want)
    two = {"n": ("count", "*"), "sd": ("stddev_pop", "x")}
    near = lambda d: rows_of(d.withColumn("sd", F.round("sd", 9)))
    assert near(grouped.rollup(df, ["k", "g"], two, 5, 3)) == near(df.rollup("k", "g").agg(F.count(F.lit(1)).alias("n"), F.stddev_pop("x").alias("sd")))
    assert near(grouped.cube(df, ["k", "g"], two, 5, 3)) == near(df.cube("k", "g").agg(F.count(F.lit(1)).alias("n"), F.stddev_pop("x").alias("sd")))
    got = grouped.percentiles(df, ["k"], "x", 1, 2, 5, 3)
    want = df.groupBy("k").agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY x)").alias("percentile"))
    assert rows_of(got) == rows_of(want)
    assert grouped.group_agg(df.limit(0), ["k"], two, 3, 2).count() == 0
    got = grouped.group_agg(df, ["k"], {"xs": ("list", ("x", "id"))}, 5, 3)
    assert {r.k: r.xs for r in got.collect()} == {k: [x for a, _, x, _ in rows if a == k] for k in (None, 0, 1, 2)}


def test_windows_over_cuts_and_nulls(spark):
    rows = [(None if i % 13 == 0 else (i * 7) % 40, i) for i in range(300)]
    df = spark.createDataFrame(rows, "k int, id int")
    order = W.orderBy(F.col("k").asc_nulls_first())
    for pieces in (1, 5, 40):
        assert rows_of(ordered.rank(df, "k", pieces, 4)) == rows_of(df.withColumn("rank", F.rank().over(order).cast("bigint")))
        assert rows_of(ordered.rank(df, "k", pieces, 4, dense=True)) == rows_of(df.withColumn("rank", F.dense_rank().over(order).cast("bigint")))
        assert rows_of(ordered.range_sum(df, "k", "id", 3, 1, pieces, 4)) == rows_of(df.withColumn("range_sum", F.sum("id").over(order.rangeBetween(-3, 1))))
    by_id = W.orderBy("id")
    for offset in (1, 9, 500):  # 9: a frame that reaches over several pieces of 300 / 40 rows
        assert rows_of(ordered.lag(df, "id", "k", offset, 40, 4)) == rows_of(df.withColumn("lag", F.lag("k", offset).over(by_id)))
        assert rows_of(ordered.lead(df, "id", "k", offset, 40, 4)) == rows_of(df.withColumn("lead", F.lead("k", offset).over(by_id)))
    assert rows_of(ordered.moving_sum(df, "id", "k", 20, 11, 40, 4)) == rows_of(df.withColumn("moving_sum", F.sum("k").over(by_id.rowsBetween(-20, 11))))
    for fn in (lambda d: ordered.rank(d, "k"), lambda d: ordered.lag(d, "id", "k"), lambda d: ordered.running_sum(d, "k", "id"), lambda d: ordered.range_sum(d, "k", "id", 1, 1)):
        assert fn(df.limit(0)).count() == 0


def test_not_in_by_the_null_rule(spark):
    left = spark.createDataFrame([(1,), (2,), (None,)], "a int")
    right = spark.createDataFrame([(2,), (3,)], "b int")
    assert rows_of(joins.not_in(left, right, "a", "b", 3, 2)) == [(1,)]
    assert rows_of(joins.not_in(left, right.limit(0), "a", "b")) == [(None,), (1,), (2,)]
    assert joins.not_in(left, right.unionByName(spark.createDataFrame([(None,)], "b int")), "a", "b").count() == 0


def test_joins_stay_in_their_pieces(spark):
    left, right = spark.range(400).select((F.col("id") % 5).alias("k"), "id"), spark.range(90).select((F.col("id") % 7).alias("k"), F.col("id").alias("y"))
    joined = joins.merge_join(left, right, ["k"], "inner", 6, 4)
    assert "hashpartitioning(piece_id" not in joined._jdf.queryExecution().executedPlan().toString()
    assert joined.count() == left.join(right, "k").count()
    assert joins.merge_join(left, right, ["k"], "full", 6, 4).count() == left.join(right, "k", "full").count()


def test_sort_by_stored_runs_and_defaults(spark, tmp_path):
    df = table(spark, SMALL, "orders").select("o_orderstatus", "o_orderkey")
    for done in (sort.parallel_sort(df, "o_orderstatus", 3, 4, store=str(tmp_path / "s")), sort.parallel_sort(df, "o_orderstatus"), df.transform(sort.sorted_by("o_orderstatus", 5))):
        got = [r[0] for r in done.select("o_orderstatus").collect()]
        assert got == sorted(got) and len(got) == 1500


def test_equal_cuts_refuses_more_rows_than_a_task_holds(monkeypatch):
    monkeypatch.setattr(functions.EqualCuts, "most", 3)
    udtf = functions.EqualCuts()
    for pos in range(1, 4):
        udtf.eval({"run_id": 0, "pos": pos, "key": pos}, 3)
    assert list(udtf.terminate()) == [(1, 0, 1), (2, 0, 2), (3, 0, 3)]
    with pytest.raises(ValueError, match="too many rows"):
        udtf.eval({"run_id": 0, "pos": 4, "key": 4}, 3)


@pytest.mark.parametrize("every", [4, 128])
def test_equal_cuts_of_more_rows_than_a_task_holds(spark, every):
    held = run_sets.form(table(spark, SMALL, "orders"), SortKey.of("o_orderdate"), run_by=F.expr("o_orderkey % 5"))
    held.df.selectExpr("run_id", "pos", "o_orderdate AS key").createOrReplaceTempView("many_runs")
    functions.register(spark)
    got = spark.sql(functions.equal_cuts(held, "many_runs", 6, every, most=100))
    want = cuts.by_rank(held, cuts.piece_ranks(held.total, 6))
    rows = lambda df: sorted((r.target_id, r.run_id, r.cut_pos) for r in df.collect())
    assert rows(got) == rows(want)


def test_memory_look_ups_of_runs_that_stay_spread(spark, monkeypatch):
    held = run_sets.kept(run_sets.form(table(spark, SMALL, "orders"), SortKey.of("o_orderdate"), run_by=F.expr("o_orderkey % 5")))
    monkeypatch.setattr(probe, "MOST_ROWS", 20)
    assert isinstance(MemoryProbe.of(held), MemoryProbe) and isinstance(MemoryProbe.of(held, most=1_000), probe.SpreadMemoryProbe)
    spread = probe.SpreadMemoryProbe(held, pack=8)
    got = cuts.equal_pieces(held, 7, "general", spread)
    assert spread.top > 8 and len(spread.known) < held.total
    rows = lambda df: sorted((r.target_id, r.run_id, r.cut_pos) for r in df.collect())
    assert rows(got) == rows(cuts.by_rank(held, cuts.piece_ranks(held.total, 7)))
    spread.release()
