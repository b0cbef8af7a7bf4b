"""Cut tables, merging, baselines and operators on Spark."""

from fractions import Fraction

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from evenmerge import costmodel, cuts, measures, merge, percentile, runs as run_sets, sort
from evenmerge.baselines import splitters, trees
from evenmerge.cuts import bracket, paged
from evenmerge.keys import Part, SortKey
from evenmerge.operators import grouped, joins, ordered
from evenmerge.probe import AverageSizeProbe, FenceIndexProbe, MemoryProbe, RowIndexProbe, TableProbe
from evenmerge.sources import table


def cut_rows(df):
    return sorted((r.target_id, r.run_id, r.cut_pos) for r in df.collect())


@pytest.fixture(scope="module")
def prices(spark):
    return run_sets.kept(run_sets.form(table(spark, SMALL, "lineitem"), SortKey.of("l_extendedprice"), run_by=F.expr("l_orderkey % 4")))


@pytest.mark.parametrize("column", ["l_extendedprice", "l_returnflag", "l_discount", "l_shipdate"])
def test_methods_agree(spark, column):
    held = run_sets.kept(run_sets.form(table(spark, SMALL, "lineitem"), SortKey.of(column), run_by=F.expr("l_orderkey % 4")))
    ranks = cuts.piece_ranks(held.total, 5)
    want = cut_rows(cuts.by_rank(held, ranks))
    assert cut_rows(bracket.cuts(held, ranks, every=16, small=200)) == want
    assert cut_rows(cuts.at_ranks(held, ranks, "general")) == want


def test_probes_agree(spark, prices, tmp_path):
    stored = run_sets.store(prices, str(tmp_path / "runs"))
    again = run_sets.load(spark, str(tmp_path / "runs"))
    assert again.sizes == prices.sizes
    want = cut_rows(cuts.at_ranks(prices, [100, 3000], "general", MemoryProbe.of(prices)))
    sized = run_sets.RunSet(prices.df.withColumn("bytes", F.lit(100)), prices.key, prices.sizes)
    for probe in (TableProbe(prices), RowIndexProbe(stored), FenceIndexProbe(prices, 32), AverageSizeProbe(sized, "bytes")):
        assert cut_rows(cuts.at_ranks(again, [100, 3000], "general", probe)) == want


def test_bracket_at_all_ends(spark):
    held = run_sets.from_lists(spark, {0: [1] * 50, 1: [1] * 7, 2: list(range(90)), 3: []})
    ranks = list(range(0, held.total + 1, 7)) + [held.total]
    want = cut_rows(cuts.by_rank(held, [r for r in ranks]))
    got = cut_rows(bracket.cuts(held, ranks, every=4, small=6))
    assert [x for x in got if x[1] != 3] == [x for x in want if x[1] != 3]


def test_sort_is_balanced_and_ordered(spark):
    lines = table(spark, SMALL, "lineitem")
    done = sort.parallel_sort(lines, "l_returnflag", runs=4, pieces=5)
    sizes = [r["count"] for r in done.groupBy("piece_id").count().collect()]
    assert max(sizes) - min(sizes) <= 1 and sum(sizes) == lines.count()
    assert done.rdd.getNumPartitions() == 5
    flags = [r[0] for r in done.select("l_returnflag").collect()]
    assert flags == sorted(flags)
    plan = done._jdf.queryExecution().toString()
    assert "rangepartitioning" not in plan.lower()
    assert "levels" in sort.explain_plan(lines.select("l_returnflag"), "l_returnflag", 4, 4)


def test_order_semantics(spark):
    values = [None, float("nan"), float("inf"), float("-inf"), -0.0, 0.0, 1.5, None, -2.0]
    df = spark.createDataFrame([(v, i) for i, v in enumerate(values)], "x double, i int")
    for part in (Part("x"), Part("x", nulls_first=False), Part("x", True), Part("x", True, False)):
        key = SortKey((part, Part("i")))
        want = [r.i for r in key.normalised(df).orderBy(*key.order()).collect()]
        got = sorted(key.normalised(df).collect(), key=key.value)
        assert [r.i for r in got] == want
        merged = sort.parallel_sort(df, key, runs=3, pieces=2)
        assert [r.i for r in merged.collect()] == want


def test_kinds_of_keys(spark):
    df = spark.range(40).selectExpr(
        "CAST(id % 7 AS DECIMAL(18,4)) AS d", "date_add(DATE'2020-01-01', CAST(id % 5 AS INT)) AS t", "CAST(id % 3 AS STRING) AS s", "id % 2 = 0 AS b", "CAST(CAST(id AS STRING) AS BINARY) AS y", "array(CAST(id % 4 AS FLOAT), 1.0F) AS a", "map(id, 1) AS m"
    )
    for c in ("d", "t", "s", "b", "y", "a"):
        held = run_sets.form(df.select(c), SortKey.of(c), num_runs=3)
        assert cut_rows(cuts.at_ranks(held, [11, 40], "general")) == cut_rows(cuts.by_rank(held, [11, 40]))
    with pytest.raises(ValueError):
        run_sets.form(df, SortKey.of("m"), num_runs=2)
    with pytest.raises(ValueError):
        run_sets.form(df.withColumn("pos", F.lit(1)), SortKey.of("d"), num_runs=2)


def test_ship_refuses_wrong_ids(spark):
    with pytest.raises(Exception, match="out of range"):
        merge.ship(spark.range(3).withColumn("piece_id", F.col("id").cast("int")), 2).collect()


def test_baselines_sort_and_exact_is_never_less_balanced(spark, prices):
    want = [r[0] for r in prices.df.orderBy(*prices.key.full_order()).select("l_extendedprice").collect()]
    for fn, passes in ((lambda r: trees.sequential(r), 1), (trees.binary_merge, 2), (lambda r: trees.kway_tree(r, 4), 1), (trees.block_bitonic, 3), (lambda r: trees.pairwise_chain(r, 4), 2)):
        rows, report = fn(prices)
        assert [r[0] for r in rows.select("l_extendedprice").collect()] == want
        assert report["passes"] == passes
    flags = run_sets.kept(run_sets.form(table(spark, SMALL, "lineitem"), SortKey.of("l_returnflag"), run_by=F.expr("l_orderkey % 4")))
    imbalance = lambda c: measures.balance(measures.piece_sizes(c)).first()["imbalance"]
    exact = imbalance(cuts.equal_pieces(flags, 4))
    for mode in ("systematic", "bernoulli", "reservoir"):
        assert imbalance(splitters.sampled(flags, 4, mode=mode, every=8, fraction=0.1)) >= exact
    assert imbalance(splitters.first_run(flags, 4)) > 1.2 and exact < 1.01
    ranged = splitters.key_ranges(table(spark, SMALL, "orders"), "o_totalprice", 4)
    got = [r[0] for r in ranged.select("o_totalprice").collect()]
    assert got == sorted(got)


def test_measures(spark, prices):
    table_ = cuts.equal_pieces(prices, 4)
    assert all(r.error == 0 for r in measures.size_error(table_).collect())
    assert all(r.violations == 0 for r in measures.magnitude_violations(prices, table_).collect())
    rows = {r[0]: r for r in costmodel.rows(60_000, 8, 8, imbalance=2.673)}
    assert rows["exact_cuts_merge"][1:3] == (22_500, 7_500)
    assert rows["pairwise_chain"][1:3] == (22_500, 22_500)
    assert rows["sequential_merge"][1:3] == (180_000, 60_000)
    assert abs(rows["approximate_splitters_merge"][1] - 60_142.5) < 1
    assert costmodel.choose_runs(10**6, 100, 10**7, 4)[0] >= 4
    assert measures.merge_io(1000, 3, 4) == 1500.0


def test_page_pieces_hold_equal_bytes(spark):
    docs = table(spark, SMALL, "documents").withColumn("bytes", F.octet_length("text")).drop("text")
    held = run_sets.kept(run_sets.form(docs, SortKey.of("n_chars"), run_by=F.expr("doc_id % 3")))
    placed = merge.assign_piece(held, paged.equal_page_pieces(held, 4, 1024, "bytes"))
    got = placed.groupBy("piece_id").agg(F.sum("bytes").alias("b"), F.min("n_chars").alias("lo"), F.max("n_chars").alias("hi")).orderBy("piece_id").collect()
    largest = docs.agg(F.max("bytes")).first()[0]
    mean = sum(r.b for r in got) / 4
    assert all(abs(r.b - mean) <= 2 * largest + 3 * 1024 for r in got)
    assert all(a.hi <= b.lo for a, b in zip(got, got[1:]))


def test_split_and_percentile(spark, prices):
    head, tail = cuts.split(prices, Fraction(1, 4))
    assert head.agg(F.max("l_extendedprice")).first()[0] <= tail.agg(F.min("l_extendedprice")).first()[0]
    assert head.count() == prices.total // 4
    got = percentile.exact(prices, [Fraction(1, 2)]).first()
    assert got["l_extendedprice"] == prices.df.selectExpr("percentile_disc(0.5) WITHIN GROUP (ORDER BY l_extendedprice)").first()[0]


def test_index(spark, tmp_path):
    orders = table(spark, SMALL, "orders")
    ordered.build_index(orders, "o_totalprice", str(tmp_path / "i"), 4, 3)
    got = ordered.index_range(spark, str(tmp_path / "i"), "o_totalprice", 1000.0, 50_000.0).count()
    assert got == orders.where("o_totalprice between 1000 and 50000").count()


def test_joins_with_hot_and_null_keys(spark):
    left = spark.createDataFrame([(None if i % 13 == 0 else i % 3, i) for i in range(200)], "k int, a int")
    right = spark.createDataFrame([(None if i % 7 == 0 else i % 4, i) for i in range(20)], "k int, b int")
    for how in ("inner", "left", "right", "full", "semi", "anti"):
        spark_how = {"semi": "left_semi", "anti": "left_anti"}.get(how, how)
        want = left.join(right, "k", spark_how)
        got = joins.merge_join(left, right, ["k"], how, pieces=5, runs=3).select(*want.columns)
        key = lambda r: tuple((x is None, x or 0) for x in r)
        assert sorted(map(tuple, got.collect()), key=key) == sorted(map(tuple, want.collect()), key=key), how


def test_empty_inputs(spark):
    none = spark.createDataFrame([], "k int, v int")
    some = spark.createDataFrame([(1, 2)], "k int, v int")
    assert grouped.distinct(none, ["k"], 2, 2).count() == 0
    assert ordered.top_k(none, "k", 5).count() == 0
    assert sort.parallel_sort(none, "k", 2, 2).count() == 0
    assert grouped.except_(some, none, pieces=2, runs=2).collect()[0].k == 1
