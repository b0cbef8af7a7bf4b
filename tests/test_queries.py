"""Every query with SQL against that SQL in DuckDB; streaming runs."""

import math
from fractions import Fraction

import duckdb
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from evenmerge import cuts, percentile, streaming
from evenmerge.keys import SortKey
from evenmerge.plans.queries import ORACLES, QUERIES
from evenmerge.sources import table

TABLES = "region nation customer supplier part orders lineitem events documents pages labels".split()


def plain(value):
    if isinstance(value, float):
        return "nan" if math.isnan(value) else repr(value + 0.0)
    return str(value)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SMALL}/{t}.parquet')")
    return con


#: One run set each of the queries that differ in nothing else; the driver's check runs all of them.
MANY = ("cuts_bracket_", "cuts_first_run_", "cuts_sampled_", "cuts_general_", "rank_error_", "sorted_", "percentiles_")
SOME = ("cuts_bracket_orders_date", "cuts_first_run_lineitem_returnflag", "cuts_sampled_events_value", "cuts_general_documents_lang", "rank_error_first_run_orders_date", "sorted_lineitem_returnflag", "sorted_block_bitonic_orders_price", "percentiles_exact_lineitem_shipdate")
SLOW = ("imbalance_table", "speedup_by_processors")
NAMES = [n for n in sorted(ORACLES) if n not in SLOW and (not n.startswith(MANY) or n in SOME)]


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, name):
    got = QUERIES[name](spark, SMALL)
    want = duck.sql(ORACLES[name])
    assert sorted(got.columns) == sorted(want.columns)
    columns = sorted(got.columns)
    mine = sorted(tuple(plain(r[c]) for c in columns) for r in got.collect())
    theirs = sorted(tuple(plain(dict(zip(want.columns, r))[c]) for c in columns) for r in want.fetchall())
    assert mine == theirs
    spark.catalog.clearCache()


def test_percentile_comparators_search_once_for_all_fractions(spark, monkeypatch):
    asked, exact = [], percentile.exact
    monkeypatch.setattr(percentile, "exact", lambda runs, fractions, *more: asked.append(len(fractions)) or exact(runs, fractions, *more))
    assert QUERIES["percentile_comparators"](spark, SMALL).count() == 5 and asked == [5]


def test_worked_example_reads_the_events(spark, tmp_path):
    table(spark, SMALL, "events").where("event_id < 28").write.parquet(str(tmp_path / "events.parquet"))
    got = sorted(QUERIES["worked_example_padded"](spark, str(tmp_path)).collect(), reverse=True)
    assert [r.stride for r in got] == [8, 4, 2, 1] and [sum(r[1:5]) for r in got] == [0, 8, 12, 14]


def test_stream_fed_runs(spark, tmp_path):
    key = SortKey.of("value")
    events = table(spark, SMALL, "events")
    source = str(tmp_path / "in")
    events.repartition(4).write.parquet(source)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(source)
    streaming.ingest_runs(stream, key, str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    held = streaming.stream_runs(spark, str(tmp_path / "out"), key)
    assert held.total == events.count() and len(held.sizes) == 4
    ranks = [100, 500]
    rows = lambda df: sorted((r.target_id, r.run_id, r.cut_pos) for r in df.collect())
    assert rows(cuts.at_ranks(held, ranks, "general")) == rows(cuts.by_rank(held, ranks))
    got = streaming.run_percentile(spark, str(tmp_path / "out"), key, [Fraction(9, 10)]).first()
    assert got["value"] == events.selectExpr("percentile_disc(0.9) WITHIN GROUP (ORDER BY value)").first()[0]
    streaming.add_run(events.limit(5), 0, key, str(tmp_path / "out"))  # replayed batch
    assert streaming.stream_runs(spark, str(tmp_path / "out"), key).total == events.count()
    assert streaming.compact(spark, str(tmp_path / "out"), key, 2, most=3)
    after = streaming.stream_runs(spark, str(tmp_path / "out"), key)
    assert after.total == events.count() and len(after.sizes) == 2
    assert rows(cuts.at_ranks(after, ranks, "bracket")) == rows(cuts.by_rank(after, ranks))


def test_windowed_percentile_of_a_stream(spark, tmp_path):
    events = table(spark, SMALL, "events")
    events.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    found = streaming.windowed_percentile(stream, "ts", "value", 0.5, "1 day")
    query = found.writeStream.format("memory").queryName("wp").outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination()
    got = {r.start: r.key for r in spark.table("wp").collect()}
    want = {r.start: r.key for r in streaming.windowed_percentile(events, "ts", "value", 0.5, "1 day").collect()}
    assert got == want
    for more in ({"slide": "12 hours"}, {"session": "1 hour"}):
        assert streaming.windowed_percentile(events, "ts", "value", 0.5, "1 day", **more).agg(F.count("*")).first()[0] > 0
