"""Small fixtures for operators whose edge cases the given tables do not hold."""

import pytest
from pyspark.sql import functions as F

from railimpact.operators import announcements, impact, network
from railimpact.queries import QUERIES

SF = "/root/testdata/sf0.001"


def links(spark, pairs):
    return spark.createDataFrame([x for u, v in pairs for x in ((u, v), (v, u))], "u long, v long")


def test_parser_keeps_announcements_only(spark):
    text = spark.createDataFrame([("[3] 1995-03-15 07:30 line 0+2 closed for 90 min",), ("all trains run",), ("",), (None,)], "line_text string")
    assert [tuple(r) for r in announcements.parsed(text).collect()] == [(3, 73, 15, 90, "0+2")]


def test_shortest_path_takes_the_least_of_equal_lengths(spark):
    net = links(spark, [(1, 2), (1, 3), (2, 4), (3, 4), (4, 5)])
    hops = network.hop_distances(net.withColumn("event_id", F.lit(0))).select("o", "d", "hops")
    found = {(r.o, r.d): r.path for r in network.shortest_paths(net, hops, 4).collect()}
    assert found[1, 4] == [1, 2, 4] and found[1, 5] == [1, 2, 4, 5] and found[5, 1] == [5, 4, 2, 1]
    assert len(found) == 20


def test_stretches(spark):
    removed = spark.createDataFrame([(1, 1, 2), (1, 2, 3), (1, 7, 8), (2, 1, 2)], "event_id int, u long, v long")
    assert {tuple(r) for r in network.stretch_components(removed).collect()} == {(1, 3, 2), (2, 1, 1)}


def test_mean_minutes_ignores_order_and_nulls(spark):
    t = spark.createDataFrame([(1, 0.1), (1, 0.2), (1, None), (2, None)], "k int, minutes double")
    assert {tuple(r) for r in t.groupBy("k").agg(impact.mean_minutes()).collect()} == {(1, 0.15), (2, None)}


def test_working_days_of_a_lookback(spark):
    e = spark.createDataFrame([(1, 3), (2, 14)], "event_id int, day int")
    assert {tuple(r) for r in impact.working_days_before(e).collect()} == {(1, 2), (2, 10)}


def test_approximate_aggregates_stay_within_bounds(spark):
    exact = {r.o_orderpriority: r.users for r in QUERIES["agg_distinct"](spark, SF).collect()}
    near = {r.o_orderpriority: r.users for r in QUERIES["agg_approx_distinct"](spark, SF).collect()}
    assert all(abs(near[k] - n) <= 0.08 * n for k, n in exact.items())
    exact = {r.event_type: r.median for r in QUERIES["agg_percentile"](spark, SF).collect()}
    near = {r.event_type: r.median for r in QUERIES["agg_percentile_approx"](spark, SF).collect()}
    assert all(abs(near[k] - m) <= 0.02 * m + 0.1 for k, m in exact.items())


def test_frontier_holds_no_level_in_its_plan(spark):
    ring = links(spark, [(i, (i + 1) % 24) for i in range(24)]).withColumn("event_id", F.lit(1))
    found = network.hop_distances_frontier(ring, 14)
    assert "Join" not in found._jdf.queryExecution().toString()
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, network.hop_distances(ring).collect()))


@pytest.mark.parametrize("name,table", [("gen_sequence", "events.parquet"), ("major_events", "events.parquet"), ("inline_values", "lineitem.parquet")])
def test_query_reads_a_given_table(spark, name, table):
    assert [f.split("/")[-1] for f in QUERIES[name](spark, SF).inputFiles()] == [table]
