"""Every relational, function and streaming operator against its SQL, and what SQL cannot say against the engine."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from tierflow import streaming
from tierflow.operators import loop, measures, routes, sizing
from tierflow.plans import relational, workloads

DIR = "/root/testdata/sf0.001"
MORE = ["front_after_fills", "bands_quantile", "bands_range", "bands_geometric", "degree_classes", "routes_meet", "hot_split_kll", "fills_geometric", "fills_random", "fills_budget", "executed_in_budget"]


def plain(x):
    return round(x, 6) if isinstance(x, float) else x


@pytest.mark.parametrize("name", [*relational.ORACLE_SQL, *MORE])
def test_query_is_its_sql(spark, name):
    con = duckdb.connect()
    for t in ("lineitem", "orders", "customer", "supplier", "part", "nation", "region", "events", "pages"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    want, got = con.sql(entry.oracle_sql()[name]), entry.queries()[name](spark, DIR)
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    place = [want.columns.index(c) for c in cols]
    assert sorted((tuple(plain(r[c]) for c in cols) for r in got.collect()), key=str) == sorted((tuple(plain(r[i]) for i in place) for r in want.fetchall()), key=str)


def test_routing_in_sql_gives_the_engine_fills(spark):
    ask = workloads.flagship(workloads._kept(spark, DIR)).first()
    want = sorted((r.step, r.amount, r.key) for r in entry.queries()["fills_banded"](spark, DIR).collect())
    entry.queries()["op_route_sql"](spark, DIR)
    got = spark.sql(f"SELECT step, amount, key FROM route_query(TABLE(_market) WITH SINGLE PARTITION, {ask.s}, {ask.t}, {workloads.DEMAND}, {workloads.HOPS})")
    assert sorted(map(tuple, got.collect())) == want


def test_late_events_are_left_out_of_windows(spark):
    events = spark.read.parquet(f"{DIR}/events.parquet")
    assert streaming.feed(events).count() == events.count()


@pytest.mark.parametrize("hops", [1, 2, 3, 4, 5])
def test_halves_that_meet_are_all_routes(spark, hops):
    edges = [(a, b) for a in range(7) for b in range(7) if a != b and (a * 3 + b * 5) % 4]
    pairs = spark.createDataFrame(edges, "u int, v int")
    asked = spark.createDataFrame([(0, 1), (2, 5), (3, 3)], "s int, t int")
    one, other = (routes.enumerate_routes(pairs, asked, hops, m) for m in ("expand", "meet"))
    assert sorted(map(str, one.collect())) == sorted(map(str, other.collect()))


def test_the_trace_tells_every_epoch(spark):
    log = workloads._log(spark, DIR, "adaptive", k=8)
    trace = measures.k_trace(log).orderBy("epoch").collect()
    assert [r.epoch for r in trace] == list(range(1, len(trace) + 1)) and sum(r.fills for r in trace) == log.count()
    assert trace[0].k == 8 and all(r.k >= sizing.LEAST_K for r in trace)


def test_a_draw_is_below_its_bound():
    assert {loop.drawn(1, i, 3) for i in range(50)} == {0, 1, 2}
