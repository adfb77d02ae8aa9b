"""The workloads without SQL of their own: what they share with the reference loop is checked against it."""

from collections import Counter, defaultdict
from functools import cache

import duckdb
import pytest

import __spark_entry__ as entry
from tierflow.operators import engine
from tierflow.plans import oracles, workloads
from tierflow.sources.tables import stored

DIR = "/root/testdata/sf0.001"


@cache
def reference(q):
    """(fills, routes, executed, output) of the flagship pair, by SQL."""
    con = duckdb.connect()
    for t in ("lineitem", "orders", "customer", "supplier", "part"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    return con.sql(f"SELECT count(*), count(DISTINCT route_id), CAST(sum(amount) AS BIGINT), round(sum(amount * exp(-key / 1e6)), 4) FROM ({oracles.loop(q=q)})").fetchall()[0]


@pytest.mark.parametrize("name", ["k_sweep", "band_sweep", "demand_sweep"])
def test_settings_change_the_work_and_not_the_fills(spark, name):
    for r in entry.queries()[name](spark, DIR).collect():
        q = int(r.setting[2:]) if name == "demand_sweep" else workloads.DEMAND
        want = reference(q)
        assert (r.fills, r.routes, r.executed) == want[:3] and abs(r.output - want[3]) < 1e-3


def test_exact_methods_reach_the_reference_on_every_pair(spark):
    rows = entry.queries()["method_outputs"](spark, DIR).collect()
    assert {r.method for r in rows} <= set(workloads.METHODS_COMPARED)
    exact = [r for r in rows if r.method in ("full_rerank", "two_set", "banded", "adaptive", "depth_first")]
    assert exact and all(r.ratio == 100 for r in exact)
    assert len({(r.s, r.t, r.executed, r.fills) for r in exact}) == len({(r.s, r.t) for r in exact})


def test_selection_shares_are_those_of_the_reference(spark):
    lv = workloads._kept(spark, DIR)
    log = engine.route_many(lv, engine.specs(stored(workloads.hub_pairs(lv)), "full_rerank"))
    won = defaultdict(Counter)
    for r in log.collect():
        won[r.spec_id][r.route_id] += 1
    want = {i: round(sum(sorted(c.values(), reverse=True)[:100]) / c.total(), 6) for i, c in won.items()}
    assert {r.spec_id: r.share for r in entry.queries()["selection_share"](spark, DIR).collect()} == want


def test_no_search_branch_without_a_path_method(spark):
    lv = workloads._kept(spark, DIR)
    plan = engine.route_many(lv, engine.specs(stored(workloads.flagship(lv)), "banded"))._jdf.queryExecution().optimizedPlan().toString()
    with_search = engine.route_many(lv, engine.specs(stored(workloads.flagship(lv)), "greedy_hops"))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") < with_search.count("Join")
