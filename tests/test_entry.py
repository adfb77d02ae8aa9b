import duckdb
import pytest

import __spark_entry__ as entry

DIR = "/root/testdata/sf0.001"


def rows(columns, data):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(r[i] for i in order) for r in data), key=str)


@pytest.mark.parametrize("name", ["graph_levels_n", "ladder_steps", "graph_stats", "query_set", "route_prices", "affected_per_ladder", "fills_two_set", "fills_banded", "fills_adaptive"])
def test_query_is_its_sql(spark, name):
    con = duckdb.connect()
    for t in ("lineitem", "orders", "customer", "supplier", "part"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    got = entry.queries()[name](spark, DIR)
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got.columns, [tuple(r) for r in got.collect()]) == rows(want.columns, want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).columns == ["step", "route_id", "amount", "key"]
