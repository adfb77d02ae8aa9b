"""Pairs of few bytes and very many routes: made in several tasks, filled once, and found again by their ladders."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tierflow.operators import engine, loop, measures, routes

FULL = [(u, v, 10 + u + 2 * v, 5) for u in range(7) for v in range(7) if u != v]


def _asked(spark):
    return spark.createDataFrame([(i, 0, t, 7) for i, t in enumerate(range(1, 7))], "query_id long, s int, t int, q long")


def test_numbers_are_those_of_all_routes():
    hops = np.array([[0, 9, 9], [1, 2, 9], [1, 3, 9], [1, 2, 4], [5, 2, 4]], dtype=np.int32)
    found = loop.Numbers(hops, 9)
    for i, row in enumerate(hops):
        assert found[tuple(loop.ladders_of(row, 9))] == i
    for none in ((1,), (0, 2), (1, 2, 4, 5), (7,)):
        with pytest.raises(KeyError):
            found[none]


def test_routes_are_made_in_several_tasks(spark):
    pairs = spark.createDataFrame(FULL, "u int, v int, w long, c long").select("u", "v")
    found = routes.enumerate_routes(pairs, _asked(spark), 3)
    assert found.select(F.spark_partition_id()).distinct().count() > 1
    # in a full graph: the direct one, one per vertex between, one per ordered two of them
    got = found.groupBy("t").agg(F.count("*").alias("n"), F.max("route_id").alias("last")).collect()
    assert [(r["n"], r["last"]) for r in got] == [(1 + 5 + 5 * 4,) * 2] * 6


def test_outputs_fill_once(spark):
    lv = spark.createDataFrame(FULL, "u int, v int, w long, c long").withColumn("n", F.lit(1).cast("long"))
    asked = engine.specs(_asked(spark), "full_rerank").unionAll(engine.specs(_asked(spark), "depth_first")).unionAll(engine.specs(_asked(spark).filter("t < 6"), "direct_only"))
    out = measures.output_ratio(engine.with_output(engine.route_many(lv, asked)))
    assert out._jdf.queryExecution().executedPlan().toString().count("FlatMapCoGroupsInArrow") == 1
    rows = out.collect()
    assert len(rows) == 17 and all(r["ratio"] == 100 for r in rows if r["method"] != "direct_only") and all(r["ratio"] <= 100 for r in rows)


def test_outputs_without_the_reference_are_left_out(spark):
    fills = spark.createDataFrame([(1, 2, "full_rerank", 3, 2.0), (1, 2, "banded", 3, 1.0), (1, 3, "banded", 3, 1.0)], "s int, t int, method string, amount long, out double")
    assert {(r["t"], r["method"], r["ratio"]) for r in measures.output_ratio(fills).collect()} == {(2, "full_rerank", 100.0), (2, "banded", 50.0)}
