"""Exact top-k against brute force in unbounded integers."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from tierflow.llm import exact_topk


def brute(rows, every, k=5):
    sound = [(i, [math.floor(256 * x) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = set()
    for i in sorted({i for i, _ in sound if i % every == 0}):
        v = min(v for j, v in sound if j == i)
        scored = sorted((-max(-(2**63) + 2, min(2**63 - 1, sum(a * b for a, b in zip(v, w)))), j) for j, w in sound if j != i and len(w) == len(v))
        out |= {(i, r + 1, j, -x) for r, (x, j) in enumerate(scored[:k])}
    return out


def check(spark, rows, every=5, k=5, kind="array<double>"):
    df = spark.createDataFrame([(i, v, "x") for i, v in rows], f"vec_id long, embedding {kind}, score string")
    got = [tuple(r) for r in exact_topk.top_k(df, F.col("vec_id") % every == 0, k).collect()]
    assert len(got) == len(set(got))
    assert set(got) == brute(rows, every, k)


def test_odd_rows(spark):
    draw = np.random.default_rng(1)
    rows = [(i, draw.normal(size=6).tolist()) for i in range(60)]
    rows += [(100, None), (101, [1.0, None]), (102, [float("nan")] * 6), (103, [float("inf")] * 6), (None, [0.5] * 6), (105, []), (110, []), (115, [0.25]), (120, rows[0][1]), (121, rows[0][1]), (122, rows[0][1])]
    check(spark, rows)


@pytest.mark.parametrize("size", [300_000.0, 2.0**40, 2.0**100])
def test_large_components_are_exact(spark, size):
    draw = np.random.default_rng(2)
    rows = [(i, (draw.normal(size=128) * (size if i % 3 else 1)).tolist()) for i in range(40)]
    check(spark, rows)


def test_ties_and_few_candidates(spark):
    check(spark, [(i, [1.0, 0.0]) for i in range(12)], every=4, k=5)
    check(spark, [(0, [1.0]), (5, [2.0]), (7, [-3.0])])
    empty = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert exact_topk.top_k(empty, F.col("vec_id") % 5 == 0).count() == 0


def test_repeated_queries_are_not_broadcast(spark):
    blocks = "n int, dim int, ids binary, values binary"
    data, asked = spark.createDataFrame([(1, 1, bytes(8), bytes(8))], blocks), spark.createDataFrame([(1, 1, bytes(8), bytes(8))], blocks)
    pairs = exact_topk._pairs(data, asked, 500)
    assert pairs.count() == 1
    assert "Broadcast" not in pairs._jdf.queryExecution().executedPlan().toString()


def test_full_groups_hold_their_blocks_however_many_there_are():
    assert [exact_topk._groups(n) for n in (0, 1, 13, 200)] == [1, 1, 4, 52]
    assert all(n / exact_topk._groups(n) > exact_topk.GROUP_BLOCKS - 1 for n in (1024, 4000, 100_000))


def test_blocks_of_many_slices(spark):
    draw = np.random.default_rng(4)
    rows = [(i, draw.normal(size=3).round(1).tolist()) for i in range(900)]  # many ties
    check(spark, rows, every=30, k=5)
