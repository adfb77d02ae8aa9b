"""Split-route queries over a graph of levels: one task runs a pair's fills, all pairs at once.

Specs are rows (spec_id, s, t, q, max_hops, method, k, bands, policy, budget); many specs
of one pair share its candidates, which are written once. Ladders reach a task cut to the pair's largest
demand, which no ladder can exceed, so what a task holds does not grow with the
levels behind it. Pairs that a path method is asked for get all ladders within reach.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import stored
from . import ladders, loop, routes

SPEC = "spec_id long, s int, t int, q long, max_hops int, method string, k int, bands int, policy string, budget int"
FILLS = "spec_id long, method string, s int, t int, step int, epoch int, route_id long, hops int, amount long, key long, k int, admitted int, priced long, opens int, touched int"
COLUMNS = [x.split()[0] for x in FILLS.split(", ")]
ABLATIONS = {"banded": {}, "geometric": {"rule": "geometric"}, "no_incidence": {"incidence": False}, "eager_bottleneck": {"lazy": False}}
METHODS = ("two_set", *ABLATIONS, "adaptive", "full_rerank", "random", "single_route", "direct_only", *loop.FINDERS)


def specs(queries: DataFrame, method: str = "adaptive", k: int = 160, bands: int = 100, policy: str = "fixed", max_hops: int = 3, budget: int | None = None) -> DataFrame:
    """Specs for ``queries`` (query_id, s, t, q). A ``budget`` ends a query after so many fills."""
    if method not in METHODS:
        raise ValueError(f"method {method!r} is none of {METHODS}")
    return queries.select(
        F.col("query_id").cast("long").alias("spec_id"), F.col("s").cast("int").alias("s"), F.col("t").cast("int").alias("t"), F.col("q").cast("long").alias("q"),
        F.lit(max_hops).alias("max_hops"), F.lit(method).alias("method"), F.lit(k).alias("k"), F.lit(bands).alias("bands"), F.lit(policy).alias("policy"), F.lit(budget).cast("int").alias("budget"),
    )


def _fills(spec: dict, hops: np.ndarray, lengths: np.ndarray, names: list, weights: list, volumes: list) -> Iterator[tuple]:
    n = int(np.searchsorted(lengths, spec["max_hops"], side="right"))  # routes come by hops
    book, hops, q, method, k = loop.Book(weights, volumes), hops[:n], spec["q"], spec["method"], spec["k"]
    if method == "full_rerank":
        return loop.rerank(book, hops, q)
    if method == "two_set":
        return loop.routed(book, hops, q, k, 1, spec["policy"])
    if method in ABLATIONS:
        return loop.routed(book, hops, q, k, spec["bands"], spec["policy"], **ABLATIONS[method])
    if method == "adaptive":
        return loop.routed(book, hops, q, k, spec["bands"], "weighed" if spec["policy"] == "fixed" else spec["policy"])
    if method == "random":
        return loop.sampled(book, hops, q, seed=spec["spec_id"] + 1)
    if method in ("single_route", "direct_only"):
        return loop.single(book, hops, q, method == "direct_only")
    return loop.searched(book, loop.Graph([(g >> 31, g & 0x7FFFFFFF) for g in names]), method, spec["s"], spec["t"], spec["max_hops"], q, loop.Numbers(hops, len(names)))


def _pair(left: pa.Table, right: pa.Table) -> pa.Table:
    rows: list[tuple] = []
    if left.num_rows and right.num_rows:
        left = left.sort_by("route_id")
        (given,) = right.to_pylist()
        ladder = sorted(given["ladders"], key=lambda x: x["gid"])
        names = [x["gid"] for x in ladder]
        paths = left.column("vertices").combine_chunks()
        lengths = left.column("hops").to_numpy()
        flat, first = paths.values.to_numpy().astype(np.int64), paths.offsets.to_numpy()[:-1]
        sorted_names = np.array(names, dtype=np.int64)
        hops = np.full((len(lengths), int(lengths.max())), len(names), dtype=np.int32)
        for j in range(hops.shape[1]):
            has = np.flatnonzero(lengths > j)
            at = first[has] + j
            hops[has, j] = np.searchsorted(sorted_names, (flat[at] << 31) + flat[at + 1])
        for spec in sorted(given["specs"], key=lambda x: x["spec_id"]):
            log = _fills(spec, hops, lengths, names, [x["w"] for x in ladder], [x["c"] for x in ladder])
            for step, epoch, r, amount, key, k, admitted, priced, opens, touched in islice(log, spec["budget"]):
                rows.append((spec["spec_id"], spec["method"], spec["s"], spec["t"], step, epoch, r + 1, int(lengths[r]), amount, key, k, admitted, priced, opens, touched))
    kinds = [pa.int64(), pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int32()]
    return pa.table([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * len(kinds), kinds)], names=COLUMNS)


def route_many(levels: DataFrame, asked: DataFrame, max_hops: int = 3, method: str = "expand") -> DataFrame:
    """The fill log of all specs: one row per fill, ``key`` the route's weight when it was filled.

    A pair of equal ends, without a route or with no demand has no rows; a demand
    beyond all depth is filled in part. ``opens`` marks the first fill of an epoch, whose
    ``priced`` is the candidates read for it. ``max_hops`` bounds the candidates, a spec's own those it uses.
    """
    pairs = levels.select("u", "v").distinct()
    candidates = stored(routes.enumerate_routes(pairs, asked, max_hops, method))
    demand = asked.groupBy("s", "t").agg(F.max("q").alias("most"), F.collect_list(F.struct("spec_id", "s", "t", "q", "max_hops", "method", "k", "bands", "policy", "budget")).alias("specs"))
    # the path methods search the graph, dead ends too; without any of them the filter is false in the plan and the branch goes
    searched = routes.within_reach(pairs, asked.filter(F.col("method").isin(*loop.FINDERS)), max_hops)
    needed = routes.hops_of(candidates).select("s", "t", "gid").union(searched).distinct().join(demand.select("s", "t", "most"), ["s", "t"])
    steps = ladders.stepped(levels).select("gid", "w", "c", "cum")
    reach = needed.join(steps, "gid").filter(F.col("cum") - F.col("c") <= F.col("most"))
    per = reach.groupBy("s", "t", "gid").agg(F.array_sort(F.collect_list(F.struct("w", "c"))).alias("x"))
    books = per.groupBy("s", "t").agg(F.collect_list(F.struct("gid", F.col("x.w").alias("w"), F.col("x.c").alias("c"))).alias("ladders")).join(demand.drop("most"), ["s", "t"])
    books = books.select(F.col("s").alias("from"), F.col("t").alias("to"), "ladders", "specs")
    # pairs are few and heavy, so their tasks are not joined by how few bytes they read
    n = routes.spread(asked)
    return candidates.repartition(n, "s", "t").groupBy("s", "t").cogroup(books.repartition(n, "from", "to").groupBy("from", "to")).applyInArrow(_pair, FILLS)


def with_output(fills: DataFrame) -> DataFrame:
    return fills.withColumn("out", F.col("amount") * F.exp(-F.col("key") / 1e6))
