"""Functions for SQL: ladders, keys and rates, an aggregate that merges ladders, and a table function that routes."""

from __future__ import annotations


import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, IntegerType, LongType, StringType, StructField, StructType

from ..operators import loop
from ..operators.ladders import front_of  # noqa: F401


def route_rate(key: Column) -> Column:
    """What a unit becomes along a route of this key."""
    return F.exp(-key / 1e6)


def route_key(gids: Column, fronts: Column) -> Column:
    """Sum of front weights over a route's ladders, ``fronts`` being a map; null if one is not in it."""
    return F.aggregate(gids, F.lit(0).cast("long"), lambda total, g: total + F.try_element_at(fronts, g))


@pandas_udf(ArrayType(StructType([StructField("w", LongType()), StructField("c", LongType())])))
def merge_ladders(levels: pd.Series) -> list:
    """Aggregate: one ladder of many, levels of equal weight together."""
    total: dict[int, int] = {}
    for ladder in levels:
        for x in ladder if ladder is not None else ():
            total[int(x["w"])] = total.get(int(x["w"]), 0) + int(x["c"])
    return [{"w": w, "c": c} for w, c in sorted(total.items())]


@pandas_udf(LongType())
def fill_ladder(levels: pd.Series, consumed: pd.Series, amount: pd.Series) -> pd.Series:
    """What a ladder can still give of an amount after some was consumed."""
    depth = np.array([sum(int(x["c"]) for x in v) if v is not None else 0 for v in levels], dtype=np.int64)
    return pd.Series(np.maximum(0, np.minimum(depth - consumed.to_numpy(dtype=np.int64), amount.to_numpy(dtype=np.int64))))


@udtf(returnType=StructType([StructField(x, IntegerType()) for x in ("step", "u", "v")]))
class ExplodeRoute:
    """The hops of a route given by its vertices."""

    def eval(self, vertices):
        for i, (u, v) in enumerate(zip(vertices, vertices[1:])):
            yield i + 1, u, v


@udtf(returnType=StructType([StructField("step", IntegerType()), StructField("path", StringType()), StructField("amount", LongType()), StructField("key", LongType())]))
class RouteQuery:
    """route_query(TABLE(levels) WITH SINGLE PARTITION, s, t, q, hops): the fills of one query over levels (u, v, w, c)."""

    def __init__(self):
        self.ladders: dict[tuple[int, int], list[tuple[int, int]]] = {}
        self.ask = None

    def eval(self, level, s: int, t: int, q: int, hops: int):
        self.ask = (s, t, q, hops)
        self.ladders.setdefault((level["u"], level["v"]), []).append((level["w"], level["c"]))

    def terminate(self):
        if self.ask is None:
            return
        s, t, q, most = self.ask
        ends = sorted(self.ladders)
        place = {e: i for i, e in enumerate(ends)}
        paths, frontier = [], [(s,)]
        for _ in range(most):
            grown = [(*p, v) for p in frontier for u, v in ends if u == p[-1] and v not in p]
            paths += sorted(p for p in grown if p[-1] == t)
            frontier = [p for p in grown if p[-1] != t]
        if not paths:
            return
        hops = np.array([[place[e] for e in zip(p, p[1:])] + [len(ends)] * (most + 1 - len(p)) for p in paths], dtype=np.int32)
        steps = [sorted(self.ladders[e]) for e in ends]
        book = loop.Book([[w for w, _ in x] for x in steps], [[c for _, c in x] for x in steps])
        for fill in loop.routed(book, hops, q, 64, 20):
            yield fill[0], "-".join(map(str, paths[fill[2]])), fill[3], fill[4]


def register_all(spark: SparkSession) -> None:
    """The functions under their SQL names."""
    spark.udf.register("merge_ladders", merge_ladders)
    spark.udf.register("fill_ladder", fill_ladder)
    spark.udtf.register("explode_route", ExplodeRoute)
    spark.udtf.register("route_query", RouteQuery)
