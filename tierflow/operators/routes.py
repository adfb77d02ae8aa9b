"""Candidate routes: simple paths of bounded length over the pairs that have a ladder, and their prices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .ladders import gid


def enumerate_routes(pairs: DataFrame, asked: DataFrame, max_hops: int = 3, method: str = "expand") -> DataFrame:
    """(s, t, route_id, hops, vertices) for the distinct (s, t) of ``asked``, ``pairs`` being (u, v).

    ``expand`` takes one join per hop; the last hop is joined on both ends. ``meet``
    joins halves from both ends at their middle vertex, so that no join is wider than
    half the hops reach, which is what a graph of many vertices with a hub asks for.
    Route ids count from 1 by hops, then vertices.
    """
    ends = asked.select("s", "t").distinct().filter("s <> t")
    ends = ends.repartition(spread(asked), "s", "t")  # few pairs become very many routes, which one task would make otherwise
    found = (_met if method == "meet" else _expanded)(pairs, ends, max_hops)
    order = Window.partitionBy("s", "t").orderBy("hops", "vertices")
    return found.select("s", "t", F.row_number().over(order).cast("long").alias("route_id"), "hops", "vertices")


def spread(df: DataFrame) -> int:
    """Partitions for pairs: several a core, so that heavy ones level out."""
    return 4 * df.sparkSession.sparkContext.defaultParallelism


def _expanded(pairs: DataFrame, ends: DataFrame, max_hops: int) -> DataFrame:
    path = ends.select("s", "t", F.array("s").alias("vertices"), F.col("s").alias("at"))
    found = None
    for hop in range(max_hops):
        done = path.join(pairs, (F.col("at") == pairs.u) & (F.col("t") == pairs.v)).select("s", "t", F.lit(hop + 1).alias("hops"), F.concat("vertices", F.array("v")).alias("vertices"))
        found = done if found is None else found.union(done)
        if hop + 1 < max_hops:
            path = path.join(pairs, F.col("at") == pairs.u).filter((F.col("v") != F.col("t")) & ~F.array_contains("vertices", F.col("v")))
            path = path.select("s", "t", F.concat("vertices", F.array("v")).alias("vertices"), F.col("v").alias("at"))
    return found


def _met(pairs: DataFrame, ends: DataFrame, max_hops: int) -> DataFrame:
    fore = {0: ends.select("s", "t", F.array("s").alias("front"), F.col("s").alias("mid"))}
    back = {0: ends.select("s", "t", F.array("t").alias("tail"), F.col("t").alias("mid"))}
    for h in range(1, (max_hops + 1) // 2 + 1):
        fore[h] = fore[h - 1].join(pairs, F.col("mid") == pairs.u).filter(~F.array_contains("front", F.col("v")) & ((F.col("v") != F.col("t")) | F.lit(h == 1))).select("s", "t", F.concat("front", F.array("v")).alias("front"), F.col("v").alias("mid"))
    for h in range(1, max_hops // 2 + 1):
        back[h] = back[h - 1].join(pairs, F.col("mid") == pairs.v).filter(~F.array_contains("tail", F.col("u")) & (F.col("u") != F.col("s"))).select("s", "t", F.concat(F.array("u"), "tail").alias("tail"), F.col("u").alias("mid"))
    found = None
    for h in range(1, max_hops + 1):
        a, b = fore[(h + 1) // 2], back[h // 2]
        both = a.join(b, ["s", "t", "mid"]).filter(F.size(F.array_intersect("front", "tail")) == 1)  # they share the middle alone
        both = both.select("s", "t", F.lit(h).alias("hops"), F.concat("front", F.slice("tail", 2, max_hops + 1)).alias("vertices"))
        found = both if found is None else found.union(both)
    return found


def hops_of(routes: DataFrame) -> DataFrame:
    """One row per hop: (s, t, route_id, gid)."""
    ends = F.arrays_zip(F.slice("vertices", F.lit(1), F.col("hops")).alias("a"), F.slice("vertices", F.lit(2), F.col("hops")).alias("b"))
    return routes.select("s", "t", "route_id", F.explode(ends).alias("e")).select("s", "t", "route_id", gid(F.col("e.a"), F.col("e.b")).alias("gid"))


def within_reach(pairs: DataFrame, ends: DataFrame, max_hops: int) -> DataFrame:
    """(s, t, gid) of the ladders a walk of at most ``max_hops`` from s can take before it meets t, dead ends included."""
    at = ends.select("s", "t").distinct().filter("s <> t").withColumn("at", F.col("s"))
    seen = at
    for _ in range(max_hops - 1):
        at = at.join(pairs, F.col("at") == pairs.u).filter("v <> t AND v <> s").select("s", "t", F.col("v").alias("at")).distinct()
        seen = seen.union(at)
    return seen.distinct().join(pairs, F.col("at") == pairs.u).filter("v <> s").select("s", "t", gid(F.col("u"), F.col("v")).alias("gid"))


def price_routes(routes: DataFrame, fronts: DataFrame) -> DataFrame:
    """``routes`` with key (sum of front weights) and bottleneck; a route over an empty ladder is infeasible and left out."""
    priced = hops_of(routes).join(fronts.select("gid", "w", "residual"), "gid").groupBy("s", "t", "route_id").agg(F.sum("w").alias("key"), F.min("residual").alias("bottleneck"), F.count("*").alias("live"))
    return routes.join(priced, ["s", "t", "route_id"]).filter("live = hops").drop("live")


def hot_split(priced: DataFrame, k: int, threshold: str = "exact") -> DataFrame:
    """``priced`` with place by (key, route_id) and whether it is among the k least.

    ``kll`` takes a cut near the k-th key from a mergeable sketch first, so that only
    about k routes per pair are ranked; where the cut leaves fewer than k, all are. Routes beyond it have no place.
    """
    order = Window.partitionBy("s", "t").orderBy("key", "route_id")
    if threshold == "exact":
        return priced.withColumn("place", F.row_number().over(order)).withColumn("hot", F.col("place") <= k)
    cuts = priced.groupBy("s", "t").agg(F.expr("kll_sketch_agg_bigint(key)").alias("sketch"), F.count("*").alias("n"))
    # the sketch answers fixed ranks only: the least one that surely holds k
    ranks = [0.01, 0.02, 0.05, 0.1, 0.2, 0.5, 1.0]
    cut = F.lit(None).cast("long")
    for rank in reversed(ranks):
        cut = F.when(F.lit(rank) * F.col("n") >= 1.2 * k + 0.02 * F.col("n"), F.expr(f"kll_sketch_get_quantile_bigint(sketch, {rank}D)")).otherwise(cut)
    cuts = cuts.select("s", "t", cut.alias("cut"))
    near = priced.join(cuts, ["s", "t"])
    enough = near.filter("key <= cut").groupBy("s", "t").agg(F.count("*").alias("below"))
    near = near.join(enough, ["s", "t"], "left")
    inside = F.col("cut").isNull() | (F.col("key") <= F.col("cut")) | (F.coalesce("below", F.lit(0)) < k)
    placed = near.filter(inside).withColumn("place", F.row_number().over(order)).unionByName(near.filter(~inside).withColumn("place", F.lit(None).cast("int")))
    return placed.withColumn("hot", F.coalesce(F.col("place") <= k, F.lit(False))).drop("cut", "below")


def banded(priced: DataFrame, bands: int, rule: str = "rank", first: int = 16) -> DataFrame:
    """``priced`` with its band, from 1, by (key, route_id): equal counts (``rank``), equal shares with ties together (``quantile``), equal ranges of weight (``range``), or counts that double from ``first`` on (``geometric``)."""
    pair, order = Window.partitionBy("s", "t"), Window.partitionBy("s", "t").orderBy("key", "route_id")
    if rule == "rank":
        band = F.ntile(bands).over(order)
    elif rule == "quantile":
        band = F.floor((F.rank().over(pair.orderBy("key")) - 1) * bands / F.count("*").over(pair)) + 1
    elif rule == "range":
        low, high = F.min("key").over(pair), F.max("key").over(pair)
        band = F.floor((F.col("key") - low) * bands / (high - low + 1)) + 1
    elif rule == "geometric":
        doubled = F.lit(0)
        for b in range(1, bands):
            doubled = doubled + (F.row_number().over(order) > first * ((1 << b) - 1)).cast("int")
        band = doubled + 1
    else:
        raise ValueError(f"rule {rule!r} is unknown")
    return priced.withColumn("band", band.cast("int"))
