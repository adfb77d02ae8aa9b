"""Ladders: the levels of a pair by rising weight, with running volume. A ladder's state is the volume consumed so far."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def gid(u: Column, v: Column) -> Column:
    """A ladder's id: both ends in one number, so no ranking over all pairs is needed."""
    return u.cast("long") * F.lit(1 << 31) + v.cast("long")


def stepped(levels: DataFrame) -> DataFrame:
    """``levels`` with gid, place in the ladder (from 1) and running volume ``cum``."""
    up = Window.partitionBy("u", "v").orderBy("w")
    return levels.select(gid(F.col("u"), F.col("v")).alias("gid"), "u", "v", "w", "c", F.row_number().over(up).alias("place"), F.sum("c").over(up.rowsBetween(Window.unboundedPreceding, 0)).alias("cum"))


def ladders(levels: DataFrame, demand: int | None = None) -> DataFrame:
    """(gid, u, v, w[], c[]). A demand keeps the levels it can reach: a ladder never gives more than it."""
    steps = stepped(levels)
    if demand is not None:
        steps = steps.filter(F.col("cum") - F.col("c") <= demand)
    packed = steps.groupBy("gid", "u", "v").agg(F.array_sort(F.collect_list(F.struct("w", "c"))).alias("levels"))
    return packed.select("gid", "u", "v", F.col("levels.w").alias("w"), F.col("levels.c").alias("c"))


def front(levels: DataFrame, consumed: DataFrame | None = None) -> DataFrame:
    """(gid, u, v, w, residual, place): the first level that ``consumed`` (gid, consumed) leaves volume in."""
    steps = stepped(levels)
    taken = F.lit(0).cast("long")
    if consumed is not None:
        steps, taken = steps.join(consumed, "gid", "left"), F.coalesce("consumed", F.lit(0))
    live = steps.filter((F.col("cum") > taken) & (F.col("cum") - F.col("c") <= taken))
    return live.select("gid", "u", "v", "w", (F.col("cum") - taken).alias("residual"), "place")


def skewed(levels: DataFrame, beta: float = 1.0) -> DataFrame:
    """``levels`` with volumes that shrink along each ladder, by place to the power of ``beta``: liquidity near the front."""
    steps = stepped(levels)
    return steps.select("u", "v", "w", F.ceil(F.col("c") / F.pow(F.col("place").cast("double"), F.lit(beta))).cast("long").alias("c"), F.lit(1).cast("long").alias("n"))


def front_of(steps: Column, consumed: Column) -> Column:
    """The first step that ``consumed`` leaves volume in, of an array of structs with ``cum``; null if none does."""
    return F.try_element_at(F.filter(steps, lambda x: x["cum"] > consumed), F.lit(1))
