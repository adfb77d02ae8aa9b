"""Measures of graphs, candidates and fill logs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def graph_stats(levels: DataFrame) -> DataFrame:
    ends = levels.select(F.explode(F.array("u", "v")).alias("x"))
    degree = ends.groupBy("x").count().agg(F.count("*").alias("vertices"), F.max("count").alias("max_degree"))
    size = levels.agg(F.count("*").alias("levels"), F.count_distinct("u", "v").alias("pairs"))
    n = F.col("vertices") * (F.col("vertices") - 1)
    return size.crossJoin(degree).withColumns({"density_pairs": F.round(F.col("pairs") / n, 6), "density_levels": F.round(F.col("levels") / n, 6)})


def hubs(levels: DataFrame) -> DataFrame:
    """Vertices by incident lines: (vertex, lines, place)."""
    both = levels.select(F.col("u").alias("vertex"), "n").unionAll(levels.select(F.col("v").alias("vertex"), "n"))
    lines = both.groupBy("vertex").agg(F.sum("n").alias("lines"))
    return lines.orderBy(F.desc("lines"), "vertex")


def summary(fills: DataFrame) -> DataFrame:
    """Per spec: fills, routes used, executed amount, output, epochs, candidates read, utilization."""
    per = fills.groupBy("spec_id", "method", "s", "t").agg(
        F.count("*").alias("fills"), F.count_distinct("route_id").alias("routes"), F.sum("amount").alias("executed"),
        F.round(F.sum("out"), 4).alias("output"), F.max("epoch").alias("epochs"), F.sum(F.col("priced") * F.col("opens")).alias("priced"), F.sum(F.col("admitted") * F.col("opens")).alias("admitted"),
    )
    return per.withColumn("utilization", F.round(F.col("fills") / F.col("admitted"), 4)).drop("admitted")


def top_share(fills: DataFrame, top: int = 100) -> DataFrame:
    """Share of fills won by the most filled routes of each spec."""
    won = fills.groupBy("spec_id", "route_id").agg(F.count("*").alias("n"))
    place = F.row_number().over(Window.partitionBy("spec_id").orderBy(F.desc("n"), "route_id"))
    return won.withColumn("place", place).groupBy("spec_id").agg(F.round(F.sum(F.when(F.col("place") <= top, F.col("n")).otherwise(0)) / F.sum("n"), 6).alias("share"))


def dispersion(priced: DataFrame) -> DataFrame:
    """Spread of route quality per pair: 99th over 1st percentile of the rate, and the mean rate against the best."""
    rate = F.exp(-F.col("key") / 1e6)
    return priced.groupBy("s", "t").agg(
        F.round(F.percentile(rate, 0.99) / F.percentile(rate, 0.01), 6).alias("p99_p1"), F.round(F.avg(rate) / F.max(rate), 6).alias("mean_to_best"), F.count("*").alias("routes")
    )


def affected(hops: DataFrame) -> DataFrame:
    """Routes through every ladder."""
    return hops.groupBy("gid").agg(F.count("*").alias("routes"))


def depth_profile(levels: DataFrame, below: int = 3) -> DataFrame:
    return levels.agg(F.round(F.avg((F.col("c") < below).cast("double")), 6).alias("share_below"), F.percentile("c", 0.5).alias("median"), F.max("c").alias("deepest"))


def output_ratio(fills: DataFrame, reference: str = "full_rerank") -> DataFrame:
    """Output of every method over the reference's, by pair."""
    per = fills.groupBy("s", "t", "method").agg(F.sum("out").alias("x"), F.sum("amount").alias("executed"), F.count("*").alias("fills"))
    # a join with the reference's rows would fill every pair twice
    best = F.max(F.when(F.col("method") == reference, F.col("x"))).over(Window.partitionBy("s", "t"))
    return per.withColumn("reference", best).filter("reference IS NOT NULL").select("s", "t", "method", "executed", "fills", F.round(100 * F.col("x") / F.col("reference"), 4).alias("ratio"))


def k_trace(fills: DataFrame) -> DataFrame:
    """One row per epoch: the size asked, routes admitted and read, fills, and the utilization by either size."""
    per = fills.groupBy("spec_id", "method", "epoch").agg(F.first("k").alias("k"), F.first("admitted").alias("admitted"), F.first("priced").alias("priced"), F.count("*").alias("fills"), F.sum("touched").alias("rekeyed"))
    return per.withColumns({"alpha": F.round(F.col("fills") / F.col("k"), 4), "used": F.round(F.col("fills") / F.col("admitted"), 4)})


def executed_within(fills: DataFrame, budget: int, demand: int) -> DataFrame:
    """Amount executed by the first ``budget`` fills of each spec, against the demand and against what can be executed."""
    inside = F.sum(F.when(F.col("step") <= budget, F.col("amount")))
    per = fills.groupBy("spec_id", "method").agg(inside.alias("executed"), F.sum("amount").alias("executable"))
    return per.withColumns({"of_demand": F.round(100 * F.col("executed") / demand, 4), "of_executable": F.round(100 * F.col("executed") / F.col("executable"), 4)})


def slippage(fills: DataFrame) -> DataFrame:
    """The rate realized over all fills against the first one's."""
    return fills.groupBy("spec_id").agg(F.sum("amount").alias("executed"), F.round(F.sum("out") / F.sum("amount"), 6).alias("realized"), F.round(F.exp(-F.min("key") / 1e6), 6).alias("quoted"))


def degree_classes(levels: DataFrame, top: float = 0.999, low: float = 0.5) -> DataFrame:
    """Vertices by their degree's rank: the most connected, the lower half and those between."""
    degree = levels.select(F.explode(F.array("u", "v")).alias("x")).groupBy("x").agg(F.count("*").alias("d"))
    # degrees are few, so the ranking is over their counts, not over the vertices
    counts = degree.groupBy("d").agg(F.count("*").alias("m"))
    up = Window.orderBy("d").rowsBetween(Window.unboundedPreceding, -1)
    total = F.sum("m").over(Window.partitionBy())
    ranked = counts.withColumn("p", F.coalesce(F.sum("m").over(up), F.lit(0)) / F.greatest(total - 1, F.lit(1)))
    named = ranked.withColumn("class", F.when(F.col("p") >= top, "high").when(F.col("p") < low, "low").otherwise("middle"))
    return named.groupBy("class").agg(F.sum("m").alias("vertices"), F.min("d").alias("least"), F.max("d").alias("most"), F.round(F.sum(F.col("d") * F.col("m")) / F.sum("m"), 6).alias("mean"))
