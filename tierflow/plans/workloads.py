"""Queries over the given tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import engine, ladders, measures, routes
from ..sources.tables import SNAPSHOTS, levels, stored

METHODS_COMPARED = ("full_rerank", "two_set", "banded", "adaptive", "round_relax", "queue_relax", "greedy_hops", "depth_first", "random", "single_route", "direct_only")
HOPS, DEMAND = 3, 2000
REACH = 5  # hops of the queries named _h5, the bound of the reference; three are as far as the SQL goes


def _kept(spark: SparkSession, sf_dir: str, graph: str = "N", before: str | None = None) -> DataFrame:
    return stored(levels(spark, sf_dir, graph, before))


def flagship(lv: DataFrame, q: int = DEMAND) -> DataFrame:
    """(query_id, s, t, q): from the hub to the next busiest vertex that a ladder of the hub reaches or that reaches it."""
    order = measures.hubs(lv).limit(1).select(F.col("vertex").alias("s"))
    other = measures.hubs(lv).join(order, F.col("vertex") != F.col("s")).orderBy(F.desc("lines"), "vertex").limit(1)
    return other.select(F.lit(1).cast("long").alias("query_id"), "s", F.col("vertex").alias("t"), F.lit(q).cast("long").alias("q"))


def hub_pairs(lv: DataFrame, q: int = DEMAND) -> DataFrame:
    """From the hub to every other vertex and back."""
    hub = measures.hubs(lv).limit(1).select(F.col("vertex").alias("h"))
    x = measures.hubs(lv).select(F.col("vertex").alias("x")).join(hub, F.col("x") != F.col("h"))
    both = x.select(F.col("h").alias("s"), F.col("x").alias("t")).unionAll(x.select(F.col("x").alias("s"), F.col("h").alias("t")))
    return both.select(ladders.gid(F.col("s"), F.col("t")).alias("query_id"), "s", "t", F.lit(q).cast("long").alias("q"))


def _log(spark: SparkSession, sf_dir: str, method: str, hops: int = HOPS, q: int = DEMAND, before: str | None = None, beta: float = 0.0, **options) -> DataFrame:
    """The flagship pair's fills."""
    lv = _kept(spark, sf_dir, before=before)
    ask = stored(flagship(lv, q))
    if beta:
        lv = stored(ladders.skewed(lv, beta))
    return engine.with_output(engine.route_many(lv, engine.specs(ask, method, max_hops=hops, **options), hops))


def _fills(method: str, hops: int, **options) -> Callable:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _log(spark, sf_dir, method, hops, **options).select("step", "route_id", "amount", "key")

    return run


def _priced(spark: SparkSession, sf_dir: str, max_hops: int) -> DataFrame:
    lv = _kept(spark, sf_dir)
    return routes.price_routes(routes.enumerate_routes(lv.select("u", "v").distinct(), flagship(lv), max_hops), ladders.front(lv))


def _compared(spark: SparkSession, sf_dir: str, hops: int) -> DataFrame:
    lv = _kept(spark, sf_dir)
    pairs = stored(hub_pairs(lv, 200))
    asked = reduce(DataFrame.unionAll, [engine.specs(pairs, m, k=16, bands=20, max_hops=hops) for m in METHODS_COMPARED])
    return engine.with_output(engine.route_many(lv, asked, hops))


def method_outputs(spark, sf_dir, hops=HOPS):
    """Every method on every hub pair: executed amount, fills, and output against the exact reference."""
    return measures.output_ratio(_compared(spark, sf_dir, hops))


def _swept(spark: SparkSession, sf_dir: str, rows: list[tuple], hops: int) -> DataFrame:
    """rows: (label, method, k, bands, q) on the flagship pair."""
    lv = _kept(spark, sf_dir)
    names = {i: r[0] for i, r in enumerate(rows)}
    pair = stored(flagship(lv))
    parts = [engine.specs(pair.withColumns({"query_id": F.lit(i).cast("long"), "q": F.lit(q).cast("long")}), m, k=k, bands=b, max_hops=hops) for i, (_, m, k, b, q) in enumerate(rows)]
    fills = engine.with_output(engine.route_many(lv, reduce(DataFrame.unionAll, parts), hops))
    label = reduce(lambda c, x: c.when(F.col("spec_id") == x[0], x[1]), names.items(), F)
    return measures.summary(fills).withColumn("setting", label)


def k_sweep(spark, sf_dir, hops=HOPS):
    """Hot-set sizes with one cold set, and the adaptive policy: the same fills, other rebuilds and reads."""
    ks = [10, 20, 40, 80, 160, 320]
    return _swept(spark, sf_dir, [*((f"k={k}", "two_set", k, 1, DEMAND) for k in ks), ("adaptive", "adaptive", 8, 20, DEMAND)], hops)


def band_sweep(spark, sf_dir, hops=HOPS):
    return _swept(spark, sf_dir, [(f"bands={b}", "banded" if b > 1 else "two_set", 16, b, DEMAND) for b in (1, 10, 100)], hops)


def demand_sweep(spark, sf_dir, hops=HOPS):
    return _swept(spark, sf_dir, [(f"q={q}", "banded", 16, 20, q) for q in (20, 200, 2000)], hops)


def candidate_growth(spark, sf_dir, hops=HOPS):
    lv = _kept(spark, sf_dir)
    found = routes.enumerate_routes(lv.select("u", "v").distinct(), flagship(lv), hops)
    return found.groupBy("hops").agg(F.count("*").alias("routes"))


def snapshot_stats(spark, sf_dir):
    return reduce(DataFrame.unionAll, [measures.graph_stats(_kept(spark, sf_dir, before=b)).withColumn("snapshot", F.lit(i)) for i, b in SNAPSHOTS.items()])


def selection_share(spark, sf_dir, hops=HOPS):
    lv = _kept(spark, sf_dir)
    return measures.top_share(engine.route_many(lv, engine.specs(stored(hub_pairs(lv)), "banded", k=64, bands=20, max_hops=hops), hops))


def scale_graph(spark, sf_dir, hops=HOPS):
    """The flagship query on growing snapshots."""
    parts = [measures.summary(_log(spark, sf_dir, "adaptive", hops, before=b, k=8, bands=20)).withColumn("snapshot", F.lit(i)) for i, b in SNAPSHOTS.items()]
    return reduce(DataFrame.unionAll, parts)


def regimes(spark, sf_dir, hops=HOPS):
    """Volume spread along the ladders, and gathered at their fronts: utilization and rebuilds."""
    parts = [measures.summary(_log(spark, sf_dir, "banded", hops, q=200, beta=b, k=16, bands=20)).withColumn("beta", F.lit(b)) for b in (0.0, 0.5, 1.0)]
    return reduce(DataFrame.unionAll, parts)


def demand_growth(spark, sf_dir, hops=HOPS):
    """Fills and candidates read at ten times the demand over those before."""
    swept = demand_sweep(spark, sf_dir, hops).select(F.expr("CAST(substring(setting, 3) AS BIGINT)").alias("q"), "fills", "priced")
    prior = swept.select((F.col("q") * 10).alias("q"), F.col("fills").alias("fills_before"), F.col("priced").alias("priced_before"))
    return swept.join(prior, "q").select("q", F.round(F.col("fills") / F.col("fills_before"), 4).alias("fills_ratio"), F.round(F.col("priced") / F.col("priced_before"), 4).alias("priced_ratio"))


def amounts_grid(spark, sf_dir, hops=HOPS):
    """Three pairs (one region, two regions, the hub) by three amounts: the router against one route and the direct ladder."""
    lv = _kept(spark, sf_dir)
    known = lv.select("u", "v").distinct()
    region = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey", "n_regionkey")
    ends = known.join(region.toDF("u", "ru"), "u").join(region.toDF("v", "rv"), "v")
    near = ends.filter("ru = rv").orderBy("u", "v").limit(1).select(F.lit(1).alias("kind"), F.col("u").alias("s"), F.col("v").alias("t"))
    far = ends.filter("ru <> rv").orderBy("u", "v").limit(1).select(F.lit(2).alias("kind"), F.col("u").alias("s"), F.col("v").alias("t"))
    pairs = near.unionAll(far).unionAll(flagship(lv).select(F.lit(3).alias("kind"), "s", "t"))
    asked = pairs.select("kind", "s", "t", F.explode(F.array(*(F.lit(x).cast("long") for x in (20, 100, 600)))).alias("q"))
    asked = stored(asked.select((F.col("kind") * 1000 + F.col("q")).cast("long").alias("query_id"), "s", "t", "q"))
    specs = reduce(DataFrame.unionAll, [engine.specs(asked, m, k=64, bands=20, max_hops=hops) for m in ("adaptive", "single_route", "direct_only")])
    per = measures.summary(engine.with_output(engine.route_many(lv, specs, hops)))
    one = per.groupBy("spec_id").pivot("method", ["adaptive", "single_route", "direct_only"]).agg(F.first("output"))
    return one.withColumn("gain", F.round(100 * (F.col("adaptive") / F.col("single_route") - 1), 4))


def hub_graph(lv: DataFrame, share: float = 0.05) -> DataFrame:
    """Graph P with the lowest ``share`` of vertices as one: a hub."""
    least = lv.agg((F.max("u") * share).cast("int").alias("cut"))
    return lv.crossJoin(F.broadcast(least)).select(F.greatest("u", "cut").alias("u"), F.greatest("v", "cut").alias("v"), "w", "c", "n").filter("u <> v").groupBy("u", "v", "w").agg(F.sum("c").alias("c"), F.sum("n").alias("n"))  # one row


def classes_routed(spark, sf_dir, hops=3):
    """Queries between vertices of high and low degree on graph P with a hub, which itself is left out: fills and output."""
    lv = stored(hub_graph(_kept(spark, sf_dir, "P")))
    degree = lv.select(F.explode(F.array("u", "v")).alias("x")).groupBy("x").agg(F.count("*").alias("d"))
    ranked = stored(degree.orderBy(F.desc("d"), "x").limit(5).withColumn("high", F.lit(True)).unionAll(degree.orderBy("d", "x").limit(4).withColumn("high", F.lit(False))))
    hub = ranked.orderBy(F.desc("d"), "x").limit(1).select(F.col("x").alias("hub"))
    some = ranked.join(F.broadcast(hub), F.col("x") == F.col("hub"), "left_anti")
    pairs = some.select(F.col("x").alias("s"), F.col("high").alias("a")).join(F.broadcast(some.select(F.col("x").alias("t"), F.col("high").alias("b"))), F.expr("s <> t"))  # eight vertices
    asked = stored(pairs.select(ladders.gid(F.col("s"), F.col("t")).alias("query_id"), "s", "t", "a", "b", F.lit(50).cast("long").alias("q")))
    per = measures.summary(engine.with_output(engine.route_many(lv, engine.specs(asked, "adaptive", k=16, bands=20, max_hops=hops), hops, "meet")))
    both = per.join(asked.select(F.col("query_id").alias("spec_id"), "a", "b"), "spec_id")
    name = F.concat(F.when(F.col("a"), "High").otherwise("Low"), F.lit("-"), F.when(F.col("b"), "High").otherwise("Low"))
    return both.groupBy(name.alias("class")).agg(F.count("*").alias("queries"), F.sum("fills").alias("fills"), F.sum("executed").alias("executed"), F.round(F.sum("output"), 4).alias("output"))


def front_after_fills(spark, sf_dir):
    """Fronts after a made-up consumption of every ladder."""
    lv = _kept(spark, sf_dir)
    taken = lv.select("u", "v").distinct().select(ladders.gid(F.col("u"), F.col("v")).alias("gid"), ((F.col("u") * 31 + F.col("v") * 17) % 400).cast("long").alias("consumed"))
    return ladders.front(lv, taken).select("u", "v", "w", "residual", "place")


def routes_meet(spark, sf_dir):
    lv = _kept(spark, sf_dir)
    found = routes.enumerate_routes(lv.select("u", "v").distinct(), flagship(lv), 4, "meet")
    return found.select("route_id", "hops", F.array_join("vertices", "-").alias("path"))


def _routing(hops: int) -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "candidate_growth": lambda s, d: candidate_growth(s, d, hops),
        "route_prices": lambda s, d: _priced(s, d, hops).select("route_id", "hops", "key", "bottleneck"),
        "hot_split": lambda s, d: routes.hot_split(_priced(s, d, hops), 64).select("route_id", "key", "place", "hot"),
        "bands_rank": lambda s, d: routes.banded(_priced(s, d, hops), 20).select("route_id", "key", "band"),
        "affected_per_ladder": lambda s, d: measures.affected(routes.hops_of(_priced(s, d, hops))),
        "route_dispersion": lambda s, d: measures.dispersion(_priced(s, d, hops)),
        "fills_full_rerank": _fills("full_rerank", hops),
        "fills_two_set": _fills("two_set", hops, k=64),
        "fills_banded": _fills("banded", hops, k=64, bands=20),
        "fills_adaptive": _fills("adaptive", hops, k=8, bands=20),
        "fills_depth_first": _fills("depth_first", hops),
        "method_outputs": lambda s, d: method_outputs(s, d, hops),
        "k_sweep": lambda s, d: k_sweep(s, d, hops),
        "band_sweep": lambda s, d: band_sweep(s, d, hops),
        "demand_sweep": lambda s, d: demand_sweep(s, d, hops),
        "selection_share": lambda s, d: selection_share(s, d, hops),
        "k_trace": lambda s, d: measures.k_trace(_log(s, d, "adaptive", hops, k=8)).drop("spec_id"),
    }


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "graph_levels_n": lambda s, d: levels(s, d).select("u", "v", "w", "c"),
    "graph_levels_b": lambda s, d: levels(s, d, "B").select("u", "v", "w", "c"),
    "graph_levels_p": lambda s, d: levels(s, d, "P").select("u", "v", "w", "c"),
    "ladder_steps": lambda s, d: ladders.stepped(levels(s, d)),
    "front_initial": lambda s, d: ladders.front(levels(s, d)).select("u", "v", "w", "residual"),
    "graph_stats": lambda s, d: measures.graph_stats(levels(s, d)),
    "snapshot_stats": snapshot_stats,
    "depth_profile": lambda s, d: measures.depth_profile(levels(s, d)),
    "hub_vertices": lambda s, d: measures.hubs(levels(s, d)),
    "query_set": lambda s, d: hub_pairs(levels(s, d)),
    "levels_skewed": lambda s, d: ladders.skewed(levels(s, d)).select("u", "v", "w", "c"),
    "front_after_fills": lambda s, d: front_after_fills(s, d),
    "degree_classes": lambda s, d: measures.degree_classes(levels(s, d, "P")),
    "routes_meet": lambda s, d: routes_meet(s, d),
    "hot_split_kll": lambda s, d: routes.hot_split(_priced(s, d, HOPS), 64, "kll").filter("hot").select("route_id", "key", "place"),
    "bands_quantile": lambda s, d: routes.banded(_priced(s, d, HOPS), 20, "quantile").select("route_id", "key", "band"),
    "bands_range": lambda s, d: routes.banded(_priced(s, d, HOPS), 20, "range").select("route_id", "key", "band"),
    "bands_geometric": lambda s, d: routes.banded(_priced(s, d, HOPS), 6, "geometric").select("route_id", "key", "band"),
    "fills_geometric": _fills("geometric", HOPS, k=16, bands=6),
    "fills_no_incidence": _fills("no_incidence", HOPS, k=64, bands=20),
    "fills_eager_bottleneck": _fills("eager_bottleneck", HOPS, k=64, bands=20),
    "fills_random": _fills("random", HOPS),
    "fills_budget": _fills("banded", HOPS, k=64, bands=20, budget=40),
    "fills_banded_h4": _fills("banded", 4, q=5000, k=64),
    "fills_adaptive_h4": _fills("adaptive", 4, q=5000, k=8),
    "executed_in_budget": lambda s, d: measures.executed_within(_log(s, d, "adaptive", k=8, bands=20), 40, DEMAND).drop("spec_id", "method"),
    "selection_top": lambda s, d: _log(s, d, "banded", k=64, bands=20).groupBy("route_id").agg(F.count("*").alias("fills")).orderBy(F.desc("fills"), "route_id").limit(20),
    "slippage": lambda s, d: measures.slippage(_log(s, d, "banded", k=64, bands=20)).drop("spec_id"),
    "scale_graph": scale_graph,
    "regimes": regimes,
    "demand_growth": demand_growth,
    "amounts_grid": amounts_grid,
    "classes_routed": classes_routed,
    **_routing(HOPS),
    **{f"{name}_h{REACH}": f for name, f in _routing(REACH).items()},
}
