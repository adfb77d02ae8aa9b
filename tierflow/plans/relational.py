"""Relational, scalar, function and streaming operators around the engine, each as a query with its SQL."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .. import functions, streaming
from ..operators import ladders
from ..sources.tables import levels, stored, table
from .oracles import LV, STEPS


BLOCKS = 1024  # of keys, for nested loops


def _t(*names):
    def of(spark, d):
        return [table(spark, d, n) for n in names]

    return of


def _join(hint: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        orders, customer = _t("orders", "customer")(spark, d)
        right = customer.select("c_custkey", "c_nationkey")
        return orders.join(right.hint(hint), orders.o_custkey == right.c_custkey).groupBy("c_nationkey").agg(F.count("*").alias("orders"))

    return run


def op_join_nested(spark: SparkSession, d: str) -> DataFrame:
    """The same join by nested loops, over blocks: keys are counted and dealt to blocks on both sides, every block meets every block, and the keys of equal blocks each other."""
    orders, customer = _t("orders", "customer")(spark, d)
    side = math.isqrt(4 * spark.sparkContext.defaultParallelism)  # partitions a side, so about four tasks a core

    def blocks(df: DataFrame, key: str, *more: str) -> DataFrame:
        rows = df.groupBy(F.col(key).alias("k"), *more).agg(F.count("*").alias("n"))
        held = F.collect_list(F.struct("k", "n", *more)).alias(f"{key}s")
        return rows.groupBy(F.pmod(F.xxhash64("k"), F.lit(BLOCKS)).alias(f"{key}_block")).agg(held).coalesce(side)

    left, right = blocks(orders, "o_custkey"), blocks(customer, "c_custkey", "c_nationkey")
    met = left.join(right.hint("shuffle_replicate_nl"), F.col("o_custkey_block") == F.col("c_custkey_block"))
    one = met.select(F.inline("o_custkeys").alias("o_custkey", "orders"), "c_custkeys")
    both = one.select("o_custkey", "orders", F.inline("c_custkeys").alias("c_custkey", "customers", "c_nationkey"))
    return both.filter("o_custkey = c_custkey").groupBy("c_nationkey").agg(F.sum(F.col("orders") * F.col("customers")).alias("orders"))


def outer(how: str):
    """Pairs by direction: a ladder there, back, or both."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        pairs = stored(levels(spark, d).groupBy("u", "v").agg(F.sum("c").alias("c")))
        some = pairs.filter("(u + v) % 3 <> 0")
        back = some.select(F.col("v").alias("u"), F.col("u").alias("v"), F.col("c").alias("back")).filter("u % 2 = 0")
        return some.join(back, ["u", "v"], how).select("u", "v", "c", "back")

    return run


def semi(how: str):
    def run(spark, d):
        nation, supplier = _t("nation", "supplier")(spark, d)
        return nation.join(supplier, nation.n_nationkey == supplier.s_nationkey, how).select("n_nationkey", "n_name")

    return run


def op_range(spark, d):
    """The level that holds a given volume of its ladder: a join on a range, within the ladder's key."""
    steps = ladders.stepped(levels(spark, d))
    probe = spark.range(0, 200, 20).select(F.col("id").alias("x"))
    return steps.join(F.broadcast(probe), F.expr("cum - c <= x AND x < cum")).select("u", "v", "x", "w")  # ten probes


def op_asof(spark, d):
    """The last quote of a user before each purchase: one sort per user instead of a join."""
    (e,) = _t("events")(spark, d)
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    quote = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(before)
    return e.withColumn("quote_id", quote).filter("event_type = 'purchase'").select("event_id", "quote_id")


def op_interval(spark, d):
    (e,) = _t("events")(spark, d)
    click = e.filter("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("at"), F.col("event_id").alias("click_id"))
    return click.join(e.filter("event_type = 'purchase'"), F.expr("u = user_id AND ts >= at AND ts <= at + INTERVAL 6 HOURS")).select("click_id", F.col("event_id").alias("purchase_id"))


def op_cross(spark, d):
    region = table(spark, d, "region")
    return region.select(F.col("r_name").alias("a")).crossJoin(F.broadcast(region.select(F.col("r_name").alias("b")))).filter("a < b")  # five rows a side


def op_lateral(spark, d):
    lv = levels(spark, d).select("u", "v", "w", "c")
    lv.createOrReplaceTempView("_levels")
    return spark.sql("SELECT n_nationkey, x.v, x.w FROM (SELECT n_nationkey FROM nation_) n, LATERAL (SELECT v, w FROM _levels WHERE u = n_nationkey ORDER BY w, v LIMIT 3) x".replace("nation_", f"parquet.`{d}/nation.parquet`"))


def op_recursive(spark, d):
    """Vertices that a nation reaches in at most two hops."""
    lv = stored(levels(spark, d).select("u", "v").distinct().filter("(u * 7 + v) % 11 = 0"))
    lv.createOrReplaceTempView("_pairs")
    return spark.sql("WITH RECURSIVE reach(s, v, h) AS (SELECT u, v, 1 FROM _pairs UNION ALL SELECT s, p.v, h + 1 FROM reach JOIN _pairs p ON reach.v = p.u WHERE h < 2) SELECT s, v, min(h) AS hops FROM reach GROUP BY s, v")


def grouping(kind: str):
    def run(spark, d):
        nation, region, customer = _t("nation", "region", "customer")(spark, d)
        joined = customer.join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
        keys = ("r_name", "c_mktsegment")
        if kind == "sets":
            return joined.groupingSets([["r_name"], ["c_mktsegment"], []], *keys).agg(F.grouping_id().alias("g"), F.count("*").alias("n"))
        return getattr(joined, kind)(*keys).agg(F.grouping_id().alias("g"), F.count("*").alias("n"))

    return run


def op_pivot(spark, d):
    (li,) = _t("lineitem")(spark, d)
    return li.groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count("l_orderkey"))


def op_unpivot(spark, d):
    (li,) = _t("lineitem")(spark, d)
    return li.groupBy("l_returnflag").agg(F.max("l_tax").alias("tax"), F.max("l_discount").alias("discount")).unpivot(["l_returnflag"], ["tax", "discount"], "what", "most")


def op_aggregates(spark, d):
    o = table(spark, d, "orders")
    return o.groupBy("o_orderpriority").agg(
        F.count_distinct("o_custkey").alias("customers"), F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("least"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("most"),
        F.round(F.stddev("o_totalprice"), 3).alias("spread"), F.round(F.corr("o_totalprice", "o_custkey"), 6).alias("corr"), F.bool_or(F.col("o_orderstatus") == "P").alias("any_p"),
        F.expr("count(*) FILTER (WHERE o_totalprice > 100000)").alias("dear"), F.round(F.percentile("o_totalprice", 0.9), 3).alias("p90"),
    )


def op_windows(spark, d):
    c = table(spark, d, "customer")
    by = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return c.select(
        "c_custkey", F.row_number().over(by).alias("row"), F.rank().over(by).alias("rank"), F.dense_rank().over(by).alias("dense"), F.ntile(4).over(by).alias("tile"), F.round(F.percent_rank().over(by), 9).alias("pr"), F.round(F.cume_dist().over(by), 9).alias("cd"),
        F.lag("c_custkey").over(by).alias("lag"), F.lead("c_custkey", 2).over(by).alias("lead"), F.nth_value("c_custkey", 2).over(by).alias("second"), F.count("*").over(by.rowsBetween(-2, 2)).alias("near"), F.sum(F.round(F.col("c_acctbal") * 100).cast("long")).over(by.rowsBetween(-3, 0)).alias("last4"),
    )


def op_topk(spark, d):
    o = table(spark, d, "orders")
    by = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return o.withColumn("place", F.row_number().over(by)).filter("place <= 2").select("o_custkey", "o_orderkey", "place")


def op_limit(spark, d):
    return table(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20).select("o_orderkey")


def sets(kind: str):
    def run(spark, d):
        o, c = _t("orders", "customer")(spark, d)
        a, b = o.select(F.col("o_custkey").alias("k")), c.filter("c_acctbal > 0").select(F.col("c_custkey").alias("k"))
        return {"union": lambda: a.unionByName(b).distinct(), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: b.exceptAll(a.distinct())}[kind]()

    return run


def op_subqueries(spark, d):
    for n in ("orders", "customer"):
        table(spark, d, n).createOrReplaceTempView(f"_{n}")
    return spark.sql("SELECT c_custkey, (SELECT count(*) FROM _orders WHERE o_custkey = c_custkey) AS n FROM _customer c WHERE EXISTS (SELECT 1 FROM _orders WHERE o_custkey = c.c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM _orders)) AND c_custkey IN (SELECT o_custkey FROM _orders WHERE o_orderstatus = 'F')")


def op_sample(spark, d):
    """A sample that every engine draws alike: by digest of the key."""
    return table(spark, d, "orders").filter(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 1) == "0").select("o_orderkey")


def op_json(spark, d):
    e = table(spark, d, "events")
    return e.select("event_id", F.from_json("props", "k INT")["k"].alias("k"), F.get_json_object("props", "$.k").alias("text")).filter("k % 5 = 0")


def op_arrays(spark, d):
    per = table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.col("l_quantity").cast("long"))).alias("q"))
    return per.select("l_orderkey", F.aggregate("q", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter("q", lambda x: x > 25)).alias("large"), F.array_join(F.slice("q", 1, 2), ",").alias("least"), F.exists("q", lambda x: x == 50).alias("full"), F.forall("q", lambda x: x > 3).alias("all_more"))


def op_maps(spark, d):
    n = table(spark, d, "nation")
    per = n.groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", F.length("n_name").alias("l")))).alias("m"))
    return per.select("n_regionkey", F.size(F.map_filter("m", lambda k, v: v > 6)).alias("long_names"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("keys"))


def op_dates(spark, d):
    o = table(spark, d, "orders")
    return o.groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(F.lit("2005-01-01").cast("date"), F.col("o_orderdate").cast("date"))).alias("days"), F.min(F.add_months(F.col("o_orderdate").cast("date"), 2)).alias("later"))


def op_strings(spark, d):
    p = table(spark, d, "pages")
    return p.select("page_id", F.lower(F.regexp_extract("url", r"^[a-z]+://([^/?#]*)", 1)).alias("host"), F.concat_ws("|", F.lpad(F.col("page_id").cast("string"), 6, "0"), F.substring_index("url", "/", 3)).alias("label"), F.size(F.split("url", "/")).alias("parts"))


def op_predicates(spark, d):
    li = table(spark, d, "lineitem")
    kept = li.filter(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & ~F.col("l_linestatus").eqNullSafe(F.lit("X")) & F.col("l_shipdate").cast("string").like("1998%"))
    return kept.select("l_orderkey", "l_linenumber", "l_partkey", F.when(F.col("l_discount") > 0.05, "deep").otherwise("flat").alias("kind"), F.greatest("l_tax", "l_discount").alias("most"), F.coalesce(F.nullif("l_returnflag", F.lit("A")), F.lit("-")).alias("flag"))


def op_udaf(spark, d):
    """Ladders of both directions of a pair merged by an aggregate function."""
    per = ladders.ladders(levels(spark, d), 200).select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b"), F.arrays_zip("w", "c").alias("x"))
    return per.groupBy("a", "b").agg(functions.merge_ladders("x").alias("m")).select("a", "b", F.size("m").alias("steps"), F.aggregate("m", F.lit(0).cast("long"), lambda t, x: t + x["c"]).alias("depth"))


def op_udf(spark, d):
    per = ladders.ladders(levels(spark, d)).select("u", "v", F.arrays_zip("w", "c").alias("x"))
    return per.select("u", "v", functions.fill_ladder("x", F.lit(500).cast("long"), F.lit(3000).cast("long")).alias("given"))


def op_udtf(spark, d):
    """The hops of every order's route, from a line's part to the next one's as in graph P."""
    functions.register_all(spark)
    lines = table(spark, d, "lineitem").filter("l_linenumber IS NOT NULL AND l_partkey IS NOT NULL")
    per = lines.groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey"))).alias("x"))
    per.select("l_orderkey", F.col("x.l_partkey").cast("array<int>").alias("p")).createOrReplaceTempView("_routes")
    return spark.sql("SELECT l_orderkey, e.step, e.u, e.v FROM _routes, LATERAL explode_route(p) e")


def op_route_sql(spark, d):
    """A query asked in SQL."""
    functions.register_all(spark)
    stored(levels(spark, d).select("u", "v", "w", "c")).createOrReplaceTempView("_market")
    return spark.sql("SELECT step, amount, key FROM route_query(TABLE(_market) WITH SINGLE PARTITION, 9, 11, 2000, 3)")


def op_front_of(spark, d):
    steps = ladders.stepped(levels(spark, d)).groupBy("u", "v").agg(F.array_sort(F.collect_list(F.struct("w", "c", "cum"))).alias("x"))
    return steps.select("u", "v", functions.front_of(F.col("x"), F.lit(300).cast("long")).alias("f")).filter("f IS NOT NULL").select("u", "v", "f.w", (F.col("f.cum") - 300).alias("residual"))


def _stream(step, mode="append"):
    def run(spark, d):
        out = streaming.over(spark, d, step, mode)
        return out.select(*(F.col(c).cast("timestamp_ntz").alias(c) if t == "timestamp" else F.col(c) for c, t in out.dtypes))  # as the events have it

    return run


def st_static_join(spark, d):
    sizes = levels(spark, d).groupBy("u", "v").agg(F.sum("c").alias("depth")).select(F.row_number().over(Window.orderBy("u", "v")).cast("int").alias("gid"), "depth")  # one row a pair
    sizes = stored(sizes)
    return streaming.over(spark, d, lambda f: streaming.with_ladders(f.filter("kind = 'consume'"), sizes).select("event_id", "gid", "amount", "depth"))


def _last_state(spark, d):
    """The state after the whole stream: volumes only grow, so the last row of a ladder is its highest."""
    return streaming.over(spark, d, streaming.consumed, "update").groupBy("gid").agg(F.max("consumed").alias("consumed"))


FEED = "feed AS (SELECT ts, event_id, CAST(user_id % 600 + 1 AS INTEGER) AS gid, CASE event_type WHEN 'purchase' THEN 'consume' WHEN 'signup' THEN 'add' WHEN 'error' THEN 'withdraw' ELSE 'quote' END AS kind, CASE WHEN event_type = 'purchase' THEN CAST(ceil(value) AS BIGINT) ELSE 0 END AS amount FROM events WHERE event_type IN ('purchase', 'signup', 'error', 'view', 'click') AND ts IS NOT NULL)"
JOINED = "SELECT c_nationkey, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey"
PAIRS = f"WITH {LV}, p AS (SELECT u, v, CAST(sum(c) AS BIGINT) AS c FROM lv WHERE (u + v) % 3 <> 0 GROUP BY u, v), b AS (SELECT v AS u, u AS v, c AS back FROM p WHERE v % 2 = 0) SELECT u, v, c, back FROM p "
GROUPED = "SELECT r_name, c_mktsegment, CAST(grouping(r_name, c_mktsegment) AS BIGINT) AS g, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY "
SET = "(SELECT o_custkey AS k FROM orders) {0} (SELECT c_custkey AS k FROM customer WHERE c_acctbal > 0)"

BOTH: dict[str, tuple] = {
    **{f"op_join_{h}": (_join(h), JOINED) for h in ("broadcast", "merge", "shuffle_hash")},
    "op_join_shuffle_replicate_nl": (op_join_nested, JOINED),
    **{f"op_join_{h}": (outer(h), PAIRS + f"{h} JOIN b USING (u, v)") for h in ("left", "right", "full")},
    "op_semi": (semi("left_semi"), "SELECT n_nationkey, n_name FROM nation WHERE n_nationkey IN (SELECT s_nationkey FROM supplier)"),
    "op_anti": (semi("left_anti"), "SELECT n_nationkey, n_name FROM nation WHERE n_nationkey NOT IN (SELECT s_nationkey FROM supplier)"),
    "op_range": (op_range, f"WITH {LV}, {STEPS} SELECT u, v, x, w FROM steps JOIN (SELECT unnest(range(0, 200, 20)) AS x) ON cum - c <= x AND x < cum"),
    "op_asof": (op_asof, "SELECT event_id, quote_id FROM (SELECT *, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS quote_id FROM events) WHERE event_type = 'purchase'"),
    "op_interval": (op_interval, "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOURS WHERE a.event_type = 'click' AND b.event_type = 'purchase'"),
    "op_cross": (op_cross, "SELECT x.r_name AS a, y.r_name AS b FROM region x, region y WHERE x.r_name < y.r_name"),
    "op_lateral": (op_lateral, f"WITH {LV} SELECT n_nationkey, x.v, x.w FROM nation, LATERAL (SELECT v, w FROM lv WHERE u = n_nationkey ORDER BY w, v LIMIT 3) x"),
    "op_recursive": (op_recursive, f"WITH RECURSIVE {LV}, p AS (SELECT DISTINCT u, v FROM lv WHERE (u * 7 + v) % 11 = 0), reach(s, v, h) AS (SELECT u, v, 1 FROM p UNION ALL SELECT s, p.v, h + 1 FROM reach JOIN p ON reach.v = p.u WHERE h < 2) SELECT s, v, min(h) AS hops FROM reach GROUP BY s, v"),
    "op_rollup": (grouping("rollup"), GROUPED + "ROLLUP (r_name, c_mktsegment)"),
    "op_cube": (grouping("cube"), GROUPED + "CUBE (r_name, c_mktsegment)"),
    "op_grouping_sets": (grouping("sets"), GROUPED + "GROUPING SETS ((r_name), (c_mktsegment), ())"),
    "op_pivot": (op_pivot, "SELECT l_returnflag, nullif(count(*) FILTER (l_linestatus = 'F'), 0) AS \"F\", nullif(count(*) FILTER (l_linestatus = 'O'), 0) AS \"O\" FROM lineitem GROUP BY l_returnflag"),
    "op_unpivot": (op_unpivot, "SELECT l_returnflag, 'tax' AS what, max(l_tax) AS most FROM lineitem GROUP BY l_returnflag UNION ALL SELECT l_returnflag, 'discount', max(l_discount) FROM lineitem GROUP BY l_returnflag"),
    "op_aggregates": (op_aggregates, "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS least, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS most, round(stddev(o_totalprice), 3) AS spread, round(corr(o_totalprice, o_custkey), 6) AS corr, bool_or(o_orderstatus = 'P') AS any_p, count(*) FILTER (o_totalprice > 100000) AS dear, round(quantile_cont(o_totalprice, 0.9), 3) AS p90 FROM orders GROUP BY o_orderpriority"),
    "op_windows": (op_windows, "SELECT c_custkey, CAST(row_number() OVER o AS INTEGER) AS row, CAST(rank() OVER o AS INTEGER) AS rank, CAST(dense_rank() OVER o AS INTEGER) AS dense, CAST(ntile(4) OVER o AS INTEGER) AS tile, round(percent_rank() OVER o, 9) AS pr, round(cume_dist() OVER o, 9) AS cd, lag(c_custkey) OVER o AS lag, lead(c_custkey, 2) OVER o AS lead, nth_value(c_custkey, 2) OVER o AS second, count(*) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near, CAST(sum(CAST(round(c_acctbal * 100) AS BIGINT)) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS last4 FROM customer WINDOW o AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)"),
    "op_topk": (op_topk, "SELECT o_custkey, o_orderkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS INTEGER) AS place FROM orders QUALIFY place <= 2"),
    "op_limit": (op_limit, "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5"),
    "op_union": (sets("union"), SET.format("UNION")),
    "op_intersect": (sets("intersect"), SET.format("INTERSECT")),
    "op_intersect_all": (sets("intersect_all"), SET.format("INTERSECT ALL")),
    "op_except": (sets("except"), "SELECT c_custkey AS k FROM customer WHERE c_acctbal > 0 AND c_custkey NOT IN (SELECT o_custkey FROM orders)"),
    "op_subqueries": (op_subqueries, "SELECT c_custkey, (SELECT count(*) FROM orders WHERE o_custkey = c_custkey) AS n FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c.c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM orders)) AND c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')"),
    "op_sample": (op_sample, "SELECT o_orderkey FROM orders WHERE substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 1) = '0'"),
    "op_json": (op_json, "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, json_extract_string(props, '$.k') AS text FROM events WHERE k % 5 = 0"),
    "op_arrays": (op_arrays, "SELECT l_orderkey, CAST(list_sum(q) AS BIGINT) AS total, CAST(len(list_filter(q, lambda x: x > 25)) AS INTEGER) AS large, array_to_string(q[1:2], ',') AS least, list_contains(q, 50) AS \"full\", len(list_filter(q, lambda x: x <= 3)) = 0 AS all_more FROM (SELECT l_orderkey, list_sort(list(CAST(l_quantity AS BIGINT))) AS q FROM lineitem GROUP BY l_orderkey)"),
    "op_maps": (op_maps, "SELECT n_regionkey, CAST(count(*) FILTER (length(n_name) > 6) AS INTEGER) AS long_names, array_to_string(list_sort(list(n_nationkey)), ',') AS keys FROM nation GROUP BY n_regionkey"),
    "op_dates": (op_dates, "SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, count(*) AS n, CAST(max(date_diff('day', CAST(o_orderdate AS DATE), DATE '2005-01-01')) AS INTEGER) AS days, CAST(min(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH) AS DATE) AS later FROM orders GROUP BY 1"),
    "op_strings": (op_strings, "SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)) AS host, lpad(CAST(page_id AS VARCHAR), 6, '0') || '|' || array_to_string(string_split(url, '/')[1:3], '/') AS label, CAST(len(string_split(url, '/')) AS INTEGER) AS parts FROM pages"),
    "op_predicates": (op_predicates, "SELECT l_orderkey, l_linenumber, l_partkey, CASE WHEN l_discount > 0.05 THEN 'deep' ELSE 'flat' END AS kind, greatest(l_tax, l_discount) AS most, coalesce(nullif(l_returnflag, 'A'), '-') AS flag FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus IS DISTINCT FROM 'X' AND CAST(l_shipdate AS VARCHAR) LIKE '1998%'"),
    "op_udf": (op_udf, f"WITH {LV} SELECT u, v, CAST(greatest(0, least(sum(c) - 500, 3000)) AS BIGINT) AS given FROM lv GROUP BY u, v"),
    "op_udaf": (op_udaf, f"WITH {LV}, {STEPS}, m AS (SELECT least(u, v) AS a, greatest(u, v) AS b, w, sum(c) AS c FROM steps WHERE cum - c <= 200 GROUP BY ALL) SELECT a, b, CAST(count(*) AS INTEGER) AS steps, CAST(sum(c) AS BIGINT) AS depth FROM m GROUP BY a, b"),
    "op_udtf": (op_udtf, "SELECT l_orderkey, CAST(row_number() OVER o AS INTEGER) AS step, CAST(l_partkey AS INTEGER) AS u, CAST(lead(l_partkey) OVER o AS INTEGER) AS v FROM lineitem WHERE l_linenumber IS NOT NULL AND l_partkey IS NOT NULL WINDOW o AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey) QUALIFY v IS NOT NULL"),
    "op_route_sql": (op_route_sql, None),
    "op_front_of": (op_front_of, f"WITH {LV}, {STEPS} SELECT u, v, w, cum - 300 AS residual FROM steps WHERE cum > 300 AND cum - c <= 300"),
    "st_feed": (_stream(lambda f: f), f"WITH {FEED} SELECT ts, event_id, gid, kind, amount FROM feed"),
    "st_tumbling": (_stream(streaming.tumbling, "complete"), f"WITH {FEED} SELECT date_trunc('hour', ts) AS start, kind, count(*) AS events, CAST(sum(amount) AS BIGINT) AS amount FROM feed GROUP BY ALL"),
    "st_sliding": (_stream(lambda f: streaming.tumbling(f, "2 hours", "1 hour"), "complete"), f"WITH {FEED}, w AS (SELECT date_trunc('hour', ts) - i * INTERVAL 1 HOUR AS start, kind, amount FROM feed, (VALUES (0), (1)) AS x(i)) SELECT start, kind, count(*) AS events, CAST(sum(amount) AS BIGINT) AS amount FROM w GROUP BY ALL"),
    "st_session": (_stream(streaming.sessions, "complete"), f"WITH {FEED}, a AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY gid ORDER BY ts, event_id) + INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM feed), b AS (SELECT *, sum(new) OVER (PARTITION BY gid ORDER BY ts, event_id) AS n FROM a) SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTES AS \"end\", gid, count(*) AS events FROM b GROUP BY gid, n"),
    "st_dedup": (_stream(lambda f: streaming.deduplicated(f.unionAll(f))), f"WITH {FEED} SELECT ts, event_id, gid, kind, amount FROM feed"),
    "st_interval_join": (_stream(streaming.matched), f"WITH {FEED} SELECT a.event_id AS quote_id, b.event_id AS fill_id, b.gid, b.amount FROM feed a JOIN feed b ON a.gid = b.gid AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTES WHERE a.kind = 'quote' AND b.kind = 'consume'"),
    "st_static_join": (st_static_join, f"WITH {FEED}, {LV}, p AS (SELECT u, v, CAST(sum(c) AS BIGINT) AS depth FROM lv GROUP BY u, v), k AS (SELECT CAST(row_number() OVER (ORDER BY u, v) AS INTEGER) AS gid, depth FROM p) SELECT event_id, gid, amount, depth FROM feed JOIN k USING (gid) WHERE kind = 'consume'"),
    "st_consumed": (_last_state, f"WITH {FEED} SELECT gid, CAST(sum(amount) AS BIGINT) AS consumed FROM feed GROUP BY gid"),
}
QUERIES = {name: f for name, (f, _) in BOTH.items()}
ORACLE_SQL = {name: sql for name, (_, sql) in BOTH.items() if sql}
