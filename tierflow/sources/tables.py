"""Price levels from ordinary tables: every line item is a level between two vertices."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SNAPSHOTS = {1: "1997-01-01", 2: "1998-01-01", 3: "1999-01-01", 4: "2000-01-01", 5: None}  # ship date before


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lines(spark: SparkSession, sf_dir: str, graph: str = "N", before: str | None = None) -> DataFrame:
    """(u, v, w, c) per usable line item.

    Graph N runs from the supplier's to the customer's nation, P from a line's part
    to the next part of the order, B is P between brands. Rows with a null or
    without a positive quantity and price, and self pairs, are no levels.
    """
    items = table(spark, sf_dir, "lineitem")
    if before:
        items = items.filter(F.col("l_shipdate") < F.lit(before).cast("timestamp"))
    part = table(spark, sf_dir, "part").select("p_partkey", "p_retailprice", "p_brand")
    items = items.join(part, items.l_partkey == part.p_partkey)
    if graph == "N":
        orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
        customer = table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").alias("v"))
        supplier = table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").alias("u"))
        ends = items.join(orders, items.l_orderkey == orders.o_orderkey).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, items.l_suppkey == supplier.s_suppkey)
    else:
        name = F.col("l_partkey") if graph == "P" else F.regexp_extract("p_brand", r"(\d+)", 1).cast("int")
        along = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
        ends = items.withColumn("u", name).withColumn("v", F.lead("u").over(along))
    spread = F.log(F.col("l_extendedprice") / (F.col("l_quantity") * F.col("p_retailprice")))
    weight = F.log(1 + F.col("l_tax")) - F.log(1 - F.col("l_discount")) + 0.01 * spread
    usable = ends.filter("l_quantity > 0 AND l_extendedprice > 0 AND p_retailprice > 0 AND u <> v")
    return usable.select("u", "v", F.round(1e6 * weight).cast("long").alias("w"), F.col("l_quantity").cast("long").alias("c")).filter("w IS NOT NULL AND c > 0")


def levels(spark: SparkSession, sf_dir: str, graph: str = "N", before: str | None = None) -> DataFrame:
    """(u, v, w, c, n): volume and number of lines per pair and weight, w in micro-nats."""
    return lines(spark, sf_dir, graph, before).groupBy("u", "v", "w").agg(F.sum("c").alias("c"), F.count("*").alias("n"))


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; only a local session may go without a setting."""
    ctx = spark.sparkContext
    if ctx.getCheckpointDir() is None:
        shared = spark.conf.get("spark.checkpoint.dir", None)
        if not shared and not ctx.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        ctx.setCheckpointDir(shared or "file://" + tempfile.mkdtemp(prefix="tierflow-"))
    return ctx.getCheckpointDir()


def stored(df: DataFrame) -> DataFrame:
    """``df`` written once to the shared checkpoint folder, so that its many readers do not compute it again."""
    shared_folder(df.sparkSession)
    return df.checkpoint()
