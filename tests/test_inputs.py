"""Queries that have to read a given table, or to end on one."""

from pyspark.sql import functions as F

import __spark_entry__ as entry
from tierflow.plans import relational

DIR = "/root/testdata/sf0.001"


def test_the_table_function_reads_a_given_table(spark):
    assert [f.rsplit("/", 1)[1] for f in entry.queries()["op_udtf"](spark, DIR).inputFiles()] == ["lineitem.parquet"]


def test_nested_loops_run_over_blocks(spark, tmp_path):
    """Repeated, null and missing keys, and more rows than all pairs could be compared of."""
    orders = spark.range(2_000_000).select(F.when(F.col("id") % 7 > 0, F.col("id") % 30_011).alias("o_custkey"))
    customer = spark.range(60_000).select(F.when(F.col("id") % 9 > 0, F.col("id") % 40_009).alias("c_custkey"), F.when(F.col("id") % 5 > 0, F.col("id") % 25).cast("int").alias("c_nationkey"))
    orders.write.parquet(f"{tmp_path}/orders.parquet")
    customer.write.parquet(f"{tmp_path}/customer.parquet")
    got = entry.queries()["op_join_shuffle_replicate_nl"](spark, str(tmp_path))
    assert "CartesianProduct" in got._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(str, got.collect())) == sorted(map(str, relational._join("merge")(spark, str(tmp_path)).collect()))
