"""The market feed as a stream: quotes, fills and withdrawals by ladder, in windows and as running state."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.tables import shared_folder

LADDERS, DELAY = 600, "1 hour"
KINDS = {"purchase": "consume", "signup": "add", "error": "withdraw", "view": "quote", "click": "quote"}


def feed(events: DataFrame) -> DataFrame:
    """(ts, event_id, gid, kind, amount) of events, batch or stream; events of other types are no part of it."""
    kind = F.create_map(*(F.lit(x) for pair in KINDS.items() for x in pair))[F.col("event_type")]
    amount = F.when(kind == "consume", F.ceil("value")).otherwise(0).cast("long")
    return events.select(F.col("ts").cast("timestamp").alias("ts"), "event_id", (F.pmod("user_id", F.lit(LADDERS)) + 1).cast("int").alias("gid"), kind.alias("kind"), amount.alias("amount")).filter("kind IS NOT NULL AND ts IS NOT NULL")


def read(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events of a folder as a stream of files."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """What a stream gives when all that is there has been read: written batch by batch, each under its number, so that a repeated batch replaces itself."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{base}/marks").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out").select(*stream.columns)


def tumbling(feed_: DataFrame, size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Events and consumed volume per window and kind."""
    at = F.window("ts", size, slide) if slide else F.window("ts", size)
    return feed_.withWatermark("ts", DELAY).groupBy(at.alias("w"), "kind").agg(F.count("*").alias("events"), F.sum("amount").alias("amount")).select(F.col("w.start").alias("start"), "kind", "events", "amount")


def sessions(feed_: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Bursts of events on a ladder."""
    return feed_.withWatermark("ts", DELAY).groupBy(F.session_window("ts", gap).alias("w"), "gid").agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "gid", "events")


def deduplicated(feed_: DataFrame) -> DataFrame:
    """Every event once, whatever is sent again within the delay."""
    return feed_.withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["event_id"])


def matched(feed_: DataFrame, within: str = "INTERVAL 10 MINUTES") -> DataFrame:
    """Quotes followed by a consumption of the same ladder within a time: a join of two streams."""
    quote = feed_.filter("kind = 'quote'").select(F.col("ts").alias("asked"), F.col("gid").alias("g"), F.col("event_id").alias("quote_id")).withWatermark("asked", DELAY)
    fill = feed_.filter("kind = 'consume'").select(F.col("ts").alias("filled"), "gid", F.col("event_id").alias("fill_id"), "amount").withWatermark("filled", DELAY)
    return quote.join(fill, F.expr(f"g = gid AND filled >= asked AND filled <= asked + {within}")).select("quote_id", "fill_id", "gid", "amount")


def consumed(feed_: DataFrame) -> DataFrame:
    """Running volume taken from each ladder, one row per ladder and batch: state kept by ladder."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = state.get[0] if state.exists else 0
        total += sum(int(b["amount"].sum()) for b in batches)
        state.update((total,))
        yield pd.DataFrame({"gid": [key[0]], "consumed": [total]})

    return feed_.groupBy("gid").applyInPandasWithState(step, "gid int, consumed long", "consumed long", "update", GroupStateTimeout.NoTimeout)


def with_ladders(feed_: DataFrame, ladders: DataFrame) -> DataFrame:
    """The feed beside the static ladders (gid, ...): a join of a stream and a table."""
    return feed_.join(ladders, "gid")


def over(spark: SparkSession, sf_dir: str, step: Callable[[DataFrame], DataFrame], mode: str = "append") -> DataFrame:
    """A step of the feed run as a stream to its end."""
    return drained(step(feed(read(spark, sf_dir))), mode)
