"""Shared pieces of the training-data operators: tables, scratch space, column hygiene."""

from __future__ import annotations

import ctypes
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SLICE = 200  # rows of a batch that are Python objects at a time
SIEVED = 10_000_000  # ids that a sieve holds, at four bytes each
_DROPS: dict[str, Callable[[], None]] = {}  # by owner, what frees the memory that it keeps in a worker from task to task
_OWNER: list[str] = []  # whose task ran last in this worker
SCHEMAS = {"documents": ("doc_id", "text"), "pages": ("page_id", "url", "html")}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """A new folder under the one that driver and executors share, ``spark.checkpoint.dir``. Only a local session may go without: it gets a folder of its own."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        ctx = spark.sparkContext
        if ctx.getCheckpointDir() is None:
            if not ctx.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
            ctx.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="tierflow-"))
        shared = ctx.getCheckpointDir()
    return f"{shared.rstrip('/')}/llm-{uuid.uuid4().hex}"


def written(df: DataFrame, path: str) -> DataFrame:
    """``df`` as a table under ``path``: cuts lineage and survives lost executors."""
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def removed(spark: SparkSession, path: str) -> None:
    """Delete scratch tables that nothing reads any more; ``path`` may be a pattern."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    system = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    for found in system.globStatus(where) or []:
        system.delete(found.getPath(), True)


def sieve(ids: DataFrame) -> Callable[[Column], Column]:
    """A test of a long column: true for all values of the one column of the table ``ids``, and for few others (one in 400 beside ``SIEVED`` ids).

    It spares a join by which whole texts would be shuffled, and goes before an exact
    one of the rows that it lets through. With more than ``SIEVED`` ids it lets all through.
    """
    if ids.count() > SIEVED:
        return lambda value: F.lit(True)
    known = np.unique(ids.select(F.hash(ids.columns[0])).toArrow().column(0).to_numpy())
    sent = ids.sparkSession.sparkContext.broadcast(known)

    @F.arrow_udf("boolean")
    def may(hashes: pa.Array) -> pa.Array:
        known, x = sent.value, hashes.to_numpy(zero_copy_only=False)
        if not len(known):
            return pa.array(np.zeros(len(x), bool))
        return pa.array(known[np.minimum(np.searchsorted(known, x), len(known) - 1)] == x)

    return lambda value: may(F.hash(value))


def map_rows(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]], schema: str) -> DataFrame:
    """``make()`` runs once a task and returns the function of its batches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = make()
        for batch in batches:
            if batch.num_rows:
                yield one(batch)

    return df.mapInArrow(run, schema)


def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All rows in order, few at a time: a batch of ten thousand texts is not copied into Python at once."""
    for batch in batches:
        for i in range(0, batch.num_rows, SLICE):
            yield batch.slice(i, SLICE)


def keeps(owner: str, drop: Callable[[], None]) -> None:
    _DROPS[owner] = drop


def alone(owner: str) -> None:
    """Called by a task: a worker goes on to later stages, where what other operators keep in it is of no use and is dropped."""
    if _OWNER != [owner]:
        for name, drop in _DROPS.items():
            if name != owner:
                drop()
        if _OWNER:
            freed()
        _OWNER[:] = [owner]


def freed() -> None:
    """Give memory that is no longer used back to the system, where the C library can."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def partition_number() -> int:
    return TaskContext.get().partitionId()


_LETTERS = re.compile(r"[^\W\d_]")


def has_letter(text: str) -> bool:
    return bool(_LETTERS.search(text))


def words_of(text: str) -> list[str]:
    """Lower-cased runs of letters, digits and underscores, and nothing else: punctuation, case and spacing never split near copies."""
    return re.findall(r"\w+", text.lower())
