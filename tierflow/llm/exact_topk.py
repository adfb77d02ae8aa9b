"""Exact top-k by distributed histogram selection.

Vectors are packed into blocks. Every data block meets every query block on a
group key: the query set is repeated once per group, so neither side is ever
whole in one place. A pass scores all pairs of a block with one matrix product
and counts, for every query, how many scores lie in each bin of the interval
that is known to hold the k-th best; the counts are summed over the cluster and
the interval shrinks to one bin. Scores are whole numbers, so it ends at the
k-th value itself. Blocks hold vectors of like magnitude: their products are taken
in doubles, in 64-bit integers or in unbounded ones, whichever is exact. A last pass keeps what is above it and, of what equals it,
the smallest ids that fit, first in each block, then among the blocks' survivors.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import scratch, written

K = 5
BINS = 1024
BLOCK_ROWS, QUERY_ROWS = 4096, 1024
GROUP_BLOCKS = 16  # data blocks that share one copy of the queries
SPREAD = 64  # groups beyond which they are full
SLICE_ROWS = 32  # scores of a slice of which the maximum is taken
SCALE = 256.0
DOUBLE, LONG = 1 << 53, 1 << 63  # sums below are exact in doubles, in 64-bit integers


def scaled(vectors: DataFrame, scale: float = SCALE) -> DataFrame:
    """vec_id and its components as floor(scale * x); vectors that are null or hold null or non-finite components take no part."""
    x = F.col("embedding")

    def whole(e: Column) -> Column:
        y = F.lit(scale) * e.cast("double")
        return F.when(F.abs(y) < F.lit(float(1 << 52)), F.floor(y).cast("double")).otherwise(y)  # larger ones are whole, and may exceed a long

    sound = x.isNotNull() & F.col("vec_id").isNotNull() & F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    return vectors.select("vec_id", "embedding").filter(sound).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform(x, whole).alias("v"))


def blocks(vectors: DataFrame, rows: int) -> DataFrame:
    """Blocks of at most ``rows`` vectors of one length and magnitude (2^16, 2^28 or more): n, dim, ids and components as bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], list] = {}

        def flush(key: tuple[int, int]) -> pa.RecordBatch:
            part, dim = held.pop(key), key[0]
            ids = np.array([i for i, _ in part], dtype="<i8")
            values = np.array([v for _, v in part], dtype="<f8").reshape(len(part), dim)
            return pa.RecordBatch.from_arrays([pa.array([len(part)], pa.int32()), pa.array([dim], pa.int32()), pa.array([ids.tobytes()]), pa.array([values.tobytes()])], names=["n", "dim", "ids", "values"])

        for batch in batches:
            for i, v in zip(batch.column("vec_id").to_pylist(), batch.column("v").to_pylist()):
                top = max(map(abs, v), default=0)
                key = (len(v), (top >= 1 << 16) + (top >= 1 << 28))
                held.setdefault(key, []).append((i, v))
                if len(held[key]) >= rows:
                    yield flush(key)
        for key in list(held):
            yield flush(key)

    return vectors.mapInArrow(run, "n int, dim int, ids binary, values binary")


def _groups(n_blocks: int) -> int:
    """Groups of the data blocks: up to four times as many as hold ``GROUP_BLOCKS`` each, while that keeps more cores busy."""
    full = -(-n_blocks // GROUP_BLOCKS)
    return max(1, full, min(n_blocks, 4 * full, SPREAD))


def _pairs(data: DataFrame, asked: DataFrame, groups: int) -> DataFrame:
    """Every data block beside every query block of its length, by group.

    The repeated queries are many times the table they come from, by whose size
    they would be broadcast through the driver, so both sides are shuffled. The right
    side is the one a task buffers: a group's data blocks, however many queries pass by.
    """
    left = data.withColumn("g", F.pmod(F.xxhash64("ids"), F.lit(groups)).cast("int"))
    right = asked.withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    right = right.select("g", "dim", *[F.col(c).alias(f"q_{c}") for c in asked.columns if c != "dim"])
    return right.hint("merge").join(left.hint("merge"), ["g", "dim"])


def _products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products of whole numbers; those beyond a long are the next long that is free."""
    reach = np.abs(q).max(initial=0) * np.abs(x).max(initial=0) * max(q.shape[1], 1)
    if reach < DOUBLE:
        return np.rint(q @ x.T).astype(np.int64)
    if reach < LONG / 2:
        return q.astype(np.int64) @ x.astype(np.int64).T
    big = [[int(e) for e in v] for v in x.tolist()]
    asked = [[int(e) for e in v] for v in q.tolist()]
    return np.array([[max(LEAST, min(LONG - 1, sum(a * b for a, b in zip(u, v)))) for v in big] for u in asked], dtype=np.int64).reshape(len(q), len(x))


def _scores(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, query ids, and scores by query; a query's own row scores below all."""
    ids, qids = np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["q_ids"], "<i8")
    x = np.frombuffer(row["values"], "<f8").reshape(len(ids), row["dim"])
    q = np.frombuffer(row["q_values"], "<f8").reshape(len(qids), row["dim"])
    s = _products(q, x)
    order = np.argsort(ids, kind="stable")
    at = np.searchsorted(ids[order], qids)
    for j in np.flatnonzero(ids[order][np.minimum(at, len(ids) - 1)] == qids):
        s[j, order[at[j] : np.searchsorted(ids[order], qids[j], "right")]] = LOWEST
    return ids, qids, s


LOWEST = -LONG  # the score of a query with its own row
NO_LIMIT = -LONG + 1  # below every score of a pair
LEAST = -LONG + 2


def _floor(s: np.ndarray, k: int) -> np.ndarray:
    """Per query a score that at least k of its scores reach: the k-th of the maxima of slices."""
    slices = s.shape[1] // SLICE_ROWS
    if slices < k:
        return np.full((len(s), 1), LOWEST)
    tops = s[:, : slices * SLICE_ROWS].reshape(len(s), SLICE_ROWS, slices).max(axis=1)
    return np.partition(tops, slices - k, axis=1)[:, slices - k, None]


def _histogram(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(query, bin, count) of the scores from each query's lower limit on; scores beyond the interval fall into bin BINS.

        No score below the block's own k-th can be the cluster's, so bins below its bin are not sent, and scores below
        a floor that k of the block reach are not counted: counts from above are the same up to k.
        """
        for batch in batches:
            for row in batch.to_pylist():
                _, qids, s = _scores(row)
                low, width = np.frombuffer(row["q_low"], "<i8")[:, None], np.frombuffer(row["q_width"], "<i8")[:, None]
                at = np.flatnonzero(s >= np.maximum(low, _floor(s, k)))
                j = at // s.shape[1]
                # unsigned, as scores and limits may lie further apart than a long
                bins = np.minimum((s.ravel()[at].view(np.uint64) - low[j, 0].view(np.uint64)) // width[j, 0].view(np.uint64), np.uint64(BINS)).astype(np.int64)
                key, count = np.unique(j * (BINS + 1) + bins, return_counts=True)
                which, b = np.divmod(key, BINS + 1)
                upto = np.cumsum(count)
                above = upto[np.searchsorted(which, which, "right") - 1] - upto
                sent = above < k
                yield pa.RecordBatch.from_arrays([pa.array(qids[which[sent]]), pa.array(b[sent], pa.int32()), pa.array(count[sent])], names=["query_id", "bin", "n"])

    return run


def _select(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Scores above the k-th value, and of those equal to it the block's smallest ids, as many as can be needed."""
        for batch in batches:
            for row in batch.to_pylist():
                ids, qids, s = _scores(row)
                low = np.frombuffer(row["q_low"], "<i8")
                spare = np.frombuffer(row["q_spare"], "<i8")
                out = []
                for j in np.flatnonzero((s >= low[:, None]).any(axis=1)):
                    above = np.flatnonzero(s[j] > low[j])
                    same = np.flatnonzero(s[j] == low[j])
                    if len(same) > spare[j]:
                        same = same[np.argsort(ids[same], kind="stable")[: spare[j]]]
                    at = np.concatenate([above, same])
                    out.append((np.full(len(at), qids[j]), ids[at], s[j, at]))
                if out:
                    cols = [np.concatenate(c) for c in zip(*out)]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["query_id", "vec_id", "score"])

    return run


def top_k(vectors: DataFrame, queries: Column, k: int = K, scale: float = SCALE) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: the k highest integer inner products of every query row with all rows but those of its own id.

    ``vectors`` has vec_id and embedding; other columns are ignored. Rows of one
    vec_id are candidates each; as a query they are one, the smallest vector. Only vectors of the query's length are compared.
    Ties go to the smaller vec_id. Empty vectors score 0 with each other. Scores are
    exact; beyond a long they count as the long's end. No sound vectors or no queries: no rows.
    """
    spark = vectors.sparkSession
    base = scratch(spark)
    sound = scaled(vectors, scale)
    data = written(blocks(sound, BLOCK_ROWS), f"{base}/data")
    asked = sound.filter(queries).groupBy("vec_id").agg(F.min("v").alias("v"))
    asked = written(blocks(asked, QUERY_ROWS), f"{base}/asked")
    n_blocks = data.count()
    groups = _groups(n_blocks)

    def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                v = np.frombuffer(row["values"], "<f8").reshape(row["n"], row["dim"])
                yield pa.RecordBatch.from_arrays([pa.array([row["dim"]], pa.int32()), pa.array([min(float(np.sqrt((v * v).sum(axis=1)).max(initial=0)), 1e10)])], names=["dim", "norm"])

    # by Cauchy-Schwarz no score leaves [-reach, reach]
    reach = {r["dim"]: min(int(r["norm"] ** 2 * (1 + 1e-9)) + 1, LONG - 2) for r in data.mapInArrow(bound, "dim int, norm double").groupBy("dim").agg(F.max("norm").alias("norm")).collect()}

    def opened(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.to_pylist()
            for r in rows:
                low, n = -reach.get(r["dim"], 1), r["n"]
                r |= {"low": np.full(n, low, "<i8").tobytes(), "width": np.full(n, -(-(1 - 2 * low) // BINS), "<i8").tobytes(), "spare": np.full(n, k, "<i8").tobytes()}
            yield pa.RecordBatch.from_pylist(rows, schema=wide)

    wide = pa.schema([("n", pa.int32()), ("dim", pa.int32()), ("ids", pa.binary()), ("values", pa.binary()), ("low", pa.binary()), ("width", pa.binary()), ("spare", pa.binary())])
    state_schema = "n int, dim int, ids binary, values binary, low binary, width binary, spare binary"

    def narrowed(groups_: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Each query's next interval: the bin in which the count from above reaches k; with fewer than k scores, all of them."""
        for batch in groups_:
            rows = batch.to_pylist()
            for r in rows:
                low, width, spare = (np.frombuffer(r[c], "<i8").copy() for c in ("low", "width", "spare"))
                found: dict[int, list] = {}
                for h in r.pop("hist") or []:
                    found.setdefault(h["query_id"], []).append((h["bin"], h["n"]))
                for j, q in enumerate(np.frombuffer(r["ids"], "<i8").tolist()):
                    got = sorted(found.get(q, []), reverse=True)
                    total = 0
                    for b, n in got:
                        if total + n >= k:
                            low[j] += b * width[j]
                            spare[j] = k - total
                            break
                        total += n
                    else:
                        low[j], spare[j] = NO_LIMIT, k  # fewer than k candidates: every one is above
                    width[j] = -(-width[j] // BINS)
                r |= {"low": low.tobytes(), "width": width.tobytes(), "spare": spare.tobytes()}
                r.pop("block", None)
            yield pa.RecordBatch.from_pylist(rows, schema=wide)

    state = asked.mapInArrow(opened, state_schema)
    widest = -(-max([2 * x + 1 for x in reach.values()], default=1) // BINS)
    step = 0
    while True:
        counts = _pairs(data, state, groups).mapInArrow(_histogram(k), "query_id long, bin int, n long").groupBy("query_id", "bin").agg(F.sum("n").alias("n"))
        # every bin that is there holds a score, so the k highest are enough
        where = Window.partitionBy("query_id").orderBy(F.col("bin").desc())
        tops = counts.withColumn("r", F.row_number().over(where)).filter(F.col("r") <= k).drop("r")
        keyed = state.withColumn("block", F.xxhash64("ids"))
        owner = keyed.mapInArrow(_owners, "block long, query_id long")
        hist = owner.hint("merge").join(tops, "query_id")  # a row per query, whatever the size of the blocks says
        hist = hist.groupBy("block").agg(F.collect_list(F.struct("query_id", "bin", "n")).alias("hist"))
        state = written(keyed.join(hist, "block", "left").drop("block").mapInArrow(narrowed, state_schema), f"{base}/state-{step}")
        step += 1
        if widest == 1:
            break
        widest = -(-widest // BINS)
    found = _pairs(data, state, groups).mapInArrow(_select(k), "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _owners(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for block, ids in zip(batch.column("block").to_pylist(), batch.column("ids").to_pylist()):
            ids = np.frombuffer(ids, "<i8")
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), block)), pa.array(ids)], names=["block", "query_id"])
