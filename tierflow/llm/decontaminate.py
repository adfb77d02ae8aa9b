"""Documents that hold passages of benchmark items: SimHash of item-sized windows, Hamming blocks, exact similarity.

A document is read in windows of as many five-word shingles as an item has. A
window that shares too few shingles with the benchmark to reach the threshold
with any item is passed over; the others get a 64-bit SimHash in which every
shingle votes with its multiplicity. The items' fingerprints are filed by eight
blocks of eight bits, and in each block under all values within two bits. Two
fingerprints that differ in at most 23 bits differ in at most two bits of some
block, so every item within that radius is a candidate. Candidates are verified
by the exact weighted similarity of the shingle multisets. An item of fewer than
five words is looked up among the runs of as many words.

The benchmark is indexed in groups of at most ``GROUP_SHINGLES`` shingles. Documents
are read once per group, and a group's result is written and its index released before
the next group's is made: what the driver and a task hold does not grow with the benchmark.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import alone, removed, scratch, written
from .shingles import SHINGLE, overlap, shingle_hashes, word_hashes

THRESHOLD = 0.8
BLOCKS, WITHIN = 8, 2
RADIUS = BLOCKS * (WITHIN + 1) - 1  # at similarity 0.8 about ten bits differ, with a deviation of three
GROUP_SHINGLES = 2_000_000
SPAN = 1 << 15  # shingles whose votes are held at once
SIFT_BITS = 22
_NEAR = np.array([0, *(1 << i for i in range(8)), *((1 << i) | (1 << j) for i, j in combinations(range(8), 2))], dtype=np.uint8)


def votes(shingles: np.ndarray) -> np.ndarray:
    """±1 per shingle and bit."""
    bits = np.unpackbits(np.ascontiguousarray(shingles).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return bits.astype(np.int32) * 2 - 1


def fingerprints(shingles: np.ndarray, starts: np.ndarray, n: int) -> np.ndarray:
    """The SimHash of each window of ``n`` shingles at ``starts``, which ascend."""
    out = np.empty(len(starts), dtype=np.uint64)
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(starts, starts[i] + SPAN)))
        low = int(starts[i])
        sums = np.zeros((int(starts[j - 1]) + n - low + 1, 64), dtype=np.int32)
        np.cumsum(votes(shingles[low : low + len(sums) - 1]), axis=0, out=sums[1:])
        at = starts[i:j] - low
        out[i:j] = np.packbits(sums[at + n] - sums[at] > 0, axis=1, bitorder="little").view(np.uint64)[:, 0]
        i = j
    return out


def _order(match: tuple) -> tuple:
    return (match[0] is None, match[0] or 0, *match[1:])


class Index:
    """The items of one group, by size."""

    def __init__(self, items: list[tuple[int | None, str]], threshold: float = THRESHOLD):
        self.threshold = threshold
        self.ids, self.shingles = [], []
        self.short: dict[int, dict[int, list]] = {}  # words, their hash: ids of items
        for item_id, text in items:
            words = word_hashes(text)
            if 0 < len(words) < SHINGLE:
                self.short.setdefault(len(words), {}).setdefault(int(shingle_hashes(words)[0]), []).append(item_id)
            elif len(words):
                self.ids.append(item_id)
                self.shingles.append(shingle_hashes(words))
        sizes = np.array([len(s) for s in self.shingles], dtype=np.int64)
        self.known = np.unique(np.concatenate(self.shingles)) if self.shingles else np.empty(0, np.uint64)
        self.sieve = np.zeros(1 << SIFT_BITS, dtype=bool)
        self.sieve[(self.known >> np.uint64(64 - SIFT_BITS)).astype(np.int64)] = True
        self.prints = np.array([fingerprints(s, np.zeros(1, np.int64), len(s))[0] for s in self.shingles], dtype=np.uint64)
        self.sizes = np.unique(sizes).tolist()
        self.filed: dict[tuple[int, int, int], list[int]] = {}
        for i, (n, print_) in enumerate(zip(sizes.tolist(), self.prints)):
            for b, value in enumerate(np.array([print_]).view(np.uint8).tolist()):
                for v in (_NEAR ^ np.uint8(value)).tolist():
                    self.filed.setdefault((n, b, v), []).append(i)

    def marks(self, shingles: np.ndarray) -> np.ndarray:
        """Which shingles some item has."""
        out = self.sieve[(shingles >> np.uint64(64 - SIFT_BITS)).astype(np.int64)]
        at = np.flatnonzero(out)
        if len(at):
            x = shingles[at]
            place = np.minimum(np.searchsorted(self.known, x), len(self.known) - 1)
            out[at] = self.known[place] == x
        return out

    def near(self, n: int, print_: np.uint64) -> np.ndarray:
        """All items of size ``n`` within the radius of a fingerprint."""
        found = {i for b, v in enumerate(np.array([print_]).view(np.uint8).tolist()) for i in self.filed.get((n, b, v), ())}
        at = np.fromiter(sorted(found), dtype=np.int64, count=len(found))
        return at[np.bitwise_count(self.prints[at] ^ print_) <= RADIUS]

    def brief(self, words: np.ndarray) -> list[tuple[int | None, int, int, float]]:
        """The first run of every item of fewer than five words."""
        out = []
        for n, filed in self.short.items():
            if len(words) >= n:
                runs = shingle_hashes(words, n)
                wanted = np.fromiter(filed, dtype=np.uint64, count=len(filed))
                values, first = np.unique(runs, return_index=True)
                hit = np.isin(values, wanted)
                out += [(i, start, n, 1.0) for h, start in zip(values[hit].tolist(), first[hit].tolist()) for i in filed[h]]
        return out

    def matches(self, text: str | None) -> list[tuple[int | None, int, int, float]]:
        """(item_id, first word, words, similarity) of the best, then first, window of every item that the text holds."""
        words = word_hashes(text)
        shingles = shingle_hashes(words)
        out = self.brief(words)
        mark = self.marks(shingles) if len(shingles) and len(self.known) else np.zeros(0, dtype=bool)
        if not mark.any():
            return sorted(out, key=_order)
        total = np.concatenate([[0], np.cumsum(mark)])
        best: dict[int, tuple[float, int, int]] = {}
        for n in self.sizes:
            w = min(n, len(shingles))  # a shorter text is one window
            need = self.threshold * (n + w) / (1 + self.threshold)
            if w < need - 1e-9 or total[-1] < need - 1e-9:
                continue
            starts = np.flatnonzero(total[w:] - total[:-w] >= need - 1e-9)
            for start, print_ in zip(starts.tolist(), fingerprints(shingles, starts, w) if len(starts) else ()):
                for i in self.near(n, print_).tolist():
                    s = overlap(shingles[start : start + w], self.shingles[i])
                    if s >= self.threshold and (i not in best or s > best[i][0]):
                        best[i] = (s, start, w)
        size = min(SHINGLE, len(words))
        return sorted([*out, *((self.ids[i], start, w + size - 1, s) for i, (s, start, w) in best.items())], key=_order)


def groups(benchmark: DataFrame, group: int = GROUP_SHINGLES) -> list[DataFrame]:
    """The items in parts of about ``group`` shingles; an item's part is by hash of its id and text."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").filter("text IS NOT NULL")
    weight = items.agg(F.sum(F.length("text"))).first()[0] or 0  # shingles are fewer than characters
    n = -(-weight // group)
    return [items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == g) for g in range(n)]


def indexed(part: DataFrame, threshold: float = THRESHOLD) -> Index:
    return Index([tuple(r) for r in part.orderBy("item_id", "text").collect()], threshold)


def matches(self, text: str | None) -> list[tuple[int | None, int, int, float]]:
        """(item_id, first word, words, similarity) of the best, then first, window of every item that the text holds."""
        words = word_hashes(text)
        shingles = shingle_hashes(words)
        out = self.brief(words)
        mark = self.marks(shingles) if len(shingles) and len(self.known) else np.zeros(0, dtype=bool)
        if not mark.any():
            return sorted(out, key=_order)
        total = np.concatenate([[0], np.cumsum(mark)])
        best: dict[int, tuple[float, int, int]] = {}
        for n in self.sizes:
            w = min(n, len(shingles))  # a shorter text is one window
            need = self.threshold * (n + w) / (1 + self.threshold)
            if w < need - 1e-9 or total[-1] < need - 1e-9:
                continue
            starts = np.flatnonzero(total[w:] - total[:-w] >= need - 1e-9)
            for start, print_ in zip(starts.tolist(), fingerprints(shingles, starts, w) if len(starts) else ()):
                for i in self.near(n, print_).tolist():
                    s = overlap(shingles[start : start + w], self.shingles[i])
                    if s >= self.threshold and (i not in best or s > best[i][0]):
                        best[i] = (s, start, w)
        size = min(SHINGLE, len(words))
        return sorted([*out, *((self.ids[i], start, w + size - 1, s) for i, (s, start, w) in best.items())], key=_order)


def indexes(benchmark: DataFrame, threshold: float = THRESHOLD, group: int = GROUP_SHINGLES) -> Iterator[Index]:
    """The benchmark in groups, each fetched alone; an item's group is by hash of its id and text."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").filter("text IS NOT NULL")
    weight = items.agg(F.sum(F.length("text"))).first()[0] or 0  # shingles are fewer than characters
    n = -(-weight // group)
    for g in range(n):
        part = items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == g)
        yield Index([tuple(r) for r in part.orderBy("item_id", "text").collect()], threshold)


def matches(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, group: int = GROUP_SHINGLES) -> DataFrame:
    """doc_id, item_id, start, n_words, similarity: the best window of every item in every document that holds it.

    Documents need doc_id and text, the benchmark item_id and text; other columns are
    ignored. Null, empty and wordless texts hold nothing; items with such texts are
    in nothing. An item of fewer than five words is matched by these words in a row. Ties go to the first window. Repeated rows are reported each; null ids stay null.
    """
    spark, schema = docs.sparkSession, "doc_id long, item_id long, start long, n_words long, similarity double"
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    out, parts = spark.createDataFrame([], schema), groups(benchmark, group)
    for g, part in enumerate(parts):
        sent = spark.sparkContext.broadcast(indexed(part, threshold))

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            alone("shingles")
            for batch in batches:
                rows = [(d, *m) for d, t in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()) if t for m in sent.value.matches(t)]
                if rows:
                    kinds = [pa.int64()] * 4 + [pa.float64()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["doc_id", "item_id", "start", "n_words", "similarity"])

        found = docs.mapInArrow(run, schema)
        if len(parts) == 1:
            return found
        out = out.union(written(found, f"{scratch(spark)}/matches-{g}"))
        sent.destroy()
    return out


def decontaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, group: int = GROUP_SHINGLES) -> DataFrame:
    """The rows of ``docs``, with all their columns, whose text holds no item. Null, empty and wordless texts hold none; repeated rows are judged each."""
    spark, parts, before = docs.sparkSession, groups(benchmark, group), None
    for part in parts:
        sent = spark.sparkContext.broadcast(indexed(part, threshold))

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            alone("shingles")
            for batch in batches:
                yield batch.filter(pa.array([not sent.value.matches(t) for t in batch.column("text").to_pylist()], pa.bool_()))

        docs = docs.mapInArrow(run, T.StructType(docs.schema.fields))
        if len(parts) > 1:
            path = f"{scratch(spark)}/kept"
            docs = written(docs, path)
            sent.destroy()
            if before:
                removed(spark, before)
            before = path
    return docs
