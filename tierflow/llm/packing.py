"""Pack token pieces into near-equal windows by Karmarkar-Karp multiway differencing.

Documents become ids; an id sequence gives full windows of its own and a rest,
which is cut into short near-equal pieces. A task differences the pieces it has
gathered into ``k`` windows: every piece starts as a partition with one used
slot, and the two partitions with the largest imbalance merge, the fullest slot
of one onto the emptiest of the other, until one partition is left. ``k`` starts
at the least count that could hold the tokens and rises while a window exceeds
the capacity. No shuffle is needed: any task packs what it reads.
"""

from __future__ import annotations

import bisect
import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import alone, partition_number
from .piece_encoder import CACHE_PIECES, encoder, public_path

WINDOW = 2048
PIECE = 512  # longest piece of a document's rest
TAIL = (64, 32, 16, 8)
POOL_TOKENS = 384 * WINDOW  # tokens that one differencing run balances
END_ID = 1
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, sequence_tokens long"


def difference(sizes: np.ndarray, k: int) -> np.ndarray:
    """Window number (0 to k-1) of every size by k-way largest differencing.

    A partition holds the sums of its used slots in ascending order. Its
    imbalance is the largest less the least, or the largest alone while a slot is
    empty. Of equal imbalances the partition merged last goes first and single
    sizes last, in their order, so the result is a function of the sizes. A
    partition with an empty slot thus stays the largest while it takes sizes, and
    takes in bulk those that no other partition precedes.
    """
    n = len(sizes)
    if k <= 1 or n == 0:
        return np.zeros(n, dtype=np.int64)
    order = np.argsort(-sizes, kind="stable")
    ranked = sizes[order].tolist()
    falling = [-size for size in ranked]
    slot_of, parent = list(range(n)), np.arange(n)  # a slot has the rank of the size that opened it; a slot that went onto another has it as parent
    heap: list[tuple] = []  # merged partitions: imbalance and number, both negative, sums and slots
    at = made = 0
    while at < n or len(heap) > 1:
        if heap and (at == n or -heap[0][0] >= ranked[at]):
            sums, slots = heapq.heappop(heap)[2:]
        else:
            sums, slots = [ranked[at]], [at]
            at += 1
        if heap and (at == n or -heap[0][0] >= ranked[at]):
            sums, slots = _merged((sums, slots), heapq.heappop(heap)[2:], k, parent)
        elif at < n and len(sums) < k:
            to = min(at + k - len(sums), bisect.bisect_left(falling, heap[0][0]) if heap else n)
            sums, slots = ranked[at:to][::-1] + sums, [*range(to - 1, at - 1, -1), *slots]
            at = to
        elif at < n:
            total, slot = sums.pop(0) + ranked[at], slots.pop(0)
            slot_of[at] = slot
            at += 1
            i = bisect.bisect_left(sums, total)
            sums.insert(i, total)
            slots.insert(i, slot)
        made += 1
        heapq.heappush(heap, ((sums[0] if len(sums) == k else 0) - sums[-1], -made, sums, slots))
    while (parent[parent] != parent).any():
        parent = parent[parent]
    last = heap[0][3]
    window = np.empty(n, dtype=np.int64)
    window[last] = np.arange(len(last))
    out = np.empty(n, dtype=np.int64)
    out[order] = window[parent[slot_of]]
    return out


def _merged(one: tuple[list, list], other: tuple[list, list], k: int, parent: np.ndarray) -> tuple[list, list]:
    """Sums and slots of two partitions as one, the emptiest slots of one on the fullest of the other."""
    (big, big_slots), (small, small_slots) = (one, other) if len(one[0]) >= len(other[0]) else (other, one)
    both = max(0, len(big) + len(small) - k)  # for these no empty slots are left: the emptiest of one meet the emptiest of the other, in opposing order
    parent[small_slots[:both]] = big_slots[:both][::-1]
    sums = [a + b for a, b in zip(big[:both], small[:both][::-1])] + big[both:] + small[both:]
    ranked = sorted(zip(sums, big_slots + small_slots[both:]))
    return [a for a, _ in ranked], [slot for _, slot in ranked]


def windows(sizes: np.ndarray, capacity: int = WINDOW) -> tuple[np.ndarray, int]:
    """Assignment and window count; the count rises whenever a window exceeds the capacity. No size may exceed it."""
    k = max(1, -(-int(sizes.sum()) // capacity))
    while True:
        at = difference(sizes, k)
        if not len(sizes) or np.bincount(at, weights=sizes, minlength=k).max() <= capacity:
            return at, k
        k += max(1, k // 256)


def cut(n: int, window: int = WINDOW, piece: int = PIECE) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: whole windows, then its rest as near-equal pieces and a tail of halving ones, which let windows level out."""
    full, rest = divmod(n, window)
    out = [(i * window, window) for i in range(full)]
    at, tail = full * window, []
    for size in TAIL:
        if rest > 4 * size:
            tail.append(size)
            rest -= size
    if rest:
        m = -(-rest // piece)
        edges = [at + rest * i // m for i in range(m + 1)]
        out += [(a, b - a) for a, b in zip(edges, edges[1:])]
        at += rest
    for size in tail:
        out.append((at, size))
        at += size
    return out


def pack(docs: DataFrame, tokenizer: str | None = None, window: int = WINDOW, piece: int = PIECE, pool_tokens: int = POOL_TOKENS, pieces: int = CACHE_PIECES) -> DataFrame:
    """One row per piece of every document of ``docs`` (doc_id, text; other columns are ignored).

    Null and empty texts are the end id alone; a null doc_id stays null. Repeated
    rows are packed each. An empty table gives no rows. A task keeps at most
    ``pool_tokens`` of cut pieces before it packs them, and its worker the ids of
    at most ``pieces`` words.
    """
    path = tokenizer or public_path("byte_bpe_50k.json")
    end = np.array([END_ID], dtype="<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("tokens")
        enc, base, done = encoder(path, pieces=pieces), partition_number() << 40, 0
        held: list[tuple] = []
        weight = 0

        def flush(rows: list[tuple]) -> pa.RecordBatch:
            nonlocal done
            sizes = np.array([r[2] for r in rows], dtype=np.int64)
            whole = sizes == window
            at = np.empty(len(rows), dtype=np.int64)
            n_whole = int(whole.sum())
            at[whole] = np.arange(n_whole)
            part, k = windows(sizes[~whole], window)
            at[~whole] = n_whole + part
            order = np.argsort(at, kind="stable")
            total = np.cumsum(sizes[order])
            first = np.concatenate([[True], at[order][1:] != at[order][:-1]])
            before = np.maximum.accumulate(np.where(first, total - sizes[order], 0))
            offset = np.empty(len(rows), dtype=np.int64)
            offset[order] = total - sizes[order] - before
            fill = np.bincount(at, weights=sizes).astype(np.int64)[at]
            seq = base + done + at
            done += n_whole + k
            cols = list(zip(*rows))
            return pa.RecordBatch.from_arrays(
                [*(pa.array(c, pa.int64()) for c in cols), pa.array(seq), pa.array(offset), pa.array(fill)],
                names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "sequence_tokens"],
            )

        for batch in batches:
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                ids = enc.encode(text) + end
                n = len(ids) // 4
                for start, length in cut(n, window, piece):
                    held.append((doc_id, start, length, zlib.crc32(ids[4 * start : 4 * (start + length)]), n))
                    weight += length
                if weight >= pool_tokens:
                    yield flush(held)
                    held, weight = [], 0
        if held:
            yield flush(held)

    return docs.select(docs["doc_id"].cast("long"), "text").mapInArrow(run, SCHEMA)
