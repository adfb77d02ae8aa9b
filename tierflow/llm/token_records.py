"""Tokenized documents as length-delimited binary records, with an offset index.

A record is: the payload's length as an unsigned 64-bit integer, the masked
checksum of those eight bytes, the payload, the payload's masked checksum. All
integers are little-endian; a masked checksum is the CRC-32 of zlib rotated
right by 15 bits plus a constant, so that a checksum stored inside checked data
does not cancel out. A payload is a document's ids, end id last, as unsigned 16-bit
integers where the vocabulary allows and 32-bit ones otherwise.

Documents are dealt by ranges of doc_id, so a shard holds consecutive documents
in ascending order and shards are in order as well. A shard's file is named by
its number and moved into place when whole: a repeated task writes the same file
again. The index, a Parquet table beside the shards, holds each record's place,
which lets a reader fetch any documents in any order.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import alone, partition_number, written
from .piece_encoder import encoder, public_path

END_ID = 1
MASK_DELTA = 0xA282EAD8  # fixed value of the public record framing
HEAD, FOOT = struct.Struct("<QI"), struct.Struct("<I")
INDEX_SCHEMA = "doc_id long, shard int, record long, position long, size long, n_tokens long, shard_start long"
SHARD_MB = 64  # text a shard is meant to hold
PIECES = 1_300_000  # of a writing worker's cache, some 190 MB: the vocabulary of prose outgrows 600,000 within 10,000 documents


def masked(data: bytes) -> int:
    crc = zlib.crc32(data)
    return (((crc >> 15) | (crc << 17)) + MASK_DELTA) & 0xFFFFFFFF


def frame(payload: bytes) -> bytes:
    size = struct.pack("<Q", len(payload))
    return size + FOOT.pack(masked(size)) + payload + FOOT.pack(masked(payload))


def unframe(record: bytes) -> bytes:
    """The payload of a framed record; ValueError if a length or checksum is wrong."""
    if len(record) < HEAD.size + FOOT.size:
        raise ValueError("record is cut off")
    size, check = HEAD.unpack_from(record)
    payload = record[HEAD.size : -FOOT.size]
    if masked(record[:8]) != check or len(payload) != size:
        raise ValueError("record length is damaged")
    if masked(payload) != FOOT.unpack(record[-FOOT.size :])[0]:
        raise ValueError("record payload is damaged")
    return payload


def id_dtype(path: str) -> str:
    from tokenizers import Tokenizer

    return "<u2" if Tokenizer.from_file(path).get_vocab_size() <= 1 << 16 else "<u4"


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


def write(docs: DataFrame, uri: str, tokenizer: str | None = None, shards: int | None = None) -> DataFrame:
    """Write ``docs`` (doc_id, text; other columns are ignored) under the shared folder ``uri``; returns the index.

    A null or empty text is a record of the end id alone. Null ids come first;
    rows of equal id are ordered by their text. No documents: an empty index, no shard.
    """
    spark = docs.sparkSession
    path = tokenizer or public_path("word_bpe_49k.json")
    dtype = id_dtype(path)
    end = np.array([END_ID], dtype=dtype).tobytes()
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    if shards is None:
        chars = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        shards = max(spark.sparkContext.defaultParallelism, int(chars >> 20) // SHARD_MB + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("tokens")
        enc, shard = encoder(path, dtype, PIECES), partition_number()
        batch = next(batches, None)
        if batch is None:
            return
        system, folder = opened(uri)
        system.create_dir(folder, recursive=True)
        final, draft = f"{folder}/shard-{shard:06d}.rec", f"{folder}/.draft-{uuid.uuid4().hex}"
        place = start = record = 0
        with system.open_output_stream(draft) as out:
            while batch is not None:
                rows = []
                for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                    payload = enc.encode(text) + end
                    framed = frame(payload)
                    out.write(framed)
                    n = len(payload) // enc.width
                    rows.append((doc_id, shard, record, place, len(framed), n, start))
                    place, start, record = place + len(framed), start + n, record + 1
                if rows:
                    cols = list(zip(*rows))
                    kinds = [pa.int64(), pa.int32(), *[pa.int64()] * 5]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=[x.split()[0] for x in INDEX_SCHEMA.split(", ")])
                batch = next(batches, None)
        system.move(draft, final)

    dealt = docs.repartitionByRange(shards, "doc_id").sortWithinPartitions("doc_id", "text")
    return written(dealt.mapInArrow(run, INDEX_SCHEMA), f"{uri}/index")


def read_ids(index: DataFrame, uri: str, dtype: str) -> DataFrame:
    """Fetch records by the index, checking every frame: doc_id, start (ids of all documents before), n_tokens, ids (binary, of ``dtype``)."""
    return _fetch(index, uri, "doc_id long, start long, n_tokens long, ids binary", lambda x: x, dtype, pa.binary())


def digests(index: DataFrame, uri: str, dtype: str) -> DataFrame:
    """As ``read_ids``, with the CRC-32 of the ids as unsigned 32-bit integers in place of the ids."""
    return _fetch(index, uri, "doc_id long, start long, n_tokens long, ids_crc32 long", lambda x: zlib.crc32(np.frombuffer(x, dtype=dtype).astype("<u4").tobytes()), dtype, pa.int64())


def with_starts(index: DataFrame) -> DataFrame:
    """The index with ``start``: a shard's ids follow those of the shards before it. The window runs over one row per shard."""
    totals = index.groupBy("shard").agg(F.sum("n_tokens").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return index.join(totals.select("shard", before.alias("base")), "shard").withColumn("start", F.col("base") + F.col("shard_start"))


def _fetch(index, uri, schema, final, dtype, kind) -> DataFrame:
    names = [x.split()[0] for x in schema.split(", ")]
    width = np.dtype(dtype).itemsize

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, folder = opened(uri)
        files: dict[int, pa.NativeFile] = {}
        try:
            for batch in batches:
                got = []
                for shard, position, size, n in zip(*(batch.column(c).to_pylist() for c in ("shard", "position", "size", "n_tokens"))):
                    if shard not in files:
                        if len(files) >= 16:
                            files.pop(next(iter(files))).close()
                        files[shard] = system.open_input_file(f"{folder}/shard-{shard:06d}.rec")
                    payload = unframe(files[shard].read_at(size, position))
                    if len(payload) != n * width:
                        raise ValueError("index and shard disagree")
                    got.append(final(payload))
                if got:
                    yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("start"), batch.column("n_tokens"), pa.array(got, kind)], names=names)
        finally:
            for f in files.values():
                f.close()

    return with_starts(index).select("doc_id", "start", "n_tokens", "shard", "position", "size").mapInArrow(run, schema)


def tokenized(spark: SparkSession, docs: DataFrame, uri: str, tokenizer: str | None = None) -> DataFrame:
    """Write, then read back: the round trip as one call."""
    path = tokenizer or public_path("word_bpe_49k.json")
    return digests(write(docs, uri, path), uri, id_dtype(path))
