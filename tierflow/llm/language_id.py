"""Language identification with hyperdimensional profiles.

Every letter has a random vector of +1 and -1. A trigram is bound as the product
of its letters' vectors, each rotated by its position; a text is the bundle (sum)
of its trigrams; a language is the bundle of its training texts. The language of
a text is the prototype with the greatest cosine. Bundles are sums, so a text of
any length is one count per distinct trigram times that trigram's vector.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

DIM = 1024
SAMPLE_PER_LANG = 512  # documents of a language that the prototypes are fitted on, at most
SALTS = 64
GROUP_CHARS = 400_000  # characters that are bundled at once

_vectors: dict[int, np.ndarray] = {}
_letters: list[np.ndarray] = []


def letter_vector(code: int) -> np.ndarray:
    if code not in _vectors:
        _vectors[code] = (np.random.Generator(np.random.Philox(key=code)).integers(0, 2, DIM, dtype=np.int8) * 2 - 1).astype(np.int8)
    return _vectors[code]


def _is_letter() -> np.ndarray:
    if not _letters:
        _letters.append(np.fromiter((chr(i).isalpha() for i in range(0x110000)), dtype=bool, count=0x110000))
    return _letters[0]


def codes(text: str) -> np.ndarray:
    """Lower-cased letters as code points, every run of anything else as one space, with a space at either end."""
    raw = np.frombuffer(f" {text.lower()} ".encode("utf-32-le", "replace"), dtype="<u4")
    letters = np.where(_is_letter()[raw], raw, 32)
    keep = np.concatenate([[True], (letters[1:] != 32) | (letters[:-1] != 32)])
    return letters[keep]


def bundles(texts: list[np.ndarray]) -> np.ndarray:
    """One float32 row of DIM per code array."""
    out = np.zeros((len(texts), DIM), dtype=np.float32)
    todo: list[tuple[int, np.ndarray]] = []
    for i, x in enumerate(texts):
        todo += [(i, x[a : a + GROUP_CHARS + 2]) for a in range(0, max(len(x) - 2, 0), GROUP_CHARS)]
    start = 0
    while start < len(todo):
        size, stop = 0, start
        while stop < len(todo) and stop - start < 128 and (stop == start or size + len(todo[stop][1]) <= GROUP_CHARS):
            size += len(todo[stop][1])
            stop += 1
        group = todo[start:stop]
        keys = [(x[:-2].astype(np.int64) << 42) | (x[1:-1].astype(np.int64) << 21) | x[2:] for _, x in group]
        row = np.repeat(np.arange(len(group)), [len(k) for k in keys])
        grams, at = np.unique(np.concatenate(keys), return_inverse=True)
        for a in range(0, len(grams), 8192):  # distinct trigrams a step, so that memory does not follow the alphabet
            part = grams[a : a + 8192]
            inside = (at >= a) & (at < a + len(part))
            counts = np.bincount(row[inside] * len(part) + at[inside] - a, minlength=len(group) * len(part)).reshape(len(group), -1)
            np.add.at(out, [i for i, _ in group], counts.astype(np.float32) @ gram_vectors(part))
        start = stop
    return out


def gram_vectors(grams: np.ndarray) -> np.ndarray:
    bound = None
    for shift, turn in ((42, 2), (21, 1), (0, 0)):
        alphabet, at = np.unique((grams >> shift) & 0x1FFFFF, return_inverse=True)
        rotated = np.stack([np.roll(letter_vector(int(c)), turn) for c in alphabet])[at]
        bound = rotated if bound is None else bound * rotated
    return bound.astype(np.float32)


def fit(docs: DataFrame, learn: Column, per_lang: int = SAMPLE_PER_LANG) -> dict[str, np.ndarray]:
    """Unit prototypes by language, of at most ``per_lang`` documents each, taken by hash of doc_id from rows where ``learn`` holds and lang is not null."""
    where = Window.partitionBy("lang", F.pmod(F.col("_h"), F.lit(SALTS))).orderBy("_h", "doc_id")
    picked = (
        docs.filter(learn & F.col("lang").isNotNull() & F.col("text").isNotNull())
        .select("doc_id", "lang", F.xxhash64("doc_id").alias("_h"))
        .withColumn("_n", F.row_number().over(where))
        .filter(F.col("_n") <= max(1, per_lang // SALTS))
        .select("doc_id", "lang")
        .distinct()
    )
    sample = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("lang", "text")  # bounded by per_lang

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = batch.column("lang").to_pylist()
            for lang, row in zip(langs, bundles([codes(t or "") for t in batch.column("text").to_pylist()])):
                norm = float(np.linalg.norm(row))
                if norm:
                    sums[lang] = sums.get(lang, 0) + row / norm
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums)), pa.array([v.astype("<f8").tobytes() for v in sums.values()])], names=["lang", "part"])

    total: dict[str, np.ndarray] = {}
    for lang, part in sample.coalesce(16).mapInArrow(run, "lang string, part binary").collect():
        total[lang] = total.get(lang, 0) + np.frombuffer(part, dtype="<f8")
    return {k: (total[k] / np.linalg.norm(total[k])).astype(np.float32) for k in sorted(total)}


def predict(docs: DataFrame, prototypes: dict[str, np.ndarray]) -> DataFrame:
    """doc_id, lang_pred, score (the cosine, 0 to 1) per row of ``docs`` (doc_id, text; other columns are ignored).

    Null texts, texts without a letter and an empty set of prototypes give ``und`` and 0.
    Equal cosines go to the language that sorts first. Repeated rows are judged each.
    """
    langs = list(prototypes)
    base = np.stack([prototypes[k] for k in langs]) if langs else np.zeros((0, DIM), np.float32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            got = [("und", 0.0)] * batch.num_rows
            texts = batch.column("text").to_pylist()
            for a in range(0, len(texts), 512):
                some = [(i, c) for i, t in enumerate(texts[a : a + 512], a) if t and len(c := codes(t)) > 2]
                if some and langs:
                    rows = bundles([c for _, c in some])
                    cos = rows @ base.T / np.maximum(np.linalg.norm(rows, axis=1, keepdims=True), 1e-9)
                    best = cos.argmax(axis=1)
                    for (i, _), b, c in zip(some, best.tolist(), cos[np.arange(len(best)), best].tolist()):
                        got[i] = (langs[b], min(1.0, max(0.0, c)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([x for x, _ in got]), pa.array([x for _, x in got], pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")
