"""Null, empty, repeated and very long texts, empty tables and clashing columns in the token and language operators."""

import zlib

import numpy as np
from pyspark.sql import functions as F

from tierflow.llm import language_id, near_dup, packing, token_records, toxicity
from tierflow.llm.common import scratch
from tierflow.llm.piece_encoder import public_path

LONG = "word after word " * 30_000
ROWS = [(1, None, "a"), (2, "", "b"), (3, "hello <|endoftext|> there", "c"), (3, "hello <|endoftext|> there", "c"), (None, "no id", "d"), (4, LONG, "e")]


def frame(spark):
    return spark.createDataFrame([(*r, 1) for r in ROWS], "doc_id long, text string, start string, ids long")


def library(name, text):
    from tokenizers import Tokenizer

    return [*Tokenizer.from_file(public_path(name)).encode(text or "", add_special_tokens=False).ids, 1]


def crc(ids):
    return zlib.crc32(np.array(ids, dtype="<u4").tobytes())


def test_pieces_hold_every_id_once_and_sequences_have_no_gap(spark):
    rows = packing.pack(frame(spark)).collect()
    want = {i: library("byte_bpe_50k.json", t) for i, t, _ in ROWS}
    for doc, ids in want.items():
        mine = sorted((r for r in rows if r.doc_id == doc), key=lambda r: r.start)
        assert sum(r.length for r in mine) == len(ids) * (2 if doc == 3 else 1) and all(r.doc_tokens == len(ids) for r in mine)
        assert all(r.ids_crc32 == crc(ids[r.start : r.start + r.length]) for r in mine)
        assert {x for r in mine for x in range(r.start, r.start + r.length)} == set(range(len(ids)))
    for seq in {r.sequence_id for r in rows}:
        at = 0
        for r in sorted((r for r in rows if r.sequence_id == seq), key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
    assert packing.pack(frame(spark).limit(0)).count() == 0


def test_records_come_back_in_order(spark):
    got = token_records.tokenized(spark, frame(spark), scratch(spark)).collect()
    at = 0
    for r in sorted(got, key=lambda r: r.start):
        ids = library("word_bpe_49k.json", next(t for i, t, _ in ROWS if i == r.doc_id))
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), crc(ids))
        at += len(ids)
    assert [r.doc_id for r in sorted(got, key=lambda r: r.start)] == [None, 1, 2, 3, 3, 4]


def test_languages_of_odd_texts(spark):
    docs = spark.createDataFrame([(i, x, k) for i, (x, k) in enumerate([("the cat sat on the mat", "en"), ("der Hund und die Katze", "de")] * 20)], "doc_id long, text string, lang string")
    odd = spark.createDataFrame([(100, None, "x"), (101, "123 ...", "x"), (102, "the mat and the cat", "x"), (103, LONG, "x")], "doc_id long, text string, score string")
    got = {r.doc_id: r.lang_pred for r in language_id.predict(odd, language_id.fit(docs, F.lit(True))).collect()}
    assert got[100] == got[101] == "und" and got[102] == "en" and got[103] in ("en", "de")


def test_toxicity_of_odd_texts(spark):
    net = toxicity.train(["a fine day", "you vile wretch"] * 30, [0, 1] * 30)
    rows = spark.createDataFrame([(1, None, 5.0), (2, "", 5.0), (3, "x" * 100_000, 5.0), (4, LONG, 5.0), (4, LONG, 5.0)], "doc_id long, text string, score double")
    got = toxicity.score(rows, net.dumped()).collect()
    assert len(got) == 5 and all(0 <= r.score <= 1 for r in got) and [r.score for r in got if r.doc_id < 3] == [0, 0]
    kept = toxicity.score(rows, net.dumped(), "_score")
    assert kept.columns == ["doc_id", "text", "score", "_score"] and kept.limit(0).count() == 0


def test_signatures_hold_the_earliest_of_all_points():
    draw = np.random.default_rng(3)
    for n in (1, 2, 40, 3000):
        shingles = draw.integers(0, max(1, n // 3), n).astype(np.uint64)
        items, weight = np.unique(shingles, return_counts=True)
        ranges = [(i, k, w) for i, w in zip(items, weight) for k in range(int(np.ceil(np.log2(w))) + 1)]
        low = np.array([0.0 if not k else 2.0 ** (k - 1) for _, k, _ in ranges])
        seeds = near_dup.mixed(np.array([i for i, _, _ in ranges], np.uint64) + np.array([k for _, k, _ in ranges], np.uint64) * near_dup._K)
        far = near_dup._earliest(seeds, low, np.maximum(low, 1), np.array([w for _, _, w in ranges]), 30 * near_dup.COMPONENTS / n, near_dup.COMPONENTS)
        assert (near_dup.signature(shingles) == far[1]).all()
