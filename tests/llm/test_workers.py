"""A worker goes from stage to stage: what one operator keeps in it goes when another one's task starts."""

import pyarrow as pa

from tierflow.llm import near_dup, packing, piece_encoder, shingles, toxicity

TEXTS = ["alpha beta gamma delta epsilon zeta", None, "", "one two three four five six seven"]


def _in_worker(spark):
    """Sizes of what the worker keeps: encoders, scorers, trigrams, words."""

    def look(batches):
        for _ in batches:
            yield pa.RecordBatch.from_arrays([pa.array([[len(piece_encoder._ENCODERS), len(toxicity._SCORERS), len(toxicity._BUCKETS), len(shingles._WORDS)]])], names=["kept"])

    return spark.range(1).coalesce(1).mapInArrow(look, "kept array<long>").collect()[0]["kept"]  # read to the end, so the worker stays


def test_stages_in_one_worker(spark):
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string").coalesce(1)
    net = toxicity.train([], []).dumped()
    first = packing.pack(docs).collect()
    encoders, *_ = _in_worker(spark)
    assert encoders == 1
    scores = [r["score"] for r in toxicity.score(docs, net).collect()]
    assert len(scores) == len(TEXTS)
    encoders, scorers, buckets, _ = _in_worker(spark)
    assert not encoders and scorers == 1 and buckets
    assert len(near_dup.sketches(docs).collect()) == len(TEXTS)
    encoders, scorers, buckets, words = _in_worker(spark)
    assert not encoders and not scorers and not buckets and words
    # and what comes back is made anew, with the same results
    assert packing.pack(docs).collect() == first
    assert _in_worker(spark)[0] == 1 and not _in_worker(spark)[3]
    assert [r["score"] for r in toxicity.score(docs, net).collect()] == scores
