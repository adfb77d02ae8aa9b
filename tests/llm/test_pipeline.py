"""The whole pipeline on null, empty, repeated and planted rows, and on empty tables."""

import corpus_pipeline
from pyspark.sql import functions as F

from tierflow.llm.common import table

BUSY = " ".join(f"plain{i} words{i * 7} follow{i * 3} here" for i in range(40))
ITEM = " ".join(f"question{i} answer{i * 5}" for i in range(15))
COPY = BUSY.replace("plain7 ", "other ")


def tables(spark, folder, rows):
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score string")
    docs.write.parquet(f"{folder}/documents.parquet")
    real = "/root/testdata/sf0.001"
    # the classifier learns from the labelled rows of the given tables, whose ids are moved out of the way
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{real}/{name}.parquet").write.parquet(f"{folder}/{name}.parquet")
    spark.createDataFrame([(10**6, ITEM)], "item_id long, text string").write.mode("append").parquet(f"{folder}/benchmark.parquet")
    return str(folder)


def staged(spark, folder):
    """What each stage keeps, by doc_id, without the written tables between."""
    docs, kept = table(spark, folder, "documents"), {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, folder)
        docs = spark.createDataFrame(docs.collect(), docs.schema)
        kept[name] = docs
    return kept


def test_odd_rows_fare_as_the_stages_say(spark, tmp_path):
    given = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").filter("doc_id < 100000")
    train = [(r.doc_id, r.text, r.lang, r.source, r.n_chars, "x") for r in given.collect()]
    odd = [
        (500_001, None, None, None, None, None),
        (500_002, "", "en", "a", 0, "x"),
        (500_003, BUSY, "en", "a", 1, "x"),
        (500_003, BUSY, "en", "a", 1, "x"),
        (500_004, COPY, "en", "b", 1, "x"),
        (None, "a row without an id, and with no copy anywhere in here", "en", "b", 1, "x"),
        (500_005, f"before the passage {ITEM} and after it", "en", "b", 1, "x"),
        (500_006, "the password = hunter2hunter2 was left in this text", "en", "b", 1, "x"),
    ]
    folder = tables(spark, tmp_path, train + odd)
    kept = staged(spark, folder)
    ids = {name: [r.doc_id for r in d.select("doc_id").collect()] for name, d in kept.items()}
    columns = table(spark, folder, "documents").columns
    assert all(d.columns == columns for d in kept.values())
    mine = {name: sorted(x for x in found if x and x > 500_000) for name, found in ids.items()}
    assert mine["toxicity"] == [500_001, 500_002, 500_003, 500_003, 500_004, 500_005, 500_006]
    assert mine["near_duplicates"] == [500_001, 500_002, 500_003, 500_005, 500_006]
    assert mine["decontamination"] == mine["secrets"] == [500_001, 500_002, 500_003, 500_006]
    assert all(None in found for found in ids.values())
    masked = {r.doc_id: r.text for r in kept["secrets"].filter("doc_id > 500000").collect()}
    assert masked[500_001] is None and masked[500_002] == "" and masked[500_003] == BUSY and "hunter2" not in masked[500_006]

    packed = corpus_pipeline.run(spark, folder)
    per = packed.groupBy("doc_id").agg(F.sum("length").alias("n"), F.max("doc_tokens").alias("all"))
    got = {r.doc_id: (r.n, r.all) for r in per.collect()}
    assert set(got) == set(ids["secrets"]) and all(n == every for n, every in got.values())
    assert got[500_001] == got[500_002] == (1, 1)


def test_no_documents_no_pieces(spark, tmp_path):
    assert corpus_pipeline.run(spark, tables(spark, tmp_path, [])).count() == 0
