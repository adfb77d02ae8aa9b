"""Classes of near duplicates: what is shuffled, what becomes rows, and components in one task and in rounds."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tierflow.llm import common, near_dup


def shuffled(spark):
    """Bytes that all stages so far have written to shuffles."""
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))


def test_texts_of_unlinked_documents_are_not_shuffled(spark):
    rng = np.random.default_rng(1)
    texts = [" ".join(f"{x:x}" for x in rng.integers(1 << 40, size=1500)) for _ in range(120)]
    rows = [*enumerate(texts), (200, texts[7]), (201, texts[8] + " more"), (202, None), (None, texts[9]), (3, texts[3]), (4, texts[5])]
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as where the ids are many
    try:
        start = shuffled(spark)
        kept = near_dup.one_per_class(spark.createDataFrame(rows, "doc_id long, text string")).collect()
        written = shuffled(spark) - start
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    want = [*((i, texts[i]) for i in range(120) if i != 5), (4, texts[5]), (202, ""), (-1, texts[9])]  # the second text of id 4 stands for that of 5
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.text or "") for r in kept) == sorted(want)
    assert written < 0.5 * sum(map(len, texts))


@pytest.mark.parametrize("most", [10, 0])
def test_a_sieve_holds_back_no_id_and_few_others(spark, tmp_path, monkeypatch, most):
    ids = common.written(spark.createDataFrame([(3,), (-5,), (1 << 60,)], "x long"), f"{tmp_path}/ids")
    monkeypatch.setattr(common, "SIEVED", most)
    got = {r.x for r in spark.createDataFrame([(3,), (-5,), (1 << 60,), *((i,) for i in range(100, 200))], "x long").filter(common.sieve(ids)(F.col("x"))).collect()}
    assert got == ({3, -5, 1 << 60} if most else {3, -5, 1 << 60, *range(100, 200)})
    assert most == 0 or spark.range(50).filter(common.sieve(common.written(ids.limit(0), f"{tmp_path}/none"))(F.col("id"))).count() == 0


@pytest.mark.parametrize("most", [500_000, 3])
def test_components_in_one_task_and_in_rounds(spark, tmp_path, monkeypatch, most):
    monkeypatch.setattr(near_dup, "LINKS", most)
    rng = np.random.default_rng(2)
    name = [bytes([*rng.integers(0, 256, 15), 0]) for _ in range(300)]
    edges = [(i, i + 1) for i in range(60)] + [(100, i) for i in range(101, 150)] + [(150, 150)] + [tuple(x) for x in rng.integers(160, 300, (90, 2)).tolist()]
    root = list(range(300))
    for _ in root:
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    groups = {}
    for a, b in edges:
        if a != b:
            groups.setdefault(root[a], set()).update((name[a], name[b]))
    want = {(bytes(x), min(g)) for g in groups.values() for x in g}
    got = near_dup.components(spark.createDataFrame([(name[a], name[b]) for a, b in edges], "a binary, b binary"), f"{tmp_path}/c").collect()
    assert len(got) == len(want) and {(bytes(r.node), bytes(r.root)) for r in got} == want


def test_no_links_have_no_components(spark, tmp_path):
    assert near_dup.components(spark.createDataFrame([], "a binary, b binary"), f"{tmp_path}/c").count() == 0


def test_a_member_becomes_rows_only_for_hubs_of_other_components(spark):
    hubs = [(bytes([100 + i]), b"r" if i else b"q", 10 if i < 7 else 100, i) for i in range(8)]
    rows = [(bytes([i]), i, 10, b"r", hubs) for i in range(50)]
    members = spark.createDataFrame(rows, "node binary, doc long, size long, root binary, hubs array<struct<hub:binary,hub_root:binary,hub_size:long,hub_doc:long>>")
    got = near_dup._faced(members, 0.8)
    assert {(bytes(r.a), bytes(r.b), r.doc_a, r.doc_b) for r in got.collect()} == {(bytes([i]), b"d", i, 0) for i in range(50)} and got.count() == 50
