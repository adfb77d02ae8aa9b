from tierflow.llm import decontaminate


def test_items_without_an_id_and_of_few_words_are_found(spark):
    docs = spark.createDataFrame([(1, "so the red fox ran and the red fox hid"), (2, "red the fox"), (3, "one two three four five six seven"), (4, "The red, fox")], "doc_id long, text string")
    bench = spark.createDataFrame([(7, "the Red fox"), (None, "one two three four five six seven"), (None, "hid")], "item_id long, text string")
    want = {(1, 7, 1, 3, 1.0), (1, None, 9, 1, 1.0), (3, None, 0, 7, 1.0), (4, 7, 0, 3, 1.0)}
    for group in (decontaminate.GROUP_SHINGLES, 20):
        assert {tuple(r) for r in decontaminate.matches(docs, bench, group=group).collect()} == want
        assert {r.doc_id for r in decontaminate.decontaminated(docs, bench, group=group).collect()} == {2}
