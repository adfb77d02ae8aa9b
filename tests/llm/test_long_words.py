from tierflow.llm import toxicity


def test_every_trigram_of_a_long_word_counts():
    start = "ab" * 128
    assert len(toxicity.grams(start + "x" * 500)) == 756
    assert toxicity.grams(start + "hate") != toxicity.grams(start + "love")
