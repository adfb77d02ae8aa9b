"""Ids are the library's, on texts with special tokens too."""

import numpy as np
import pytest

from tierflow.llm.piece_encoder import encoder, public_path

TEXTS = ["a <|endoftext|> b", "<|startoftext|>x<|endoftext|>", "<|endoftext|", "Plain words, and  two spaces.\n\nA line\t!", "", " ", "Ünïcode çafé 中文   x", "x" * 5000, "12345 67.8", "It's a test\n", "\x1c odd \x85"]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_ids_are_the_library_ids(name):
    from tokenizers import Tokenizer

    plain, enc = Tokenizer.from_file(public_path(name)), encoder(public_path(name))
    for text in [*TEXTS, " ".join(TEXTS)]:
        assert np.frombuffer(enc.encode(text), "<u4").tolist() == plain.encode(text, add_special_tokens=False).ids, text[:40]
