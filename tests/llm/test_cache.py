"""The encoder's cache of pieces: bounded, right when it is cleared, and large enough for a writer's vocabulary."""

import numpy as np
import pytest
from tokenizers import Tokenizer

from tierflow.llm import token_records
from tierflow.llm.piece_encoder import PieceEncoder, encoder, public_path

RARE = [f"the rare{chr(97 + i % 26)}{chr(97 + i // 26)}z, Rare{chr(97 + i % 26)}q." for i in range(60)]
TEXTS = ["The word, the Word. the; w", "\u00c9lan \u00e9lan, \u00c9LAN! \u0130x \u0131x 12 it's don't", "a\nb\n\nc  d", "x", ",", " .", *RARE, "long" * 40 + "."]


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_ids_are_the_library_s_while_the_cache_is_cleared(name):
    mine, library = PieceEncoder(public_path(name), pieces=5), Tokenizer.from_file(public_path(name))
    for text in TEXTS * 2:
        assert np.frombuffer(mine.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids, text
        assert len(mine.cache) <= 5


def test_a_writer_does_not_encode_the_words_of_twenty_thousand_documents_twice(monkeypatch):
    mine, made = encoder(public_path("word_bpe_49k.json"), "<u2", token_records.PIECES), []
    monkeypatch.setattr(mine, "_letters", lambda word, lead: made.append(word) or b"")
    letters = "abcdefghijklmnopqrstuvwxyz"
    words = [a + b + c + d for a in letters for b in letters for c in letters for d in letters + "ABCDEFGHIJKLMNOPQR"][:750_000]
    for _ in range(2):
        mine.encode(" ".join(words))
    mine.cache.clear()
    assert len(made) == len(words)
