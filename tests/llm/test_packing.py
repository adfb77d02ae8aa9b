"""Packing does each word's work once: differencing in bulk, marks apart from words, and words met again kept."""

import heapq

import numpy as np
import pytest
from tokenizers import Tokenizer

from tierflow.llm import packing, queries, token_records
from tierflow.llm.packing import difference, windows
from tierflow.llm.piece_encoder import PieceEncoder, public_path

FILES = ["byte_bpe_50k.json", "word_bpe_49k.json"]
MARKS = ["Élan,%%%", "word.###", "it's", "don't.'", "said.\"'", "x''", "l'été,", "'s", "a's,", "Word's'", "-dash-", "a--b", "e.g.", "<|endoftext", "u_v_", "naive`~", "12,%%%", "İx!!", "ĳ,;"]


def merged_one_by_one(sizes, k):
    """The loads of k-way largest differencing, every partition with all its k slots."""
    order = sorted(range(len(sizes)), key=lambda i: (-sizes[i], i))
    heap = [(-int(sizes[i]), 1, rank, [0] * (k - 1) + [int(sizes[i])], int(sizes[i])) for rank, i in enumerate(order)]
    heapq.heapify(heap)
    made = 0
    while len(heap) > 1:
        one, other = heapq.heappop(heap), heapq.heappop(heap)
        sums = sorted(a + b for a, b in zip(one[3], other[3][::-1]))
        made += 1
        heapq.heappush(heap, (sums[0] - sums[-1], 0, -made, [x - sums[0] for x in sums], one[4] + other[4]))
    sums, total = heap[0][3:]
    return [x + (total - sum(sums)) // k for x in sums]


@pytest.mark.parametrize("most", [1, 3, 10, 512])
def test_differencing_in_bulk_gives_the_loads_of_single_merges(most):
    draw = np.random.default_rng(most)
    for _ in range(40):
        n, k = int(draw.integers(1, 80)), int(draw.integers(2, 14))
        sizes = draw.integers(1, most + 1, n)
        at = difference(sizes, k)
        assert at.min() >= 0 and at.max() < k
        assert max(np.bincount(at, weights=sizes, minlength=k)) == max(merged_one_by_one(sizes, k))


def test_windows_are_nearly_full():
    sizes = np.concatenate([np.random.default_rng(1).integers(1, 513, 1500), np.repeat([64, 32, 16, 8], 900)])
    at, k = windows(sizes)
    assert np.bincount(at, weights=sizes).max() <= 2048 and sizes.sum() / (2048 * k) > 0.99


@pytest.mark.parametrize("name", FILES)
def test_words_with_marks_are_not_given_to_the_library(name, monkeypatch):
    mine, library, asked = PieceEncoder(public_path(name)), Tokenizer.from_file(public_path(name)), []
    mine.encode("one")
    monkeypatch.setattr(mine, "_library", lambda text, given=mine._library: asked.append(text) or given(text))
    words = [f"wo{chr(97 + i // 26)}{chr(97 + i % 26)}rd" for i in range(300)]
    text = " ".join(f"{w},%%% {w.title()}.### {w}..." for w in words)
    assert np.frombuffer(mine.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids
    assert len(asked) <= 3  # the marks
    for text in [*MARKS, " ".join(MARKS), "\n".join(MARKS)]:
        assert np.frombuffer(mine.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids, text


@pytest.mark.parametrize("name", FILES)
def test_words_met_again_stay_while_rare_ones_go(name, monkeypatch):
    mine, made = PieceEncoder(public_path(name), pieces=100), []
    monkeypatch.setattr(mine, "_letters", lambda word, lead, given=mine._letters: made.append(word) or given(word, lead))
    for i in range(2000):
        mine.encode(f"start the rare{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}{chr(97 + i // 676)} end")
        assert len(mine.cache) + len(mine.older) <= 100
    assert made.count("the") == made.count("end") == 1 and len(made) == 2003


def test_the_query_keeps_as_many_words_as_a_writer(monkeypatch):
    monkeypatch.setattr(queries, "table", lambda spark, d, name: name)
    monkeypatch.setattr(packing, "pack", lambda docs, **given: (docs, given))
    assert queries.op3_packing(None, "") == ("documents", {"pieces": token_records.PIECES})
