"""Hashes of words and of word shingles, for the operators that compare texts."""

from __future__ import annotations

import numpy as np
import xxhash

from .common import keeps, words_of

SHINGLE = 5
REMEMBERED = 400_000  # words whose hash a worker keeps
_STEP = np.uint64(0x9E3779B97F4A7C15)


class _Words(dict):
    def __missing__(self, word: str) -> int:
        if len(self) >= REMEMBERED:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


_WORDS = _Words()
keeps("shingles", _WORDS.clear)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def word_hashes(text: str | None) -> np.ndarray:
    words = words_of(text) if text else []
    return np.fromiter(map(_WORDS.__getitem__, words), dtype=np.uint64, count=len(words))


def shingle_hashes(words: np.ndarray, size: int = SHINGLE) -> np.ndarray:
    """One hash per run of ``size`` words, in order; a shorter text is one shingle of all its words, none if it has no word."""
    size = min(size, len(words))
    if not size:
        return words
    n = len(words) - size + 1
    out = words[:n].copy()
    for i in range(1, size):
        out *= _STEP
        out ^= out >> np.uint64(29)
        out += words[i : i + n]
    return mixed(out + np.uint64(size))


def overlap(a: np.ndarray, b: np.ndarray) -> float:
    """Weighted Jaccard similarity of two multisets of hashes: shared over total multiplicity."""
    if not len(a) or not len(b):
        return 0.0
    both = np.concatenate([a, b])
    sign = np.concatenate([np.ones(len(a), np.int64), np.zeros(len(b), np.int64)])
    order = np.argsort(both, kind="stable")
    both, sign = both[order], sign[order]
    first = np.flatnonzero(np.concatenate([[True], both[1:] != both[:-1]]))
    in_a = np.add.reduceat(sign, first)
    in_b = np.diff(np.append(first, len(both))) - in_a
    return float(np.minimum(in_a, in_b).sum() / np.maximum(in_a, in_b).sum())
