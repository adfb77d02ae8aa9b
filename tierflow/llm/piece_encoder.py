"""Token ids of whole texts by the ``tokenizers`` library, with a bounded cache of pieces.

A byte-level BPE or word BPE never merges across a white-space boundary, so a
text's ids are the ids of its white-space separated pieces, one after another.
The encoder cuts texts at those boundaries, looks pieces up in a bounded cache
and asks the library only for pieces it has not met. Tokenizer files whose
normalizer or pre-tokenizer is not one of the two known shapes, and texts that
hold one of the file's added tokens, are encoded whole.
"""

from __future__ import annotations

import json
import re
from operator import attrgetter

import numpy as np

from .common import keeps

CACHE_PIECES = 600_000  # when so many are kept, those not met of late go: bounds a worker's memory, not the result
MAX_CACHED_CHARS = 48

_UNUSUAL = ("  ", "\n\n", " \n", "\n ", *"\t\r\x0b\x0c\x1c\x1d\x1e\x1f\x85\xa0\u1680\u2028\u2029\u202f\u205f\u3000", *map(chr, range(0x2000, 0x200B)))
_CONTROL = re.compile(r"[\x1c-\x1f\x85]")
_ID = attrgetter("id")
_RUNS = re.compile(r"\S+|\s+")
_LATIN = re.compile(r"([A-Za-zÀ-ÖØ-öø-įı-ɏ]+)([!-/:-@\[-`{-~]*)\Z")  # letters, and ASCII marks that are one pre-token


def public_path(name: str) -> str:
    """Default location of a public tokenizer file; callers may pass any path instead."""
    from tierflow import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _shape(spec: dict) -> str:
    pre, norm = spec.get("pre_tokenizer") or {}, spec.get("normalizer")
    if spec.get("model", {}).get("type") != "BPE":
        return "whole"
    if pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and norm is None:
        return "byte"
    steps = [x.get("type") for x in (norm or {}).get("normalizers", [])]
    if steps == ["NFC", "Replace", "Lowercase"] and spec["model"].get("end_of_word_suffix"):
        kinds = [x.get("type") for x in pre.get("pretokenizers", [])]
        if kinds == ["Split", "ByteLevel"]:
            return "word"
    return "whole"


def _byte_alphabet() -> dict[int, int]:
    """Byte value -> printable code point, the public byte-level BPE convention."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table, extra = {b: b for b in keep}, 0
    for b in range(256):
        if b not in table:
            table[b] = 256 + extra
            extra += 1
    return table


class PieceEncoder:
    """``encode(text)`` gives the ids as little-endian bytes of ``dtype``."""

    def __init__(self, path: str, dtype: str = "<u4", pieces: int = CACHE_PIECES):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.shape = _shape(spec)
        added = [x for x in spec.get("added_tokens") or [] if x.get("content")]
        if any(x.get("normalized") for x in added):
            self.shape = "whole"  # such tokens are sought in rewritten text
        self.added = [x["content"] for x in added]
        self.dtype = np.dtype(dtype)
        self.width = self.dtype.itemsize
        self.model = self.tok.model
        self.bytes_to_chars = _byte_alphabet()
        self.id_bytes = [np.array(i, dtype=self.dtype).tobytes() for i in range(self.tok.get_vocab_size())]
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}  # a piece goes back into the cache when it is met; the rest is dropped
        self.pieces = pieces
        self.space: dict[str, bytes] = {}

    def _library(self, text: str) -> bytes:
        return np.asarray(self.tok.encode(text, add_special_tokens=False).ids, dtype=self.dtype).tobytes()

    def _letters(self, word: str, lead: str) -> bytes:
        """Ids of a run of Latin letters: one pre-token, so the BPE model alone decides."""
        if self.shape == "word":
            word = word.lower()
        if not word.isascii():
            word = word.encode().decode("latin-1").translate(self.bytes_to_chars)
        table = self.id_bytes
        return b"".join([table[i] for i in map(_ID, self.model.tokenize("\u0120" + word if lead else word))])

    def _known(self, key: str) -> bytes | None:
        got = self.cache.get(key)
        if got is None:
            got = self.older.pop(key, None)
            if got is not None:
                self._keep(key, got)
        return got

    def _keep(self, key: str, ids: bytes) -> None:
        if len(key) > MAX_CACHED_CHARS:
            return
        n = len(self.cache)
        if n + len(self.older) >= self.pieces or (n >= self.pieces // 2 and not self.older):
            self.older, self.cache = self.cache if n < self.pieces else {}, {}
        self.cache[key] = ids

    def _piece(self, key: str) -> bytes:
        """Ids of a piece. Byte shape: a key starting with a newline has no space before it."""
        bare = key[:1] == "\n"
        body, lead, head = (key[1:], "", self._blank("\n")) if bare else (key, " " if self.shape == "byte" else "", b"")
        m = _LATIN.match(body)
        if not m:
            out = head + self._library(lead + body)
        elif not m[2]:
            out = head + self._letters(body, lead)
        else:
            word = key[: -len(m[2])]
            stem = self._known(word)
            if stem is None:  # a new word is kept bare, for other marks after it
                stem = head + self._letters(m[1], lead)
                self._keep(word, stem)
                return stem + self._blank(m[2])
            out = stem + self._blank(m[2])
        self._keep(key, out)
        return out

    def _blank(self, run: str) -> bytes:
        got = self.space.get(run)
        if got is None:
            got = self._library(run)
            if len(run) <= 8 and len(self.space) < 4096:
                self.space[run] = got
        return got

    def _join(self, keys: list[str]) -> list[bytes]:
        got = list(map(self.cache.get, keys))
        if None in got:
            for i, g in enumerate(got):
                if g is None:
                    g = self._known(keys[i])
                    got[i] = self._piece(keys[i]) if g is None else g
        return got

    def encode(self, text: str | None) -> bytes:
        if not text:
            return b""
        if self.shape == "whole" or any(x in text for x in self.added):
            return self._library(text)
        odd = text[0] in " \n" or text[-1] in " \n" or any(x in text for x in _UNUSUAL)
        if odd and _CONTROL.search(text):
            return self._library(text)
        if self.shape == "word":
            return b"".join(self._join(text.split()))
        if not odd:
            keys = text.replace("\n", " \n").split(" ")
            keys[0] = "\n" + keys[0]
            got = self._join(keys)
            got[0] = got[0][len(self._blank("\n")) :]
            return b"".join(got)
        return b"".join(self._spaced(text))

    def _spaced(self, text: str):
        """Byte shape with any white space: of a run before a word, the last character stands alone or, a space, leads the word."""
        runs = _RUNS.findall(text)
        cut, led = len(self._blank("\n")), False
        for i, run in enumerate(runs):
            if not run.isspace():
                yield self._join([run if led else "\n" + run])[0][0 if led else cut :]
                led = False
            elif i + 1 == len(runs):
                yield self._blank(run)
            else:
                led = run[-1] == " "
                if len(run) > 1:
                    yield self._blank(run[:-1])
                if not led:
                    yield self._blank(run[-1])


_ENCODERS: dict[tuple[str, str, int], PieceEncoder] = {}
keeps("tokens", _ENCODERS.clear)


def encoder(path: str, dtype: str = "<u4", pieces: int = CACHE_PIECES) -> PieceEncoder:
    """One encoder per Python worker, kept until the worker goes on to another operator."""
    if (path, dtype, pieces) not in _ENCODERS:
        _ENCODERS[path, dtype, pieces] = PieceEncoder(path, dtype, pieces)
    return _ENCODERS[path, dtype, pieces]
