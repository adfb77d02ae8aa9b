"""Secrets in texts and in what texts encode.

A text is the first layer of a worklist. Every layer is scanned for secrets and
for encoded stretches: percent escapes, Unicode escapes, base64, and compressed
data in base64. A decoded stretch is a new layer, until nothing new decodes.
Layers met before in the same text are not opened again, so a chain that comes
back to itself ends. A layer knows for each of its characters the stretch of the
original text that it came from, so what is found deep inside is reported, and
can be masked, where it stands in the text.

Base64 may start anywhere in a run of its letters (as after a path) and go on
over line ends: a run with its wrapped lines is decoded at all four offsets, and
every readable stretch of the bytes is a layer. Compressed data is decoded as a
stream, member after member, and scanned part by part, whatever it grows to.
"""

from __future__ import annotations

import base64
import bz2
import hashlib
import lzma
import re
import zlib
from collections.abc import Iterator
from itertools import chain
from urllib.parse import unquote_to_bytes

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import alone

# The kinds in order and their patterns
KINDS = ("assign", "access", "hex")
ASSIGN = re.compile(r"(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")  # the runs of 24 characters and more
LEAST_VALUE, LEAST_ACCESS = 6, 20

_HINTS = ("passw", "secret", "token", "apikey", "api_key")
_TOKEN = re.compile(r"[^\s\"'<>]+")
_PERCENT_RUN = re.compile(r"(?:%[0-9A-Fa-f]{2})++")
_ESCAPED = re.compile(r"\\u\{([0-9A-Fa-f]{1,6})\}|\\u([0-9A-Fa-f]{4})|\\U([0-9A-Fa-f]{8})|\\x([0-9A-Fa-f]{2})")
_BASE64 = re.compile(r"[A-Za-z0-9+/_-]{16,}+(?:\r?\n[ \t]*[A-Za-z0-9+/_-]++)*+")
_LINE_END = re.compile(r"\r?\n[ \t]*")
_READABLE = re.compile(rb"(?:[\t\n\r\x20-\x7e]++|[\xc2-\xdf][\x80-\xbf]|[\xe0-\xef][\x80-\xbf]{2}|[\xf0-\xf4][\x80-\xbf]{3})++")
_ASCII = re.compile(rb"[\t\n\r\x20-\x7e]{12,}+")
LEAST_BYTES = 12  # of a readable stretch: the shortest secret
# how the base64 of gzip, bzip2, xz and zlib data begins
_PACKED = re.compile(r"H4sI|QlpoO|/Td6WFo|eAE|eF[4-7]|eJ[w-z]|eN[o-r]")
_STANDARD = str.maketrans("-_", "+/")
MASK = "[secret]"
ESCAPE_LAYERS = 12  # layers of escapes scanned one by one; deeper ones are undone in one pass
PART = 8 << 20  # bytes of inflated data scanned at once
LONGEST_HEADER = 8192  # bytes that gzip or zlib data may begin with before any content; no header is as long
OVERLAP = 1 << 16  # of parts that no line end divides


def base_spans(text: str) -> list[tuple[int, str, int]]:
    """(start, kind, end) of the three base kinds, by start, then kind as listed."""
    out = []
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    low = text.lower()
    if any(h in low for h in _HINTS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= LEAST_VALUE]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return [(a, KINDS[k], b) for a, k, b in sorted(out)]


def _decompressor(head: bytes):
    """A decoder for data that begins like this, or None."""
    if head[:2] == b"\x1f\x8b":
        return zlib.decompressobj(31)
    if len(head) > 1 and head[0] & 0x0F == 8 and (head[0] << 8 | head[1]) % 31 == 0:
        return zlib.decompressobj()
    if head[:3] == b"BZh":
        return bz2.BZ2Decompressor()
    if head[:6] == b"\xfd7zXZ\0":
        return lzma.LZMADecompressor()
    return None


def _inflated(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """The content of compressed data as it comes, all its members; what follows damage is given up."""
    tool, data, silent = None, b"", 0
    while True:
        if len(data) < 6 or tool is not None and not data:
            more = next(chunks, None)
            if more is None and not data:
                if tool is not None and hasattr(tool, "flush"):  # what the limit held back
                    yield tool.flush()
                return
            data += more or b""
            if more is not None and len(data) < 6 and tool is None:
                continue
        if tool is None:
            tool = _decompressor(data)
            if tool is None:
                return
        try:
            if isinstance(tool, (bz2.BZ2Decompressor, lzma.LZMADecompressor)):
                out, data = tool.decompress(data, PART), b""
                while out or not (tool.needs_input or tool.eof):
                    yield out
                    out = b"" if tool.eof or tool.needs_input else tool.decompress(b"", PART)
            else:
                silent += len(data)
                out = tool.decompress(data, PART)
                data = tool.unconsumed_tail
                if out:
                    silent = -1 << 62
                    yield out
                elif silent > LONGEST_HEADER:
                    return
        except (zlib.error, OSError, lzma.LZMAError, EOFError, ValueError):
            return
        if tool.eof:
            data, tool, silent = tool.unused_data, None, 0


def _contents(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """What compressed data holds, unwrapped while it is compressed data itself; data that comes back to itself ends."""
    seen = set()
    while True:
        out = _inflated(chunks)
        first = next(out, b"")
        for more in out:
            if len(first) >= 64:
                out = chain([more], out)
                break
            first += more
        mark = hashlib.blake2b(first[:4096], digest_size=16).digest()
        chunks = chain([first], out)
        if _decompressor(first[:8]) is None or mark in seen or not _opens(first):
            yield from chunks
            return
        seen.add(mark)


def _opens(data: bytes) -> bool:
    return next(_inflated(iter([data])), None) is not None


def _readable(data: bytes) -> Iterator[tuple[int, str]]:
    """Start and text of the readable stretches of bytes."""
    for m in _READABLE.finditer(data):
        if m.end() - m.start() >= LEAST_BYTES:
            try:
                yield m.start(), m[0].decode()
            except UnicodeDecodeError:  # overlong forms and surrogates: the ASCII parts alone
                for x in _ASCII.finditer(data, m.start(), m.end()):
                    yield x.start(), x[0].decode()


def _parts(chunks: Iterator[bytes]) -> Iterator[str]:
    """Readable stretches of a stream, cut at line ends where there are any, else overlapping."""
    held, fresh = b"", True
    for chunk in chain(chunks, [None]):
        if chunk is not None:
            held, fresh = held + chunk, True
            if len(held) < PART:
                continue
        if fresh:
            yield from (text for _, text in _readable(held))
        cut = held.rfind(b"\n") + 1
        held, fresh = held[cut if cut > len(held) - PART // 2 else max(0, len(held) - OVERLAP) :], False


class Layer:
    """A text and the stretch of the original that each character came from (None: itself); ``depth`` counts the escapes undone."""

    __slots__ = ("text", "first", "last", "depth")

    def __init__(self, text: str, first: np.ndarray | None = None, last: np.ndarray | None = None, depth: int = 0):
        self.text, self.first, self.last, self.depth = text, first, last, depth

    def origin(self, a: int, b: int) -> tuple[int, int]:
        return (a, b) if self.first is None else (int(self.first[a:b].min()), int(self.last[a:b].max()))

    def child(self, text: str, a: np.ndarray, b: np.ndarray, depth: int = 0) -> Layer:
        """A layer whose characters came from this one's stretches [a, b)."""
        if self.first is not None:
            a, b = self.first[a], self.last[b - 1]
        return Layer(text, a, b, depth)


def _rewritten(layer: Layer, start: int, end: int, runs: list[tuple[int, int, str]]) -> Layer:
    """[start, end) of a layer with the given runs replaced."""
    text, a, b, at = [], [], [], start
    for x, y, new in [*runs, (end, end, "")]:
        text += [layer.text[at:x], new]
        a += [np.arange(at, x), np.full(len(new), x)]
        b += [np.arange(at, x) + 1, np.full(len(new), y)]
        at = y
    return layer.child("".join(text), np.concatenate(a).astype(np.int64), np.concatenate(b).astype(np.int64), layer.depth + 1)


def _letter(m: re.Match) -> str | None:
    code = int(m[1] or m[2] or m[3] or m[4], 16)
    return chr(code) if code < 0x110000 and not 0xD800 <= code < 0xE000 else None


_TAIL = re.compile(r"(?:%([0-9A-Fa-f]{2})|\\u\{([0-9A-Fa-f]{1,6})\}|\\u([0-9A-Fa-f]{4})|\\U([0-9A-Fa-f]{8})|\\x([0-9A-Fa-f]{2}))\Z")


def _undone(layer: Layer) -> Layer:
    """All ASCII escapes of a layer undone, and what they make, in one pass: each new character may end an escape."""
    out: list[str] = []
    a: list[int] = []
    b: list[int] = []
    for i, c in enumerate(layer.text):
        first, last = i, i + 1
        while True:
            out.append(c)
            a.append(first)
            b.append(last)
            if c not in "0123456789abcdefABCDEF}":
                break
            m = _TAIL.search("".join(out[-10:]))
            code = int(next(x for x in m.groups() if x), 16) if m else 0x110000
            if code >= 0x80:
                break
            n = len(m[0])
            c, first, last = chr(code), a[-n], b[-1]
            del out[-n:], a[-n:], b[-n:]
    return layer.child("".join(out), np.array(a, dtype=np.int64), np.array(b, dtype=np.int64), layer.depth + 1)


def _decoded(layer: Layer) -> Iterator[Layer]:
    t = layer.text
    if layer.depth >= ESCAPE_LAYERS and ("%" in t or "\\" in t):
        new = _undone(layer)
        if new.text != t:
            yield new
    else:
        if "%" in t:
            for m in _TOKEN.finditer(t):
                if "%" in m[0]:
                    runs = [(x.start(), x.end(), unquote_to_bytes(x[0]).decode("utf-8", "replace")) for x in _PERCENT_RUN.finditer(t, m.start(), m.end())]
                    if runs:
                        yield _rewritten(layer, m.start(), m.end(), runs)
        if "\\" in t:
            runs = [(m.start(), m.end(), c) for m in _ESCAPED.finditer(t) if (c := _letter(m)) is not None]
            if runs:
                yield _rewritten(layer, 0, len(t), runs)
    for m in _BASE64.finditer(t):
        yield from _unpacked(layer, m)


def _unpacked(layer: Layer, m: re.Match) -> Iterator[Layer]:
    """The layers in a run of base64 letters."""
    start, run = m.start(), m[0]
    at = None  # place in the layer of every letter, where line ends were taken out
    if "\n" in run:
        keep = np.ones(len(run) + 1, dtype=bool)
        for x in _LINE_END.finditer(run):
            keep[x.start() : x.end()] = False
        at = np.flatnonzero(keep)
        run = _LINE_END.sub("", run)
    run = run.translate(_STANDARD)

    def place(i: np.ndarray) -> np.ndarray:
        return start + (i if at is None else at[i])

    for offset in range(4):
        n = (len(run) - offset) // 4 * 4
        rest = len(run) - offset - n
        data = base64.b64decode(run[offset : offset + n] + (run[offset + n :] + "=" * (4 - rest) if rest > 1 else ""))
        for begin, text in _readable(data):
            width = np.ones(len(text), dtype=np.int64) if text.isascii() else np.array([len(c.encode()) for c in text], dtype=np.int64)
            stop = begin + np.cumsum(width)
            # byte j lies in the letters from 4j/3 to the one that ends it
            first = offset + (stop - width) // 3 * 4 + (stop - width) % 3
            last = offset + (stop - 1) // 3 * 4 + (stop - 1) % 3 + 1
            yield layer.child(text, place(first), place(np.minimum(last, len(run) - 1)) + 1)
    for x in _PACKED.finditer(run):
        whole = layer.child("", place(np.array([x.start()])), place(np.array([len(run) - 1])) + 1)
        a, b = int(whole.first[0]), int(whole.last[0])
        for text in _parts(_contents(_bytes(run, x.start()))):
            yield Layer(text, np.full(len(text), a), np.full(len(text), b))


def _bytes(run: str, at: int) -> Iterator[bytes]:
    """The bytes of base64 from a letter on, in parts that grow, so that what is no compressed data costs little."""
    size = 256
    while at < len(run):
        part = run[at : at + size]
        if len(part) % 4 == 1:
            part = part[:-1]
        if part:
            yield base64.b64decode(part + "=" * (-len(part) % 4))
        at, size = at + size, min(2 * size, 1 << 20)


def all_spans(text: str) -> tuple[list[tuple[int, str, int]], list[tuple[int, str, int]]]:
    """Base spans, and all spans: of equal ones from several layers, one."""
    base = base_spans(text)
    found = {(a, b, k) for a, k, b in base}
    seen: set[bytes] = set()
    work = [_decoded(Layer(text))]  # layers still to come, deepest last: one is held at a time
    while work:
        new = next(work[-1], None)
        if new is None:
            work.pop()
        elif new.text:
            mark = hashlib.blake2b(new.text.encode("utf-8", "surrogatepass"), digest_size=16)
            mark.update(repr(new.origin(0, len(new.text))).encode())
            if mark.digest() not in seen:
                seen.add(mark.digest())
                found.update((*new.origin(a, b), k) for a, k, b in base_spans(new.text))
                work.append(_decoded(new))
    order = {k: i for i, k in enumerate(KINDS)}
    return base, [(a, k, b) for a, b, k in sorted(found, key=lambda x: (x[0], order[x[2]], x[1]))]


def joined(spans: list[tuple[int, str, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, k, b in spans)


def masked(text: str, spans: list[tuple[int, str, int]]) -> str:
    """The text with every stretch that spans cover replaced by one mask."""
    out, at, merged = [], 0, []
    for a, _, b in spans:
        if merged and a < merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], b)
        else:
            merged.append([a, b])
    for a, b in merged:
        out += [text[at:a], MASK]
        at = b
    return "".join([*out, text[at:]])


def scan(docs: DataFrame) -> DataFrame:
    """Per row of ``docs`` (doc_id, text; other columns are ignored): counts of the base kinds, the digest of base spans, all spans.

    Null and empty texts have no spans: zeros, the digest of nothing, the empty string. Repeated rows are scanned each. No rows give no rows.
    """
    schema = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("secrets")
        for batch in batches:
            rows = []
            for text in batch.column("text").to_pylist():
                base, every = all_spans(text or "")
                counts = [sum(k == kind for _, k, _ in base) for kind in KINDS]
                rows.append((*counts, hashlib.sha256(joined(base).encode()).hexdigest(), joined(every)))
            cols = list(zip(*rows)) or [()] * 5
            kinds = [pa.int64()] * 3 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with secrets masked in ``text``; ``n_chars``, if there, counts the new text of changed rows.

    Other rows, null and empty texts among them, and other columns stay as they are. Repeated rows are masked each.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("secrets")
        for batch in batches:
            texts = batch.column("text").to_pylist()
            spans = [all_spans(t)[1] if t else [] for t in texts]
            new = [masked(t, s) if s else t for t, s in zip(texts, spans)]
            cols = dict(zip(batch.schema.names, batch.columns))
            cols["text"] = pa.array(new, batch.schema.field("text").type)
            if "n_chars" in cols:
                field = batch.schema.field("n_chars").type
                cols["n_chars"] = pa.array([len(t) if s else n for t, s, n in zip(new, spans, cols["n_chars"].to_pylist())], field)
            yield pa.RecordBatch.from_arrays(list(cols.values()), names=list(cols))

    return docs.mapInArrow(run, T.StructType(docs.schema.fields))
