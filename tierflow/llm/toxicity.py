"""Toxicity by a bidirectional gated recurrent network with attention pooling.

A word's input joins a word embedding and the mean of its character trigrams'
embeddings. Both directions read a window of words; attention pools their states
into one logit. A text's score is the highest of all its overlapping windows.
Training, in numpy, is by documents: in every round the network scores all
windows of the sample and learns from each document's highest one, plus one at
random of the clean documents. A toxic label whose document the network finds
clean weighs less from the second round on, since labels can be wrong. Word embeddings start from the shrunken log odds
of the words' documents, which shows the network where to look.
"""

from __future__ import annotations

import io
import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import alone, freed, keeps, sliced

WINDOW, STRIDE = 32, 16
HIDDEN, WORD_DIM, CHAR_DIM, GRAM_BUCKETS = 8, 8, 8, 16384
SAMPLE = 4000  # labelled documents that the network is fitted on, at most
SAMPLE_TOXIC = 1000  # of which labelled toxic, at most
ROUNDS, RATE, DECAY = 4, 0.01, 2e-3
THRESHOLD = 0.7
CACHED_WORDS = 250_000
BLOCK = 4096  # windows scored at once

_WORD = re.compile(r"\w+")


def words(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


class _Buckets(dict):
    """Trigram -> bucket, a bounded number of them remembered."""

    def __missing__(self, gram: str) -> int:
        if len(self) > 200_000:
            self.clear()
        self[gram] = zlib.crc32(gram.encode("utf-8", "replace")) % GRAM_BUCKETS
        return self[gram]


_BUCKETS = _Buckets()


def grams(word: str) -> list[int]:
    """Buckets of a word's character trigrams with its edges."""
    w = f"<{word}>"
    return [_BUCKETS[w[i : i + 3]] for i in range(max(1, len(w) - 2))]


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


class Network:
    """Parameters and vocabulary; word 0 is any word outside the vocabulary."""

    def __init__(self, vocabulary: list[str], seed: int = 7):
        r, h = np.random.default_rng(seed), HIDDEN
        self.vocabulary = {w: i + 1 for i, w in enumerate(vocabulary)}
        d = WORD_DIM + CHAR_DIM
        self.p = {
            "word": r.normal(0, 0.1, (len(vocabulary) + 1, WORD_DIM)),
            "char": r.normal(0, 0.1, (GRAM_BUCKETS, CHAR_DIM)),
            "in": r.normal(0, d**-0.5, (d, 6 * h)),
            "bias": np.zeros(6 * h),
            "fore": r.normal(0, h**-0.5, (h, 3 * h)),
            "back": r.normal(0, h**-0.5, (h, 3 * h)),
            "look": r.normal(0, 0.3, 2 * h),
            "out": r.normal(0, 0.3, 2 * h),
            "base": np.zeros(1),
        }
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}
        self.p["word"][0] = 0

    # inputs of distinct words

    def inputs(self, distinct: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        at = np.array([self.vocabulary.get(w, 0) for w in distinct], dtype=np.int64)
        each = [grams(w) for w in distinct]
        flat = np.array([g for x in each for g in x], dtype=np.int64)
        count = np.array([len(x) for x in each], dtype=np.int64)
        first = np.concatenate([[0], np.cumsum(count)[:-1]])
        char = np.add.reduceat(self.p["char"][flat], first, axis=0) / count[:, None]
        return np.concatenate([self.p["word"][at], char.astype(np.float32)], axis=1), at, flat, count

    def gates(self, x: np.ndarray) -> np.ndarray:
        return (x @ self.p["in"] + self.p["bias"]).astype(np.float32)

    # one direction

    @staticmethod
    def _run(g: np.ndarray, ids: np.ndarray, u: np.ndarray, steps: range, keep: bool):
        """g: gates of the distinct words for this direction; a last row that keeps the state stands for padding."""
        h = HIDDEN
        state = np.zeros((len(ids), h), dtype=np.float32)
        states, trace = np.empty((ids.shape[1], len(ids), h), dtype=np.float32), []
        for t in steps:
            a, b = g[ids[:, t]], state @ u
            zr = a[:, : 2 * h] + b[:, : 2 * h]
            np.negative(zr, out=zr)
            np.exp(zr, out=zr)
            zr += 1
            np.reciprocal(zr, out=zr)
            z, r = zr[:, :h], zr[:, h:]
            n = np.tanh(a[:, 2 * h :] + r * b[:, 2 * h :])
            if keep:
                trace.append((t, state, z, r, n, b[:, 2 * h :]))
            state = n + z * (state - n)
            states[t] = state
        return states, trace

    def forward(self, g: np.ndarray, ids: np.ndarray, keep: bool = False):
        """Logits of windows; ids -1 pads. g: gates of the distinct words."""
        h = HIDDEN
        pad = np.zeros((1, 3 * h), dtype=np.float32)
        pad[0, :h] = 30  # an open update gate keeps the state
        live = ids >= 0
        gf, gb = np.concatenate([g[:, : 3 * h], pad]), np.concatenate([g[:, 3 * h :], pad])
        sf, tf = self._run(gf, ids, self.p["fore"], range(ids.shape[1]), keep)
        sb, tb = self._run(gb, ids, self.p["back"], range(ids.shape[1] - 1, -1, -1), keep)
        s = np.concatenate([sf, sb], axis=2)  # steps, windows, 2h
        look = np.where(live.T, s @ self.p["look"], -1e9)
        look -= look.max(axis=0)
        e = np.exp(look)
        a = e / e.sum(axis=0)
        pooled = (a[:, :, None] * s).sum(axis=0)
        logit = pooled @ self.p["out"] + self.p["base"][0]
        return (logit, (s, a, pooled, tf, tb)) if keep else logit

    # training

    def _back(self, trace, u, ds, ids, n_words, grad_u):
        h = HIDDEN
        dg = np.zeros((n_words + 1, 3 * h), dtype=np.float32)
        carry = np.zeros((len(ids), h), dtype=np.float32)
        for t, before, z, r, n, bn in reversed(trace):
            d = ds[t] + carry
            dn = d * (1 - z) * (1 - n * n)
            dz = d * (before - n) * z * (1 - z)
            dr = dn * bn * r * (1 - r)
            da = np.concatenate([dz, dr, dn], axis=1)
            db = np.concatenate([dz, dr, dn * r], axis=1)
            grad_u += before.T @ db
            carry = d * z + db @ u.T
            np.add.at(dg, ids[:, t], da)
        return dg[:-1]

    def gradients(self, distinct: list[str], ids: np.ndarray, y: np.ndarray, weight: np.ndarray) -> dict[str, np.ndarray]:
        p, h = self.p, HIDDEN
        x, at, flat, count = self.inputs(distinct)
        logit, (s, a, pooled, tf, tb) = self.forward(self.gates(x), ids, keep=True)
        d = ((sigmoid(logit) - y) * weight / len(y)).astype(np.float32)
        g = {k: np.zeros_like(v) for k, v in p.items()}
        g["out"] = pooled.T @ d
        g["base"][0] = d.sum()
        dpool = d[:, None] * p["out"]
        da = (s * dpool).sum(axis=2)
        dlook = a * (da - (a * da).sum(axis=0))
        g["look"] = (dlook[:, :, None] * s).sum(axis=(0, 1))
        ds = a[:, :, None] * dpool + dlook[:, :, None] * p["look"]
        dg = np.concatenate([self._back(tf, p["fore"], ds[:, :, :h], ids, len(x), g["fore"]), self._back(tb, p["back"], ds[:, :, h:], ids, len(x), g["back"])], axis=1)
        g["in"], g["bias"] = x.T @ dg, dg.sum(axis=0)
        dx = dg @ p["in"].T
        np.add.at(g["word"], at, dx[:, :WORD_DIM])
        g["word"][0] = 0
        np.add.at(g["char"], flat, np.repeat(dx[:, WORD_DIM:] / count[:, None], count, axis=0))
        return g

    def dumped(self) -> bytes:
        out = io.BytesIO()
        np.savez_compressed(out, vocabulary=np.array(list(self.vocabulary), dtype=str), **self.p)
        return out.getvalue()

    @classmethod
    def loaded(cls, data: bytes) -> Network:
        got = np.load(io.BytesIO(data))
        net = cls.__new__(cls)
        net.vocabulary = {str(w): i + 1 for i, w in enumerate(got["vocabulary"])}
        net.p = {k: got[k] for k in got.files if k != "vocabulary"}
        return net


def cut_windows(n: int) -> list[tuple[int, int]]:
    """Overlapping windows that cover n words; the last ends with the text."""
    starts = range(0, max(n - WINDOW + STRIDE, 1), STRIDE)
    return [(a, min(a + WINDOW, n)) for a in starts]


def matrix(ids: np.ndarray, spans: list[tuple[int, int]]) -> np.ndarray:
    """Windows as rows of word numbers, -1 after their end."""
    first = np.array([a for a, _ in spans])[:, None] + np.arange(WINDOW)
    end = np.array([b for _, b in spans])[:, None]
    return np.where(first < end, ids[np.minimum(first, len(ids) - 1)], -1)


class Scorer:
    """Scores texts; keeps the gates of words it has met, a bounded number of them."""

    def __init__(self, net: Network):
        self.net, self.number, self.rows, self.used = net, {}, np.empty((1 << 14, 6 * HIDDEN), dtype=np.float32), 0

    def _numbers(self, tokens: list[str]) -> np.ndarray:
        got = list(map(self.number.get, tokens))
        if None in got:
            new = list(dict.fromkeys(w for w, g in zip(tokens, got) if g is None))
            rows = self.net.gates(self.net.inputs(new)[0])
            while self.used + len(new) > len(self.rows):
                self.rows = np.concatenate([self.rows, np.empty_like(self.rows)])
            self.rows[self.used : self.used + len(new)] = rows
            self.number.update(zip(new, range(self.used, self.used + len(new))))
            self.used += len(new)
            got = [self.number[w] for w in tokens]
        return np.array(got, dtype=np.int64)

    def windows(self, tokens: list[str]) -> np.ndarray:
        return matrix(self._numbers(tokens), cut_windows(len(tokens)))

    def logits(self, windows: np.ndarray) -> np.ndarray:
        g = self.rows[: self.used]
        return np.concatenate([self.net.forward(g, windows[a : a + BLOCK]) for a in range(0, len(windows), BLOCK)])

    def scores(self, texts: list[str | None]) -> list[float]:
        """The highest window's probability; a text without a word has the score of no evidence, 0."""
        out, held, owner, rows = [0.0] * len(texts), [], [], 0

        def flush():
            nonlocal held, owner, rows
            if held:
                logit = self.logits(np.concatenate(held))
                at = 0
                for i, w in zip(owner, held):
                    out[i] = max(out[i], float(sigmoid(logit[at : at + len(w)].max())))
                    at += len(w)
            held, owner, rows = [], [], 0

        for i, text in enumerate(texts):
            tokens = words(text)
            for a in range(0, len(tokens), 1 << 16):  # very long texts in overlapping parts
                if self.used > CACHED_WORDS:
                    flush()
                    self.number.clear()
                    self.used = 0
                held.append(self.windows(tokens[max(0, a - STRIDE) : a + (1 << 16)]))
                owner.append(i)
                rows += len(held[-1])
            if rows >= BLOCK:
                flush()
        flush()
        return out


def train(texts: list[str], labels: list[int], rounds: int = ROUNDS, seed: int = 7) -> Network:
    docs = [(words(t), int(y)) for t, y in zip(texts, labels) if y is not None]
    docs = [(w, y) for w, y in docs if w]
    n, n1 = len(docs), sum(y for _, y in docs)
    seen, toxic = Counter(), Counter()
    for w, y in docs:
        for x in set(w):
            seen[x] += 1
            toxic[x] += y
    least = max(3, n // 800)
    vocabulary = sorted(w for w, c in seen.items() if c >= least)
    net = Network(vocabulary, seed)
    if not n1 or n1 == n:
        net.p["base"][0] = 4 if n1 else -4
        net.p["out"][:] = 0
        return net
    prior = n1 / n

    def evidence(c: int, t: int) -> float:
        """Shrunken log odds; what chance explains counts as none."""
        z = (t - c * prior) / (c * prior * (1 - prior)) ** 0.5
        rate = (t + 2 * prior) / (c + 2)
        return float(np.clip(np.log(rate / (1 - rate)) - np.log(prior / (1 - prior)), 0, 4)) * min(1, max(0, z / 2 - 2))

    for w in vocabulary:
        net.p["word"][net.vocabulary[w], 0] = evidence(seen[w], toxic[w])
    parts, bad = Counter(), Counter()
    for w, y in docs:
        found = {g for x in set(w) for g in grams(x)}
        parts.update(found)
        bad.update(found if y else ())
    for g, c in parts.items():
        if c >= least:
            net.p["char"][g, 0] = evidence(c, bad[g])
    net.p["base"][0] = np.log(prior / (1 - prior))
    r = np.random.default_rng(seed)
    moments = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.p.items()}
    step = 0
    for turn in range(rounds):
        scorer = Scorer(net)
        picked: list[tuple[list[str], int, float]] = []
        spans = [cut_windows(len(w)) for w, _ in docs]
        if turn:
            logit = scorer.logits(np.concatenate([scorer.windows(w) for w, _ in docs]))
        else:  # at first, the window of the greatest log odds
            distinct = list(seen)
            x = net.inputs(distinct)[0]
            gain = dict(zip(distinct, (x[:, 0] + x[:, WORD_DIM]).tolist()))
            logit = np.array([max(gain[v] for v in w[a:b]) for (w, _), s in zip(docs, spans) for a, b in s])
        at = 0
        for (w, y), s in zip(docs, spans):
            own = logit[at : at + len(s)]
            at += len(s)
            a, b = s[int(own.argmax())]
            trust = float(np.clip(2 * sigmoid(own.max()), 0.02, 1)) if y and turn else 1.0
            picked.append((w[a:b], y, trust))
            if not y and len(s) > 1:
                a, b = s[int(r.integers(len(s)))]
                picked.append((w[a:b], 0, 1.0))
        order = r.permutation(len(picked))
        size = int(np.clip(len(picked) // 24, 16, 128))
        for a in range(0, len(order), size):
            some = [picked[i] for i in order[a : a + size].tolist()]
            distinct = list(dict.fromkeys(x for w, _, _ in some for x in w))
            number = {w: i for i, w in enumerate(distinct)}
            ids = np.full((len(some), WINDOW), -1, dtype=np.int64)
            for i, (w, _, _) in enumerate(some):
                ids[i, : len(w)] = [number[x] for x in w]
            y, trust = (np.array([x[i] for x in some], dtype=np.float32) for i in (1, 2))
            g = net.gradients(distinct, ids, y, trust)
            step += 1
            for k, v in net.p.items():
                m, s = moments[k]
                m *= 0.9
                m += 0.1 * g[k]
                s *= 0.999
                s += 0.001 * g[k] ** 2
                v -= RATE * (1 - turn / rounds) * (m / (1 - 0.9**step)) / (np.sqrt(s / (1 - 0.999**step)) + 1e-8)
                if k in ("word", "char"):
                    v *= 1 - DECAY
    return net


def fit(docs: DataFrame, labels: DataFrame, learn: Column, sample: int = SAMPLE, sample_toxic: int = SAMPLE_TOXIC) -> bytes:
    """The trained network, from at most ``sample`` documents (``sample_toxic`` of them toxic), chosen by hash of doc_id among the labels where ``learn`` holds.

    Labels that are null are left out; of repeated ids the highest label counts. Without labels the network answers 0.02 for any text.
    """
    spark = docs.sparkSession
    known = labels.filter(learn & F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    take = lambda y, n: known.filter(F.col("toxic") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    picked = take(1, sample_toxic).unionByName(take(0, sample - sample_toxic))
    # bounded by ``sample``; the corpus is read by all tasks, only the sample meets in one
    rows = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "toxic")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("toxicity")
        got = sorted((x for b in batches for x in zip(*(b.column(c).to_pylist() for c in ("doc_id", "text", "toxic")))), key=lambda x: (x[0], x[1] or ""))
        net = train([x[1] for x in got], [x[2] for x in got])
        del got
        freed()
        yield pa.RecordBatch.from_arrays([pa.array([net.dumped()])], names=["net"])

    found = rows.repartition(1).mapInArrow(run, "net binary").collect()
    return bytes(found[0][0]) if found else train([], []).dumped()


_SCORERS: dict[int, Scorer] = {}


def _scorer(data: bytes) -> Scorer:
    key = zlib.crc32(data)
    if key not in _SCORERS:
        _SCORERS.clear()
        _SCORERS[key] = Scorer(Network.loaded(data))
    return _SCORERS[key]


def _forget() -> None:
    _SCORERS.clear()
    _BUCKETS.clear()


keeps("toxicity", _forget)


def score(docs: DataFrame, net: bytes, name: str = "score") -> DataFrame:
    """``docs`` with the column ``name`` (double): null, empty and wordless texts have 0; repeated rows are scored each. Other columns are kept as they are; one of that name is replaced."""
    columns = [c for c in docs.columns if c != name]
    docs = docs.select(*(f"`{c}`" for c in columns))
    sent = docs.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("toxicity")
        for batch in sliced(batches):
            if batch.num_rows:
                got = _scorer(sent.value).scores(batch.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(got, pa.float64())], names=[*columns, name])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))
