"""Language identification: averaged hashed subword embeddings, a linear softmax, calibrated rejection.

A word's subwords are its character n-grams with boundary marks, and the word itself, hashed to buckets.
A text is the mean of its subwords' embeddings; a linear layer gives a score for each language. The model
is trained on the driver by stochastic gradient descent in numpy, on segments of the texts of a bounded
sample. Being linear, embeddings and layer fold into one table of scores for each bucket, which is all
that prediction needs.

Calibration fits a temperature on held-back texts of the sample, and the least score below which at
most a stated share of right answers falls; a text below it is not ``accepted``.

Defined results: a null or empty text, or one without a letter, is ``und`` with score 0 and not accepted. Without
labelled rows every text is ``und``. Equal texts get equal results; in training, rows that repeat id, text and language count
once. Of languages with equal scores the first by code point wins. Very long texts are read whole, in steps that bound the
cache. A null id stays null and counts as the empty text in the fold. An empty table gives an empty result.
Columns beside id, text and language are ignored, whatever their names.
"""

from __future__ import annotations

import re
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import crc_mod

#: Texts of each language that training uses at most, about (chosen by a hash of id and text).
SAMPLE_PER_LANGUAGE = 400
BUCKETS, DIM = 1 << 15, 16
GRAMS = (2, 3, 4)
#: Words of a training segment.
SEGMENT = 24
#: Distinct words whose scores a worker keeps.
CACHE_WORDS = 150_000

_LETTER = re.compile(r"[^\W\d_]")


def subwords(word: str) -> list[int]:
    """Buckets of a lower-cased word."""
    w = f"<{word}>"
    out = [zlib.crc32(w.encode())]
    for n in GRAMS:
        out += [zlib.crc32(w[i : i + n].encode()) for i in range(len(w) - n + 1)]
    return [x % BUCKETS for x in out]


def _byte_tables(longest: int) -> tuple[np.ndarray, np.ndarray]:
    """The buckets of strings of zero bytes by their length, and by how many bytes follow, what a byte changes in them.

    crc32 is linear but for a term of the length, and BUCKETS a power of two, so a bucket is the xor of its bytes' parts.
    """
    zeros = np.array([zlib.crc32(bytes(n)) % BUCKETS for n in range(longest + 1)], np.uint16)
    parts = [[(zlib.crc32(bytes([b]) + bytes(n)) ^ zlib.crc32(bytes(n + 1))) % BUCKETS for b in range(256)] for n in range(longest)]
    return zeros, np.array(parts, np.uint16)


#: A character has up to four bytes.
_ZEROS, _PARTS = _byte_tables(4 * max(GRAMS))


def subwords_of(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """subwords() of many lower-cased words at once: all buckets in one array, and how many each word has."""
    joined = f"<{'><'.join(words)}>"
    raw = joined.encode()
    text = np.frombuffer(raw, np.uint8)
    chars = np.fromiter(map(len, words), np.int64, len(words)) + 2
    begin = np.flatnonzero((text & 0xC0) != 0x80) if len(raw) > len(joined) else np.arange(len(raw))
    begin = np.append(begin, len(raw))
    first = np.cumsum(chars) - chars
    edges = begin[np.append(first, len(joined))].tolist()
    grams = [np.maximum(chars - n + 1, 0) for n in GRAMS]
    sizes = 1 + np.sum(grams, 0)
    at = np.cumsum(sizes) - sizes
    out = np.empty(int(sizes.sum()), np.int64)
    out[at] = [zlib.crc32(raw[a:b]) % BUCKETS for a, b in zip(edges, edges[1:], strict=False)]
    at += 1
    place = np.arange(len(joined)) - np.repeat(first, chars)
    left = np.repeat(chars, chars) - place
    for n, count in zip(GRAMS, grams, strict=True):
        start = np.flatnonzero(left >= n)
        to = np.repeat(at, count) + place[start]
        size = begin[start + n] - begin[start]
        for k in np.unique(size).tolist() if len(raw) > len(joined) else [n]:
            some = size == k
            i = begin[start[some]]
            bucket = np.full(len(i), _ZEROS[k])
            for j in range(k):
                bucket ^= _PARTS[k - 1 - j][text[i + j]]
            out[to[some]] = bucket
        at += count
    return out, sizes


@dataclass
class Model:
    """Languages, the folded table of scores for each bucket, the bias, temperature and least accepted score."""

    languages: list[str]
    table: np.ndarray
    bias: np.ndarray
    temperature: float = 1.0
    least: float = 0.0

    def probabilities(self, mean: np.ndarray) -> np.ndarray:
        z = (mean + self.bias) / self.temperature
        e = np.exp(z - z.max(-1, keepdims=True))
        return e / e.sum(-1, keepdims=True)


def _flat(segments: list[list[str]]) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all segments in one array, and where each segment starts."""
    known: dict[str, list[int]] = {}
    out, starts, n = [], [], 0
    for words in segments:
        starts.append(n)
        for w in words:
            b = known.get(w)
            if b is None:
                b = known[w] = subwords(w)
            out.append(b)
            n += len(b)
    return np.array([x for b in out for x in b], np.int32), np.array([*starts, n], np.int64)


def train(texts: list[str], labels: list[str], epochs: int = 3, rate: float = 0.5, seed: int = 7, wrongly_rejected: float = 0.01) -> Model:
    """Fit embeddings and layer; every tenth text is held back for calibration."""
    languages = sorted(set(labels))
    number = {x: i for i, x in enumerate(languages)}
    rng = np.random.default_rng(seed)
    segments, y, held, held_y = [], [], [], []
    for i, (text, label) in enumerate(zip(texts, labels, strict=True)):
        words = text.lower().split()
        if not words:
            continue
        if i % 10 == 9:
            held.append(words)
            held_y.append(number[label])
        else:
            segments += [words[k : k + SEGMENT] for k in range(0, len(words), SEGMENT)]
            y += [number[label]] * -(-len(words) // SEGMENT)
    k = len(languages)
    e, w, b = rng.normal(0, 0.1, (BUCKETS, DIM)), np.zeros((DIM, k)), np.zeros(k)
    x, starts = _flat(segments)
    target, total, step = np.array(y), max(1, epochs * len(segments)), 0
    for _ in range(epochs):
        for s in rng.permutation(len(segments)):
            lr = rate * (1 - step / total)
            step += 1
            f = x[starts[s] : starts[s + 1]]
            h = e[f].mean(0)
            z = h @ w + b
            p = np.exp(z - z.max())
            p /= p.sum()
            p[target[s]] -= 1
            back = w @ p * (lr / len(f))
            w -= lr * np.outer(h, p)
            b -= lr * p
            np.subtract.at(e, f, back)
    model = Model(languages, e @ w, b)
    if held:
        hx, hs = _flat(held)
        means = np.stack([model.table[hx[hs[i] : hs[i + 1]]].mean(0) for i in range(len(held))])
        truth = np.array(held_y)

        def loss(t: float) -> float:
            model.temperature = t
            return -float(np.log(model.probabilities(means)[np.arange(len(truth)), truth] + 1e-12).mean())

        model.temperature = min(np.geomspace(0.05, 20, 60), key=loss)
        p = model.probabilities(means)
        right = p.max(1)[p.argmax(1) == truth]
        model.least = float(np.quantile(right, wrongly_rejected)) if len(right) else 0.0
    return model


def fit(docs: DataFrame, learn: Column, per_language: int = SAMPLE_PER_LANGUAGE, id_col: str = "doc_id", text_col: str = "text", label_col: str = "lang") -> Model | None:
    """Train on about ``per_language`` whole texts of each language among the rows where ``learn`` holds."""
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(label_col).alias("label"), learn.alias("learn")).where("learn and label is not null and text is not null")
    counts = {r["label"]: r["n"] for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}  # one row for each language
    if not counts:
        return None
    share = F.element_at(F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, per_language / n))]), F.col("label"))
    draw = F.pmod(F.xxhash64("id", "text"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    got = rows.where(draw < share).select("id", "text", "label").distinct().toPandas().sort_values(["label", "text"])
    return train(got["text"].tolist(), got["label"].tolist())


class Predictor:
    """Scores whole texts; word scores are cached."""

    def __init__(self, model: Model, room: int = CACHE_WORDS):
        self.model, self.room = model, room
        self.row: dict[str, int] = {}
        self.sums = np.zeros((room, len(model.languages) + 1))

    def _learn(self, new: list[str]) -> None:
        buckets, sizes = subwords_of(new)
        at = len(self.row)
        self.sums[at : at + len(new), :-1] = np.add.reduceat(self.model.table[buckets], np.cumsum(sizes) - sizes)
        self.sums[at : at + len(new), -1] = sizes
        self.row.update(zip(new, range(at, at + len(new)), strict=True))

    def predict(self, text: str | None) -> tuple[str, float, bool]:
        if not text or not _LETTER.search(text):
            return "und", 0.0, False
        words, total = text.lower().split(), 0.0
        for k in range(0, len(words), self.room // 2):
            some = words[k : k + self.room // 2]
            new = [w for w in dict.fromkeys(some) if w not in self.row]
            if new:
                if len(self.row) + len(new) > self.room:
                    self.row.clear()
                    new = list(dict.fromkeys(some))
                self._learn(new)
            total = total + self.sums[np.fromiter(map(self.row.__getitem__, some), np.int64, len(some))].sum(0)
        p = self.model.probabilities(total[:-1] / total[-1])
        best = int(p.argmax())
        return self.model.languages[best], float(p[best]), bool(p[best] >= self.model.least)


_predictors: dict[int, Predictor] = {}


def predictor_of(number: int, model: Model) -> Predictor:
    """The predictor of one broadcast model in a worker process, kept over its tasks."""
    if number not in _predictors:
        _predictors.clear()
        _predictors[number] = Predictor(model)
    return _predictors[number]


def predict(docs: DataFrame, model: Model | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, lang_pred, score, accepted) of every whole text."""
    shared, number = docs.sparkSession.sparkContext.broadcast(model), uuid.uuid4().int

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        predictor = predictor_of(number, shared.value) if shared.value else None
        for batch in batches:
            rows = [predictor.predict(t.as_py()) if predictor else ("und", 0.0, False) for t in batch.column(1)]
            cols = [pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.string(), pa.float64(), pa.bool_()))]
            yield pa.record_batch([batch.column(0), *cols], names=["doc_id", "lang_pred", "score", "accepted"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double, accepted boolean")


def identify(docs: DataFrame, held_out_mod: int = 5, held_out_rest: int = 0) -> DataFrame:
    """Train on the documents outside the held-out fold and predict all."""
    held = crc_mod("doc_id", held_out_mod) == held_out_rest
    model = fit(docs, ~held)
    return predict(docs, model).withColumn("held_out", held).select("doc_id", "held_out", "lang_pred", "score", "accepted")
