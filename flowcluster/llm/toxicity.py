"""Toxicity by a weighted lexicon, matched by Aho-Corasick on folded text.

Folding lower-cases, maps look-alike letters and digit substitutions to the letters they imitate, drops
invisible characters and turns punctuation into blanks. The lexicon is learned from labelled texts: words
and word beginnings that are far more frequent, by document, in toxic texts; an entry's weight is its
log odds. Exception phrases are an entry with the word before or behind it, where the pair occurs in
clean texts and in no toxic one; their matches don't count. The matched weight, as a sum and in relation
to the text's length, goes through a logistic curve fitted on the same texts.

Defined results: a null or empty text has no matches and gets the score of such a text; without labelled
rows, or without toxic ones, the lexicon is empty and scores are the smoothed share of toxic labels. Equal texts get equal
scores; in training, rows that repeat id and text count once, and a doc_id with both labels is toxic. Of entries that
begin at one place only the one that ends first counts. Very long texts are read whole. Null ids stay null and are not learned from;
labels other than 0 and 1 are ignored. An empty table gives an empty result. Other columns are ignored by ``predict``
and kept by ``without_toxic``, whatever their names.
"""

from __future__ import annotations

import math
import re
import string
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import crc_mod

#: Labelled texts of either label that the lexicon is learned from at most, about (chosen by a hash).
SAMPLE_PER_LABEL = 6_000
#: Toxic texts that must hold an entry, and its least log odds.
LEAST_TEXTS, LEAST_ODDS = 5, 2.5
#: Lengths of the word beginnings that can be entries.
STEMS = (4, 5, 6)
#: Clean texts that must hold an exception phrase.
LEAST_EXCEPTIONS = 3

# fixed values: look-alike letters and digits, and the letters they imitate, in the same order
_ALIKE = "аеорсхукмтвнісјԁɡαβεικορτυνı" + "0134578"
_MEANT = "aeopcxykmtbhicjdgabeikoptuvi" + "oieastb"
#: Invisible characters: zero-width ones, the word joiner, the byte-order mark and the soft hyphen.
_INVISIBLE = "\u200b\u200c\u200d\u2060\ufeff\u00ad"
_SIGNS = string.punctuation + string.whitespace + "¡¿«»“”„‘’–—…·•"

FOLD = str.maketrans(_ALIKE + _SIGNS, _MEANT + " " * len(_SIGNS), _INVISIBLE)
_INSIDE = re.compile(r"(?<=[^\W\d_])[@$](?=[^\W_])")


def fold(text: str | None) -> str:
    """Folded text with a blank before each word and at the end."""
    if not text:
        return " "
    text = text.lower()
    if "@" in text or "$" in text:
        text = _INSIDE.sub(lambda m: "a" if m[0] == "@" else "s", text)
    return f" {text.translate(FOLD)} "


@dataclass
class Lexicon:
    """Entries (with a leading blank) and weights, exception phrases for each entry, and the logistic curve."""

    weights: dict[str, float] = field(default_factory=dict)
    exceptions: dict[str, set[tuple[str, str]]] = field(default_factory=dict)
    curve: tuple[float, float, float] = (0.0, 0.0, 0.0)

    def compile(self) -> Matcher:
        return Matcher(self)


class Matcher:
    """The lexicon's automaton."""

    def __init__(self, lexicon: Lexicon):
        import ahocorasick

        self.lexicon, self.automaton = lexicon, ahocorasick.Automaton()
        for entry in lexicon.weights:
            self.automaton.add_word(entry, entry)
        if lexicon.weights:
            self.automaton.make_automaton()

    def features(self, text: str | None) -> tuple[float, float]:
        """Summed weight of the matches that no exception covers, and that sum for each word's square root."""
        folded, total, last = fold(text), 0.0, -1
        if self.lexicon.weights:
            for end, entry in self.automaton.iter(folded):
                start = end - len(entry) + 1
                if start == last:  # a longer entry at the same place
                    continue
                spared = self.lexicon.exceptions.get(entry)
                if spared and spared & {("-", _before(folded, start)), ("+", _behind(folded, end + 1))}:
                    continue
                total, last = total + self.lexicon.weights[entry], start
        return total, total / math.sqrt(1 + folded.count(" "))

    def score(self, text: str | None) -> float:
        a, b, c = self.lexicon.curve
        x, y = self.features(text)
        return 1 / (1 + math.exp(-max(-60.0, min(60.0, a + b * x + c * y))))


def _before(folded: str, start: int) -> str:
    return folded[max(0, start - 40) : start].rsplit(None, 1)[-1] if folded[max(0, start - 40) : start].strip() else ""


def _behind(folded: str, end: int) -> str:
    words = folded[end : end + 80].split(" ", 1)[-1].split(None, 1)
    return words[0] if words else ""


def learn(texts: list[str | None], toxic: list[int]) -> Lexicon:
    """Entries, exceptions and curve from labelled texts."""
    count = (Counter(), Counter())
    n = [0, 0]
    folded = [fold(t) for t in texts]
    for text, label in zip(folded, toxic, strict=True):
        n[label] += 1
        words = set(text.split())
        count[label].update({" " + w + " " for w in words} | {" " + w[:k] for w in words for k in STEMS if len(w) >= k})
    lexicon = Lexicon()
    if n[1]:
        odds = {}
        for entry, hits in count[1].items():
            o = math.log((hits + 0.5) / (n[1] + 1)) - math.log((count[0][entry] + 0.5) / (n[0] + 1))
            if hits >= LEAST_TEXTS and o >= LEAST_ODDS:
                odds[entry] = o
        for entry in sorted(odds, key=lambda x: (len(x.strip()), x)):  # beginnings first; what they cover adds nothing
            word = entry.strip()
            if not any(" " + word[:k] in lexicon.weights and odds[" " + word[:k]] >= odds[entry] - 0.7 for k in STEMS if k < len(word) or entry[-1] == " "):
                lexicon.weights[entry] = odds[entry]
        seen: tuple[Counter, Counter] = (Counter(), Counter())
        matcher = Matcher(lexicon)
        for text, label in zip(folded, toxic, strict=True):
            found = set()
            for end, entry in matcher.automaton.iter(text) if lexicon.weights else ():
                start = end - len(entry) + 1
                found |= {(entry, "-", _before(text, start)), (entry, "+", _behind(text, end + 1))}
            seen[label].update(found)
        for (entry, side, word), hits in seen[0].items():
            if hits >= LEAST_EXCEPTIONS and not seen[1][entry, side, word] and word:
                lexicon.exceptions.setdefault(entry, set()).add((side, word))
    matcher = Matcher(lexicon)
    x = np.array([(1.0, *matcher.features(t)) for t in texts] or np.zeros((0, 3)), float).reshape(-1, 3)
    y = np.array(toxic, float)
    beta = np.zeros(3)
    for _ in range(30):  # Newton steps with a weak ridge
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -60, 60)))
        ridge = np.diag([1e-3, 1e-2, 1e-2]) * (1 + len(y) / 1000)
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge, x.T @ (y - p) - ridge @ beta)
        beta = beta + np.clip(step, -2, 2)
    lexicon.curve = tuple(float(b) for b in beta)
    return lexicon


def fit(docs: DataFrame, labels: DataFrame, learn_rows: Column, per_label: int = SAMPLE_PER_LABEL) -> Lexicon:
    """Learn from about ``per_label`` whole texts of either label among the rows where ``learn_rows`` (over doc_id) holds."""
    known = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where(learn_rows & F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull())
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    counts = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return learn([], [])
    share = F.element_at(F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, per_label / n))]), F.col("toxic"))
    drawn = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / F.lit(float(1 << 20)) < share)
    # the drawn ids are about 2 * per_label rows, so they go to the texts
    got = docs.select("doc_id", "text").join(F.broadcast(drawn), "doc_id").distinct().toPandas().sort_values(["doc_id", "text"])
    return learn([t if isinstance(t, str) else None for t in got["text"]], [int(x) for x in got["toxic"]])


def score(docs: DataFrame, lexicon: Lexicon, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, score) of every whole text, and the columns in ``keep``."""
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)
    kinds = dict(docs.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = shared.value.compile()
        for batch in batches:
            scores = [matcher.score(t.as_py()) for t in batch.column(1)]
            yield pa.record_batch([batch.column(0), pa.array(scores, pa.float64()), *batch.columns[2:]], names=["doc_id", "score", *keep])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), *keep)
    return rows.mapInArrow(run, "doc_id long, score double" + "".join(f", `{c}` {kinds[c]}" for c in keep))


def predict(docs: DataFrame, labels: DataFrame, held_out_mod: int = 3, held_out_rest: int = 1, threshold: float = 0.7) -> DataFrame:
    """Learn outside the held-out fold and score all documents."""
    held = crc_mod("doc_id", held_out_mod) == held_out_rest
    lexicon = fit(docs, labels, ~held)
    return score(docs, lexicon).select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, lexicon: Lexicon, threshold: float, text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, whose text scores below ``threshold``."""
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = shared.value.compile()
        for batch in batches:
            yield batch.filter(pa.array([matcher.score(t.as_py()) < threshold for t in batch.column(at)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
