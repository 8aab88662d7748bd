"""Repeated passages by sparse suffixes.

A suffix is retained where a hash of its first words is the least in a window of such hashes. Every run of MIN_WORDS
words so has one retained place of its own within its first WINDOW words, the same one wherever the run occurs. The
words from there that lie in each such run are the suffix's head. Heads that occur in one document only
are dropped by a count; of the others, the runs around each head are compared as wholes, by the least and the
greatest doc_id that hold each run: it is repeated if they differ, and a later copy in all documents but the least.
The runs of a head with few places are compared inside one task. Those of a hot head are not: its places with the
same runs are folded into one surrounding by partial sums, the runs of the distinct surroundings are counted and
joined back to them, and each place meets its surrounding again, so no task sees all of a hot head. Longer passages
are covered by their runs.

A passage stays in the document with the least doc_id; the words that a document shares with an earlier
one are removed by ``without_repeats``.

Words are white-space separated, A-Z lower-cased; runs are compared by 64-bit hashes.

Defined results: null, empty and short texts have no passages; repeats within one document don't count; rows
that share a doc_id count as one document, whose first copy stays in each of them; rows with a null doc_id take no part
and keep their text; very long texts are read whole; no two documents tie, as their ids differ; an empty table
gives an empty result; columns beside the two are ignored or, by ``without_repeats``, kept, whatever their names.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free, mix64, pieces, save
from .near_dedup import word_hashes

#: Least words of a passage; words whose hash ranks a place; places of a window.
MIN_WORDS, RANK_WORDS, WINDOW = 50, 10, 25
HEAD = MIN_WORDS - WINDOW + 1
#: Rows that a comparison step holds at least; places of a head from which it is hot.
STEP_ROWS, HOT = 65_536, 512

#: A place: ``runs`` has the hashes of its runs, the first of which begins at ``start``; ``key`` is its head, or for a hot head the hash of the runs.
RUNS = "key long, doc_id long, start int, runs binary, hot boolean"
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_P = np.uint64(0x9E3779B97F4A7C15)


def rolled(w: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of k words."""
    n = max(0, len(w) - k + 1)
    h = np.full(n, k, np.uint64)
    for i in range(k):
        h = mix64(h * _P + w[i : i + n]) if i in (k - 1, k // 2) else h * _P + w[i : i + n]
    return h


def own_places(w: np.ndarray) -> np.ndarray:
    """For each run of MIN_WORDS words, the place with the least rank hash in its first WINDOW places (the leftmost of equal ones)."""
    n = len(w) - MIN_WORDS + 1
    if n < 1:
        return np.zeros(0, np.int64)
    rank = rolled(w, RANK_WORDS)
    least, span = rank, 1
    while span * 2 <= WINDOW:  # least of each run of `span`, doubled
        least, span = np.minimum(least[:-span], least[span:]), span * 2
    windows = np.minimum(least[:n], least[WINDOW - span : WINDOW - span + n])
    offsets = np.zeros(n, np.int64)
    found = np.zeros(n, bool)
    for o in range(WINDOW):
        new = ~found & (rank[o : o + n] == windows)
        offsets[new] = o
        found |= new
        if found.all():
            break
    return np.arange(n) + offsets


def retained(w: np.ndarray) -> np.ndarray:
    """Places that are some run's own."""
    return np.unique(own_places(w))


def codes(w: np.ndarray) -> np.ndarray:
    """Retained places, each with its distance from the first of its runs and their number (they stand together), in one number; the last bit is free."""
    place, first, n = np.unique(own_places(w), return_index=True, return_counts=True)
    return place << 11 | place - first << 6 | n << 1


def run_hashes(heads_: np.ndarray) -> np.ndarray:
    """Hashes of all runs of MIN_WORDS words, from those of HEAD words: two overlapping ones make a run."""
    return mix64(heads_[: -(MIN_WORDS - HEAD)] * _P + heads_[MIN_WORDS - HEAD :])


def heads(docs: DataFrame) -> DataFrame:
    """(head, doc_id, code) of every retained suffix of (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                keys, names, found = [], [], []
                for name, text in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                    w = word_hashes(text.as_py())
                    c = codes(w)
                    if name is not None and len(c):
                        keys.append(rolled(w, HEAD)[c >> 11].view(np.int64))
                        names.append(np.full(len(c), name, np.int64))
                        found.append(c)
                if keys:
                    yield pa.record_batch([pa.array(np.concatenate(x)) for x in (keys, names, found)], names=["head", "doc_id", "code"])

    return docs.mapInArrow(run, "head long, doc_id long, code long")


def runs_around(docs: DataFrame, places: DataFrame) -> DataFrame:
    """Rows of RUNS for (doc_id, codes array) of (doc_id, text); the last bit of a code marks a hot head."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                for name, text, codes_ in zip(part.column(0).to_pylist(), part.column(1), part.column(2), strict=True):
                    w = word_hashes(text.as_py())
                    c = np.unique(codes_.values.to_numpy())
                    place, n, hot = c >> 11, c >> 1 & 31, (c & 1).astype(bool)
                    start = place - (c >> 6 & 31)
                    fits = start + n - 1 + MIN_WORDS <= len(w)  # a code may be of another text under the same doc_id
                    place, n, hot, start = place[fits], n[fits], hot[fits], start[fits]
                    if not len(place):
                        continue
                    heads_ = rolled(w, HEAD)
                    hashes = run_hashes(heads_)
                    first = np.cumsum(n) - n
                    raw = hashes[np.repeat(start - first, n) + np.arange(n.sum())].tobytes()
                    ends = np.append(8 * first, len(raw))
                    runs = pa.Array.from_buffers(pa.binary(), len(place), [None, pa.py_buffer(ends.astype(np.int32).tobytes()), pa.py_buffer(raw)])
                    key = heads_[place].view(np.int64)
                    for i in np.flatnonzero(hot):
                        key[i] = np.uint64(xxhash.xxh3_64_intdigest(raw[ends[i] : ends[i + 1]])).view(np.int64)
                    cols = [pa.array(key), pa.array(np.full(len(key), name, np.int64)), pa.array(start.astype(np.int32)), runs, pa.array(hot)]
                    yield pa.record_batch(cols, names=[x.split()[0] for x in RUNS.split(", ")])

    joined = docs.join(places, "doc_id").select("doc_id", "text", "codes")
    return joined.mapInArrow(run, RUNS)


def each_run(around: DataFrame) -> DataFrame:
    """(run, key, i, a, b): the i-th run of each surrounding (key, a, b, runs)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = np.fromiter(map(len, raw := batch.column(3).to_pylist()), np.int64, batch.num_rows) // 8
            of = np.repeat(np.arange(len(n)), n)
            i = np.arange(len(of)) - (np.cumsum(n) - n)[of]
            cols = [pa.array(np.frombuffer(b"".join(raw), np.int64)), batch.column(0).take(pa.array(of)), pa.array(i.astype(np.int32)), *[batch.column(c).take(pa.array(of)) for c in (1, 2)]]
            yield pa.record_batch(cols, names=["run", "key", "i", "a", "b"])

    return around.select("key", "a", "b", "runs").mapInArrow(run, "run long, key long, i int, a long, b long")


def compare_hot(places: DataFrame) -> DataFrame:
    """The spans of shared_runs() for rows of RUNS around hot heads, by way of their distinct surroundings."""
    around = save(places.groupBy("key").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b"), F.first("runs").alias("runs")), "surroundings")
    ends = each_run(around).groupBy("run").agg(F.min("a").alias("least"), F.max("b").alias("most")).where("least <> most").select("run", "least")
    ends = save(ends, "repeated-runs")
    found = each_run(around).join(ends, "run").groupBy("key").agg(F.collect_list(F.struct("i", "least")).alias("found"))  # a surrounding has WINDOW runs at most
    found = save(found, "found-runs")  # saved first: Spark splits a hot key's partition only where both sides are shuffled for the join
    free(around, ends)
    each = places.join(found, "key")
    i = lambda later: F.transform(F.filter("found", lambda x: x["least"] < F.col("doc_id")) if later else F.col("found"), lambda x: x["i"])
    cols = [(F.col("start") + f(i(later)) + more).alias(name) for later, k in ((False, ""), (True, "later_")) for f, more, name in ((F.array_min, 0, f"{k}start"), (F.array_max, MIN_WORDS, f"{k}end"))]
    return each.select("doc_id", *cols)


def shared_runs(t: pa.Table) -> pa.RecordBatch:
    """(doc_id, start, end, later_start, later_end) of the places in whole heads that have a repeated run."""
    doc, start = (t.column(c).to_numpy() for c in ("doc_id", "start"))
    raw = t.column("runs").to_pylist()
    n = np.fromiter(map(len, raw), np.int64, len(raw)) // 8
    runs = np.frombuffer(b"".join(raw), np.int64)
    firsts = np.cumsum(n) - n
    of = np.repeat(np.arange(len(n)), n)
    at = start[of] + np.arange(len(runs)) - firsts[of]
    order = np.argsort(runs, kind="stable")
    groups = np.flatnonzero(np.concatenate([[True], runs[order][1:] != runs[order][:-1]]))
    sizes = np.diff(np.append(groups, len(runs)))
    docs = doc[of][order]
    least, most = np.empty(len(runs), np.int64), np.empty(len(runs), np.int64)
    least[order], most[order] = (np.repeat(f.reduceat(docs, groups), sizes) for f in (np.minimum, np.maximum))
    spans = []
    for ok in (least != most, least < doc[of]):  # runs of a place overlap: what they cover has no gap
        a = np.minimum.reduceat(np.where(ok, at, np.iinfo(np.int32).max), firsts)
        b = np.maximum.reduceat(np.where(ok, at, -1), firsts)
        spans += [(a, b < 0), (b + MIN_WORDS, b < 0)]
    good = np.flatnonzero(~spans[0][1])
    cols = [pa.array(doc[good]), *[pa.array(x[good].astype(np.int32), mask=none[good]) for x, none in spans]]
    return pa.record_batch(cols, names=["doc_id", "start", "end", "later_start", "later_end"])


def compare(sorted_rows: DataFrame) -> DataFrame:
    """The spans of shared_runs() for partitions of RUNS that hold whole heads, sorted by them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        n = 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= STEP_ROWS:
                t = pa.Table.from_batches(held).combine_chunks()
                key = t.column("key").to_numpy()
                whole = int(np.searchsorted(key, key[-1]))  # the last head may go on
                if whole:
                    yield shared_runs(t.slice(0, whole))
                held = t.slice(whole).to_batches()
                n = n - whole
        if n:
            yield shared_runs(pa.Table.from_batches(held))

    return sorted_rows.mapInArrow(run, "doc_id long, start int, end int, later_start int, later_end int")


def matches(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start, end, later_start, later_end): for each retained suffix in a repeated passage, the words
    that it shares with another document, and those that it shares with an earlier one (null if none)."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    found = save(heads(rows), "heads")
    # saved first: Spark splits a hot head's partition only where both sides of the join are shuffled for it
    counts = found.groupBy("head").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b"), F.count("*").alias("n"))
    twice = save(counts.where("a <> b").select("head", (F.col("n") > HOT).cast("long").alias("hot")), "repeated-heads")
    places = found.join(twice, "head").groupBy("doc_id").agg(F.collect_list(F.col("code") + F.col("hot")).alias("codes"))
    every = save(runs_around(rows, places), "runs")
    free(found, twice)
    cold = every.where("not hot")
    few = compare(cold.repartition(pieces(cold), "key").sortWithinPartitions("key"))
    return few.unionByName(compare_hot(every.where("hot")))


def _cover(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def _less(spans: list[tuple[int, int]], kept: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out = []
    for a, b in spans:
        for c, d in kept:
            if c < b and d > a:
                if c > a:
                    out.append((a, c))
                a = max(a, d)
        if a < b:
            out.append((a, b))
    return out


def passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start_word, end_word, removed): the repeated passages of each document.

    A passage is cut where it changes from text whose first occurrence this is to text that an earlier
    document holds (``removed``). Documents without repeats have no row.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for name, spans in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                gone = _cover([(s["later_start"], s["later_end"]) for s in spans if s["later_end"] is not None])
                kept = _less(_cover([(s["start"], s["end"]) for s in spans]), gone)
                rows += [(name, a, b, False) for a, b in kept] + [(name, a, b, True) for a, b in gone]
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.bool_())
            yield pa.record_batch([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names=["doc_id", "start_word", "end_word", "removed"])

    spans = matches(docs, id_col, text_col).groupBy("doc_id").agg(F.collect_list(F.struct("start", "end", "later_start", "later_end")).alias("spans"))
    return spans.mapInArrow(run, "doc_id long, start_word long, end_word long, removed boolean")


def cut(text: str, spans: list[tuple[int, int]]) -> str:
    """The text without the given runs of words and the white space behind each."""
    words = [m.span() for m in _WORD.finditer(text)]
    out, at = [], 0
    for a, b in sorted(spans):
        if a >= len(words):
            break
        out.append(text[at : words[a][0]])
        at = words[b][0] if b < len(words) else len(text)
    return "".join([*out, text[at:]])


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with repeated passages removed but for their first occurrence; a document left without words goes."""
    spans = passages(docs, id_col, text_col).where("removed").groupBy(F.col("doc_id").alias("_cut_id")).agg(F.collect_list(F.struct("start_word", "end_word")).alias("_cut"))
    names = docs.columns
    at, spot = names.index(text_col), len(names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, keep = [], []
            for text, gone in zip(batch.column(at).to_pylist(), batch.column(spot).to_pylist(), strict=True):
                left = cut(text, [(g["start_word"], g["end_word"]) for g in gone]) if text and gone else text
                texts.append(left)
                keep.append(not gone or bool(left and _WORD.search(left)))
            cols = [pa.array(texts, batch.schema.field(at).type) if i == at else batch.column(i) for i in range(len(names))]
            yield pa.record_batch(cols, names=names).filter(pa.array(keep, pa.bool_()))

    joined = docs.join(spans, docs[id_col].cast("long") == F.col("_cut_id"), "left").select(*[docs[c] for c in names], "_cut")
    return joined.mapInArrow(run, docs.schema)
