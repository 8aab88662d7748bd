"""Context-triggered piecewise hashing of documents.

A hash over the last WINDOW bytes, which depends on nothing else, ends a chunk wherever it hits a value
modulo the block size, so equal passages have equal chunks wherever they stand. Each chunk adds one
character, taken from a hash of its bytes, to the signature. The block size is LEAST_BLOCK times a power of two,
the largest that gives at least LEAST_CHUNKS characters (the smallest, if none does); further signatures
are made for the next doublings, LEVELS in all. Two fingerprints are compared at the least block size that both
have, by the edit distance of their signatures with insertions and deletions, after a test for a
common run of COMMON characters; where both start at that size, signatures shorter than that need as
long a run as they have characters.

Defined results: a null text is empty; two empty texts are alike (1), an empty and another text are not
(0); equal texts have equal fingerprints and likeness 1; the last document's next one is the first; rows
with equal ids follow each other in the order of their texts, null ids first; very long texts are hashed whole; an empty table gives an
empty result; columns beside the two are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
import string
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import mix64, pieces, save

#: Bytes of the rolling window; smallest block size; least characters of the first signature; common run; signatures.
WINDOW, LEAST_BLOCK, LEAST_CHUNKS, COMMON, LEVELS = 7, 3, 64, 5, 6

ALPHABET = np.frombuffer((string.ascii_uppercase + string.ascii_lowercase + string.digits + "+/").encode(), np.uint8)
_SPREAD = mix64(np.arange(1, 257, dtype=np.uint64))
_P = np.uint64(0x9E3779B97F4A7C15 | 1)


_INVERSE = np.uint64(pow(int(_P), -1, 1 << 64))
#: Bytes of a text up to which a worker keeps the tables of powers.
KEPT_POWERS = 1 << 20
_kept: list[tuple[np.ndarray, np.ndarray]] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The multiplier's powers 0 to n - 1, or more, and their inverses, modulo 2**64."""
    if n <= KEPT_POWERS and _kept:
        return _kept[0]
    found = tuple(np.cumprod(np.concatenate([[np.uint64(1)], np.full(max(n, KEPT_POWERS) - 1, x, np.uint64)]), dtype=np.uint64) for x in (_P, _INVERSE))
    if n <= KEPT_POWERS:
        _kept.append(found)
    return found


def fingerprint(text: str | None) -> str:
    """``block:signature:signature at twice the block:…``; an empty text has none."""
    data = np.frombuffer((text or "").encode(), np.uint8)
    n = len(data)
    if not n:
        return f"{LEAST_BLOCK}:"
    value = _SPREAD[data]
    padded = np.concatenate([np.zeros(WINDOW - 1, np.uint64), value])
    rolling = np.zeros(n, np.uint64)
    for i in range(WINDOW):
        rolling ^= np.left_shift(padded[WINDOW - 1 - i : WINDOW - 1 - i + n], np.uint64(7 * i))
    trigger = (mix64(rolling) >> np.uint64(32)).astype(np.uint32)
    # chunk hashes by differences of a polynomial prefix sum; multiplied up to a common power afterwards
    prefix = np.zeros(n + 1, np.uint64)
    raised, lowered = powers(n)
    np.cumsum(value * raised[:n], out=prefix[1:])

    def signature(cuts: np.ndarray) -> str:
        bounds = np.unique(np.concatenate([[0], cuts + 1, [n]]))
        sums = prefix[bounds[1:]] - prefix[bounds[:-1]]
        return ALPHABET[(mix64(sums * lowered[bounds[:-1]] ^ np.diff(bounds).astype(np.uint64)) >> np.uint64(58)).astype(np.int64)].tobytes().decode()

    block, cuts = LEAST_BLOCK, np.flatnonzero(trigger % np.uint32(LEAST_BLOCK) == LEAST_BLOCK - 1)
    coarser = cuts
    while len(coarser) >= LEAST_CHUNKS:  # a cut at twice the block size is one at the block size
        cuts = coarser
        block *= 2
        coarser = cuts[trigger[cuts] % np.uint32(block) == block - 1]
    block = max(LEAST_BLOCK, block // 2)
    out = [signature(cuts)]
    for i in range(1, LEVELS):
        cuts = cuts[trigger[cuts] % np.uint32(block << i) == (block << i) - 1]
        out.append(signature(cuts))
    return ":".join([str(block), *out])


def common_length(a: str, b: str) -> int:
    """Length of the longest common subsequence, by bit-parallel steps."""
    masks: dict[str, int] = {}
    for i, c in enumerate(a):
        masks[c] = masks.get(c, 0) | 1 << i
    full = (1 << len(a)) - 1
    row = full
    for c in b:
        hit = row & masks.get(c, 0)
        row = ((row + hit) | (row - hit)) & full
    return len(a) - row.bit_count()


def signature_likeness(a: str, b: str) -> float:
    """1 minus the edit distance (insertions and deletions) over the characters of both; 0 without a common run."""
    if a == b:
        return 1.0
    run = min(COMMON, len(a), len(b))
    runs = {a[i : i + run] for i in range(len(a) - run + 1)}
    if not run or not any(b[i : i + run] in runs for i in range(len(b) - run + 1)):
        return 0.0
    return 2 * common_length(a, b) / (len(a) + len(b))


def likeness(a: str, b: str) -> float:
    """Likeness of two fingerprints, 0 to 1; 0 at block sizes that don't meet."""
    if a == b:
        return 1.0
    x, y = ({int(f[0]) << i: s for i, s in enumerate(f[1:])} for f in (a.split(":"), b.split(":")))
    common = min((k for k in x if k in y and x[k] and y[k]), default=None)
    if common is None or (min(x) != min(y) and min(len(x[common]), len(y[common])) < COMMON):
        return 0.0
    return signature_likeness(x[common], y[common])


def edited(text: str | None, other: str | None) -> str:
    """The text, its last half replaced by as many characters from the start of the other text."""
    text, other = text or "", other or ""
    half = len(text) // 2
    return text[: len(text) - half] + other[:half]


def add(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint) of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.record_batch([batch.column(0), pa.array([fingerprint(t.as_py()) for t in batch.column(1)], pa.string())], names=["doc_id", "fingerprint"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, fingerprint string")


OUT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _row(name: int | None, text: str | None, own: str, following: str | None, next_print: str) -> tuple:
    changed = edited(text, following)
    print_ = own if changed == (text or "") else fingerprint(changed)
    return name, len(text or ""), hashlib.sha256(changed.encode()).hexdigest(), own, print_, likeness(own, print_), likeness(own, next_print)


def against_edits(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of OUT: each document's fingerprint against that of its edited text and of the next document.

    The texts are dealt into ascending ranges of doc_id. A task holds one document and its successor; the
    first and last documents of the ranges, two for each partition, are matched in a join afterwards.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    names = [c.split()[0] for c in OUT.split(", ")]
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())

    def batch_of(found: list[tuple], borders: list[tuple]) -> pa.RecordBatch:
        cols = [pa.array([r[k] for r in found] + [b[2] if k == 0 else None for b in borders], t) for k, t in enumerate(kinds)]
        extra = [pa.array([None] * len(found) + [b[k] for b in borders], t) for k, t in ((0, pa.int32()), (1, pa.bool_()), (3, pa.string()))]
        return pa.record_batch([*cols, *extra], names=[*names, "part", "is_last", "text"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, before = TaskContext.get().partitionId(), None
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                found, borders = [], []
                some = batch.slice(at, 256)
                for name, text in zip(some.column(0).to_pylist(), some.column(1).to_pylist(), strict=True):
                    own = fingerprint(text)
                    if before is None:
                        borders.append((part, False, name, text))
                    else:
                        found.append(_row(*before, text, own))
                    before = (name, text, own)
                yield batch_of(found, borders)
        if before is not None:
            yield batch_of([], [(part, True, before[0], before[1])])

    dealt = rows.repartitionByRange(pieces(rows), "doc_id").sortWithinPartitions("doc_id", "text")
    done = save(dealt.mapInArrow(run, OUT + ", part int, is_last boolean, text string"), "fingerprints")
    borders = done.where("part is not null").select("part", "is_last", "doc_id", "text")
    parts = sorted(r[0] for r in borders.where("is_last").select("part").collect())  # one number for each partition
    if not parts:
        return done.select(*names)
    follows = rows.sparkSession.createDataFrame([(a, b) for a, b in zip(parts, parts[1:] + parts[:1], strict=True)], "part int, next_part int")
    first = borders.where("not is_last").select(F.col("part").alias("next_part"), F.col("text").alias("next_text"))
    pairs = borders.where("is_last").join(follows, "part").join(first, "next_part").select("doc_id", "text", "next_text")

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [_row(n, t, fingerprint(t), x, fingerprint(x)) for n, t, x in zip(*[c.to_pylist() for c in batch.columns], strict=True)]
            yield pa.record_batch([pa.array([r[k] for r in found], t) for k, t in enumerate(kinds)], names=names)

    return done.where("part is null").select(*names).unionByName(pairs.mapInArrow(close, OUT))
