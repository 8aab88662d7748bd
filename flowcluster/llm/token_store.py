"""Token ids in files: ids ranked by frequency, in a byte-aligned variable-length code.

The file format is a folder with two Parquet tables. ``ranks`` holds one row: the ids in order of
falling frequency. ``blocks`` holds the streams: a block stores whole documents in ascending order,
their ids replaced by ranks. Each rank takes one to four bytes in ``data``; the lengths, two bits each
and four to a byte, stand apart in ``control``. Decoding looks each control byte up in a table of
four lengths, so numpy decodes a block without a loop over its ids. A block also knows its first
id's place within its shard; shard totals, one number for each partition, give places in the corpus.

Defined results: a null text is empty and still gets the end id; documents with equal ids keep
separate entries; null ids sort first; rows that share an id follow each other; of ids that are equally frequent the smaller gets the
smaller rank; a very long text is one document of one block, however large; an empty table gives empty files and an empty result;
columns beside the two are ignored, whatever their names.
"""

from __future__ import annotations

import json
import re
import zlib
from array import array
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import pieces, save, scratch_path

#: Distinct words whose ids a worker keeps, and the longest of them; the cache starts anew when full.
CACHE_WORDS, CACHE_LENGTH = 1_000_000, 100
#: Characters of a text that are split at once; longer texts are cut at white space.
PIECE_CHARS = 1 << 20
# fixed value: the pre-split rule of the word-end vocabulary
SPLIT_RULE = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Ids after which a block ends, and what is encoded is put out (a document is never cut).
BLOCK_IDS = 1 << 19

ENCODED = "doc_id long, n_tokens long, packed binary, freq binary"
BLOCKS = "shard int, block int, start long, n_ids long, doc_ids binary, nulls binary, lengths binary, control binary, data binary"

#: A piece of a text, up to white space.
_PIECE = re.compile(r"(?s).{%d}[^ \t-\r]*|.+" % PIECE_CHARS)

#: For each control byte, the lengths of its four codes.
LENGTHS = ((np.arange(256)[:, None] >> np.array([0, 2, 4, 6])) & 3).astype(np.int64) + 1


def pack(ranks: np.ndarray) -> tuple[bytes, bytes]:
    """Control bytes and data bytes of ranks below 2**32."""
    ranks = np.ascontiguousarray(ranks, dtype="<u4")
    size = 1 + (ranks > 0xFF).astype(np.uint8) + (ranks > 0xFFFF) + (ranks > 0xFFFFFF)
    codes = np.zeros(-(-len(ranks) // 4) * 4, np.uint8)
    codes[: len(ranks)] = size - 1
    quads = codes.reshape(-1, 4)
    control = quads[:, 0] | quads[:, 1] << 2 | quads[:, 2] << 4 | quads[:, 3] << 6
    ends = np.cumsum(size, dtype=np.int64)
    start = ends - size
    data = np.empty(int(ends[-1]) if len(ends) else 0, np.uint8)
    data[start] = ranks & 0xFF
    for k in (1, 2, 3):
        more = np.flatnonzero(size > k)
        if len(more):
            data[start[more] + k] = ranks[more] >> np.uint32(8 * k) & 0xFF
    return control.tobytes(), data.tobytes()


def unpack(control: bytes, data: bytes, n: int) -> np.ndarray:
    """The n ranks of pack(), by table lookup."""
    size = LENGTHS[np.frombuffer(control, np.uint8)].ravel()[:n]
    start = np.cumsum(size) - size
    raw = np.frombuffer(data + b"\0\0\0", np.uint8).astype(np.uint32)
    out = raw[start]
    for k in (1, 2, 3):
        more = np.flatnonzero(size > k)
        if len(more):
            out[more] |= raw[start[more] + k] << np.uint32(8 * k)
    return out


#: Texts of these characters only, which no normal form changes, are split here by the vocabulary's rule.
_KNOWN = re.compile(r"[\t\n\r -~À-ÖØ-öø-ÿ]*")
# fixed values: the word-end vocabulary's split rule, with its classes written out for the characters above
_WORDS = re.compile(r"'(?:s|t|re|ve|m|ll|d)|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+")


class WordEncoder:
    """Ids of whole texts by the tokenizers library, each distinct word of at most CACHE_LENGTH encoded once while cached.

    Only for tokenizers whose pre-split drops white space and never joins across it, which holds for
    word-end vocabularies. Plain texts are split into the words that the library would make, other texts
    at ASCII white space; a vocabulary with another split rule than the one above is always split there.
    """

    def __init__(self, spec: str, room: int = CACHE_WORDS):
        from tokenizers import Tokenizer

        self.tokenizer, self.room, self.cache = Tokenizer.from_str(spec), room, {}
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        d = json.loads(spec)
        # the rule must be the one written out above, behind a lower-casing normalizer
        steps = (d.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
        self.plain = (steps[0].get("pattern") or {}).get("Regex") == SPLIT_RULE and "Lowercase" in str(d.get("normalizer"))
        self.specials = [t["content"] for t in d.get("added_tokens", [])]

    def split(self, text: str) -> list[str]:
        if self.plain and _KNOWN.fullmatch(text) and not any(x in text for x in self.specials):
            return _WORDS.findall(text.lower())
        return [w.decode() for w in text.encode().split()]

    def ids(self, text: str | None) -> np.ndarray:
        if text and len(text) > PIECE_CHARS:
            return np.frombuffer(b"".join(self.raw(m[0]) for m in _PIECE.finditer(text)), np.uint32)
        return np.frombuffer(self.raw(text) if text else b"", np.uint32)

    def raw(self, text: str) -> bytes:
        words = self.split(text)
        cache = self.cache
        new = list(set(words).difference(cache))
        if new:
            if len(cache) + len(new) > self.room:
                cache.clear()
                new = list(set(words))
            for i in range(0, len(new), 4096):
                some = new[i : i + 4096]
                cache.update(zip(some, [array("I", e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(some, add_special_tokens=False)], strict=True))
        out = b"".join(map(cache.__getitem__, words))
        for w in new:
            if len(w) > CACHE_LENGTH:
                del cache[w]
        return out


_encoders: dict[int, WordEncoder] = {}


def encoder_of(spec: str) -> WordEncoder:
    """One encoder for each vocabulary in a worker process, kept over its tasks."""
    key = zlib.crc32(spec.encode())
    if key not in _encoders:
        _encoders.clear()
        _encoders[key] = WordEncoder(spec)
    return _encoders[key]


def encode(docs: DataFrame, tokenizer_path: str, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of ENCODED: each document's ids (compressed), and each task's counts of ids."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    with open(tokenizer_path, encoding="utf-8") as f:
        spec = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        encoder, squeeze, counts = encoder_of(spec.value), zstandard.ZstdCompressor(level=1), np.zeros(1 << 16, np.int64)
        end = np.uint32(end_id)
        for batch in batches:
            at = 0
            for every in portions(np.append(encoder.ids(text.as_py()), end) for text in batch.column(1)):
                names, at = batch.column(0).slice(at, len(every)), at + len(every)
                n = [len(ids) for ids in every]
                seen = np.bincount(np.concatenate(every))
                if len(seen) > len(counts):
                    counts = np.concatenate([counts, np.zeros(len(seen) - len(counts), np.int64)])
                counts[: len(seen)] += seen
                packed = [closed(ids, squeeze) for ids in every]
                yield pa.record_batch([names, pa.array(n, pa.int64()), pa.array(packed, pa.binary()), pa.nulls(len(n), pa.binary())], names=["doc_id", "n_tokens", "packed", "freq"])
        used = np.flatnonzero(counts)
        if len(used):
            freq = np.stack([used, counts[used]]).astype("<i8").tobytes()
            yield pa.record_batch([pa.array([None], pa.int64()), pa.array([None], pa.int64()), pa.array([None], pa.binary()), pa.array([freq], pa.binary())], names=["doc_id", "n_tokens", "packed", "freq"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, ENCODED)


def portions(every: Iterable[np.ndarray], most: int = 512) -> Iterator[list[np.ndarray]]:
    """Arrays in their order, in lists that end at ``most`` arrays or BLOCK_IDS ids."""
    out, n = [], 0
    for ids in every:
        out.append(ids)
        n += len(ids)
        if len(out) == most or n >= BLOCK_IDS:
            yield out
            out, n = [], 0
    if out:
        yield out


def closed(ids: np.ndarray, squeeze: zstandard.ZstdCompressor) -> bytes:
    """Ids of one document, byte planes apart, compressed; behind a byte that tells their width."""
    width = 2 if ids.max() < 1 << 16 else 4
    planes = ids.astype(f"<u{width}").view(np.uint8).reshape(-1, width).T.tobytes()
    return bytes([width]) + squeeze.compress(planes)


def opened(packed: bytes, expand: zstandard.ZstdDecompressor) -> np.ndarray:
    """The ids of closed()."""
    planes = np.frombuffer(expand.decompress(packed[1:]), np.uint8).reshape(packed[0], -1)
    return np.ascontiguousarray(planes.T).view(f"<u{packed[0]}").ravel()


def ranking(encoded: DataFrame) -> np.ndarray:
    """All ids that occur, the most frequent first, ties to the smaller id. At most the vocabulary reaches the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x in batch.column(0):
                ids, n = np.frombuffer(x.as_py(), "<i8").reshape(2, -1)
                yield pa.record_batch([pa.array(ids), pa.array(n)], names=["id", "n"])

    counts = encoded.where("freq is not null").select("freq").mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))
    rows = counts.toArrow().to_pydict()
    ids, n = np.array(rows["id"], np.int64), np.array(rows["n"], np.int64)
    return ids[np.lexsort((ids, -n))].astype("<u4")


def write(docs: DataFrame, path: str, tokenizer_path: str, end_id: int, **columns: str) -> None:
    """Encode whole documents and write them under ``path`` in ascending doc_id order."""
    spark = docs.sparkSession
    encoded = save(encode(docs, tokenizer_path, end_id, **columns), "token-ids")
    order = ranking(encoded)
    spark.createDataFrame([(order.tobytes(),)], "ids binary").coalesce(1).write.parquet(f"{path}/ranks")
    rank = np.zeros(int(order.max()) + 1 if len(order) else 1, "<u4")
    rank[order] = np.arange(len(order), dtype="<u4")
    shared = spark.sparkContext.broadcast(rank)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, rank, place, block = TaskContext.get().partitionId(), shared.value, 0, 0
        ids, names, waiting, expand = [], [], 0, zstandard.ZstdDecompressor()

        def flush() -> pa.RecordBatch:
            control, data = pack(np.concatenate(ids))
            docs_ = np.array([x or 0 for x in names], "<i8").tobytes()
            nulls = np.array([x is None for x in names], np.uint8).tobytes()
            row = [shard, block, place, waiting, docs_, nulls, np.array([len(x) for x in ids], "<i8").tobytes(), control, data]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), *[pa.binary()] * 5]
            return pa.record_batch([pa.array([x], k) for x, k in zip(row, kinds, strict=True)], names=[c.split()[0] for c in BLOCKS.split(", ")])

        for batch in batches:
            for name, packed in zip(batch.column(0), batch.column(1), strict=True):
                ids.append(rank[opened(packed.as_py(), expand)])
                names.append(name.as_py())
                waiting += len(ids[-1])
                if waiting >= BLOCK_IDS:
                    yield flush()
                    place, block, ids, names, waiting = place + waiting, block + 1, [], [], 0
        if ids:
            yield flush()

    rows = encoded.where("packed is not null").select("doc_id", "packed", "n_tokens")
    ordered = rows.repartitionByRange(pieces(rows), "doc_id").sortWithinPartitions("doc_id", "n_tokens", "packed").select("doc_id", "packed")
    ordered.mapInArrow(run, BLOCKS).write.option("compression", "none").parquet(f"{path}/blocks")


def read(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids binary, ids_crc32) of a token folder; ids as little-endian unsigned 32-bit integers."""
    order = spark.sparkContext.broadcast(np.frombuffer(spark.read.parquet(f"{path}/ranks").first()[0], "<u4"))
    blocks = spark.read.schema(BLOCKS).parquet(f"{path}/blocks")
    totals = {r[0]: r[1] for r in blocks.groupBy("shard").agg(F.sum("n_ids")).collect()}  # one row for each partition
    first, at = {}, 0
    for shard in sorted(totals):
        first[shard], at = at, at + totals[shard]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                ids = order.value[unpack(row["control"], row["data"], row["n_ids"])]
                sizes = np.frombuffer(row["lengths"], "<i8")
                ends = np.cumsum(sizes)
                names, nulls = np.frombuffer(row["doc_ids"], "<i8"), np.frombuffer(row["nulls"], np.uint8).astype(bool)
                raw = [ids[e - n : e].astype("<u4").tobytes() for n, e in zip(sizes, ends, strict=True)]
                yield pa.record_batch(
                    [pa.array(names, mask=nulls), pa.array(ends - sizes + row["start"] + first[row["shard"]]), pa.array(sizes), pa.array(raw, pa.binary()), pa.array([zlib.crc32(x) for x in raw], pa.int64())],
                    names=["doc_id", "start", "n_tokens", "ids", "ids_crc32"],
                )

    return blocks.mapInArrow(run, "doc_id long, start long, n_tokens long, ids binary, ids_crc32 long")


def round_trip(docs: DataFrame, tokenizer_path: str, end_id: int = 1, path: str | None = None, **columns: str) -> DataFrame:
    """Write ``docs`` to a token folder and read it back."""
    spark = docs.sparkSession
    path = path or scratch_path(spark, "tokens")
    write(docs, path, tokenizer_path, end_id, **columns)
    return read(spark, path)
