"""Near-duplicate groups: SuperMinHash signatures, banding, verification on full sets, union-find.

A document's set holds its distinct word shingles, as 64-bit hashes. SuperMinHash gives every element a
random permutation of the signature's positions; an element's rank at a position is its step in the
permutation plus a random fraction, and a position keeps the least rank. Ranks of one element are
distinct, which lowers the variance, and no element is followed past the step that the largest kept
rank has reached.

Documents with one set are one node. Nodes that agree in all rows of a band share a bucket; buckets
with the same members count once. All pairs of a bucket are compared on full sets inside one task as
long as the bucket is small. A large bucket is dealt into chunks, each compared within itself and with
the bucket's hubs; buckets that still hold several components then have every member outside the
largest component compared with all members, in blocks. Only links that join two components leave a
task, at most one for each node. Components come from repeated least-label steps over those links.

A link whose similarity reaches 0.85 is missed with a chance below one in a million by the bands;
distinct sets share a 64-bit node number with a chance of n*n/2**65 for n documents.

Defined results: a text without words (or null) has an empty set and is its own component; equal rows
link; rows that share a doc_id are taken each for itself, each text compared; rows with a null doc_id are compared
too, but a component without any other doc_id has a null component_id; very long texts are taken whole; of tied
ids the row with the least text hash stands for the component; an empty table gives an empty result;
columns beside the two are ignored by ``classes`` and kept by ``representatives``, whatever their names.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free, mix64, pieces, save

#: Words of a shingle; bands, and rows of a band, of the signature.
SHINGLE, BANDS, ROWS = 5, 24, 5
#: Nodes of a bucket that one task compares pair by pair; hubs of a larger bucket.
CHUNK, HUBS = 256, 4

_P = np.uint64(0x9E3779B97F4A7C15)
_LOW = np.uint64(0xFFFFFFFF)
_32 = np.uint64(32)


def word_hashes(text: str | None) -> np.ndarray:
    """64-bit hashes of the words of a text, A-Z lower-cased."""
    words = text.encode().lower().split() if text else []
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))


def shingles(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of a text's shingles; a shorter text is one shingle."""
    w = word_hashes(text)
    if not len(w):
        return w
    k = min(size, len(w))
    h = np.full(len(w) - k + 1, k, np.uint64)
    for i in range(k):
        h = mix64(h * _P + w[i : len(w) - k + 1 + i])
    return np.unique(h)


def node_of(shingle_set: np.ndarray) -> int:
    """A signed 64-bit number of a set."""
    total = mix64(np.array([mix64(shingle_set ^ _P).sum(dtype=np.uint64) + np.uint64(len(shingle_set))], np.uint64))
    return int(total.view(np.int64)[0])


def signatures(sets: list[np.ndarray], m: int = BANDS * ROWS) -> np.ndarray:
    """SuperMinHash signatures of non-empty sets: step in the upper, fraction in the lower 32 bits."""
    x = np.concatenate(sets)
    doc = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    kept = np.full(len(sets) * m, np.iinfo(np.uint64).max, np.uint64)
    perm, j = None, 0
    while len(x):
        u = mix64(x + np.uint64((j + 1) * int(_P) & 0xFFFFFFFFFFFFFFFF))
        k = j + (((u & _LOW) * np.uint64(m - j)) >> _32).astype(np.int64)
        if j == 0:
            at = k
        else:
            every = np.arange(len(x))
            at = perm[every, k].astype(np.int64)
            perm[every, k] = perm[:, j]
        np.minimum.at(kept, doc * m + at, np.uint64(j) << _32 | u >> _32)
        j += 1
        going = (kept.reshape(-1, m).max(1) >> _32) >= j
        stay = going[doc] if j < m else np.zeros(len(x), bool)
        if j == 1:
            x, doc, k = x[stay], doc[stay], k[stay]
            perm = np.tile(np.arange(m, dtype=np.uint8), (len(x), 1))
            perm[np.arange(len(x)), k] = 0
        elif not stay.all():
            x, doc, perm = x[stay], doc[stay], perm[stay]
    return kept.reshape(-1, m)


def band_keys(signature: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """One 64-bit key for each band of each signature."""
    rows = signature.reshape(len(signature), bands, -1)
    h = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64), rows.shape[:2])
    for i in range(rows.shape[2]):
        h = mix64(h * _P + rows[:, :, i])
    return h.view(np.int64)


def sketches(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, node, bands, text_hash) of every whole text; node and bands are null for an empty set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                sets = [shingles(t.as_py()) for t in part.column(1)]
                full = [i for i, s in enumerate(sets) if len(s)]
                keys = iter(band_keys(signatures([sets[i] for i in full])).tolist() if full else [])
                bands = [next(keys) if len(s) else None for s in sets]
                nodes = [node_of(s) if len(s) else None for s in sets]
                cols = [part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(nodes, pa.int64()), pa.array(bands, pa.list_(pa.int64()))]
                yield pa.record_batch([*cols, part.column(2)], names=["doc_id", "n_shingles", "node", "bands", "text_hash"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("text_hash"))
    return rows.mapInArrow(run, "doc_id long, n_shingles long, node long, bands array<long>, text_hash long")


def linked(a_and_b: np.ndarray, a: int | np.ndarray, b: int | np.ndarray, percent: int) -> np.ndarray:
    """Whether intersections reach ``percent`` of the unions."""
    return 100 * a_and_b >= percent * (a + b - a_and_b)


def links_of(sets: list[np.ndarray], component: list[int], one_side: int, percent: int) -> list[tuple[int, int]]:
    """Pairs of places whose link joins two components; the first ``one_side`` sets are compared with all.

    Union-find keeps the components: what is already joined is not compared again.
    """
    root: dict[int, int] = {}

    def find(c: int) -> int:
        while root.setdefault(c, c) != c:
            root[c] = c = root[root[c]]
        return c

    sizes = np.array([len(s) for s in sets])
    starts = np.cumsum(sizes) - sizes
    universe, flat = np.unique(np.concatenate(sets), return_inverse=True)
    mark = np.zeros(len(universe), np.int64)
    out = []
    for i in range(min(one_side, len(sets))):
        if len({find(c) for c in component}) == 1:
            break
        mark[:] = 0
        mark[flat[starts[i] : starts[i] + sizes[i]]] = 1
        shared = np.add.reduceat(mark[flat], starts)
        for j in np.flatnonzero(linked(shared, sizes[i], sizes, percent)).tolist():
            a, b = find(component[i]), find(component[j])
            if a != b:
                root[max(a, b)] = min(a, b)
                out.append((i, j))
    return out


def compare(rows: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) within the groups of ``rows`` (grp, node, component, side boolean, text).

    A group's rows stand together in one partition. Rows of the side are compared with all of the group.
    """

    def solve(nodes: list[int], component: list[int], side: list[bool], texts: list[str]) -> list[tuple[int, int]]:
        order = sorted(range(len(nodes)), key=lambda i: (not side[i], nodes[i]))
        good = [i for k, i in enumerate(order) if k == 0 or nodes[i] != nodes[order[k - 1]]]
        if len(good) < 2:
            return []
        sets = [shingles(texts[i]) for i in good]
        found = links_of(sets, [component[i] for i in good], sum(side[i] for i in good), percent)
        return [(nodes[good[i]], nodes[good[j]]) for i, j in found]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, held = None, ([], [], [], [])
        out: list[tuple[int, int]] = []
        for batch in batches:
            for g, *values in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if g != group:
                    out += solve(*held) if len(held[0]) > 1 else []
                    group, held = g, ([], [], [], [])
                for kept, v in zip(held, values, strict=True):
                    kept.append(v)
            if len(out) > 10_000:
                yield pa.record_batch([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])
                out = []
        out += solve(*held) if len(held[0]) > 1 else []
        yield pa.record_batch([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    placed = rows.select("grp", "node", "component", "side", "text").repartition(pieces(rows), "grp").sortWithinPartitions("grp")
    return placed.mapInArrow(run, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """(node, component): the least node that each linked node reaches. Labels are passed on and shortened until none changes."""
    edges = links.where("a <> b").distinct()
    edges = save(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))), "links")
    labels = edges.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("b")).select("node", F.least("node", "b").alias("component"))
    labels = step_before = save(labels, "labels")
    while True:
        near = edges.join(labels.select(F.col("node").alias("b"), "component"), "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("near"))
        once = labels.join(near, "node").select("node", "component", F.least("component", "near").alias("next"))
        ahead = labels.select(F.col("node").alias("next"), F.col("component").alias("ahead"))
        step = once.join(ahead, "next").select("node", F.col("component").alias("before"), F.least("next", "ahead").alias("component"))
        step, old = save(step, "labels"), step_before
        free(old)
        step_before, labels = step, step.select("node", "component")
        if step.where("component <> before").isEmpty():
            free(edges)
            return labels


def texts_of(docs: DataFrame, found: DataFrame, nodes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(node, text) for each of ``nodes`` (node): the text of one of its rows, found again by doc_id (null too) and the hash of the text.

    Rows that repeat that doc_id and text are counted first; only of those are repeats removed here.
    """
    same = found.where("node is not null").groupBy("node", "doc_id", "text_hash").agg(F.count("*").alias("n"))
    one = same.groupBy("node").agg(F.min(F.struct("doc_id", "text_hash", "n")).alias("x")).join(nodes, "node").select("node", "x.*")
    rows = docs.select(F.col(id_col).cast("long").alias("own_id"), F.col(text_col).alias("text"))
    hit = rows.join(one, rows["own_id"].eqNullSafe(one["doc_id"]) & (F.xxhash64(rows["text"]) == one["text_hash"])).select("node", "text", "n")
    hit = save(hit, "texts")
    single, repeated = (hit.where(c).select("node", "text") for c in ("n = 1", "n > 1"))
    out = single.unionByName(repeated.dropDuplicates(["node"]))
    out._saved_at = hit._saved_at
    return out


def classes(docs: DataFrame, *, percent: int = 85, id_col: str = "doc_id", text_col: str = "text", chunk: int = CHUNK) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept, component, text_hash) for every row of ``docs``.

    ``component`` numbers the components also where ids repeat; it is null for an empty set.
    """
    found = save(sketches(docs, id_col, text_col), "sketches")
    nodes = found.where("node is not null").groupBy("node").agg(F.min("doc_id").alias("first"))
    spread = found.where("node is not null").select(F.explode("bands").alias("bucket"), "node").distinct()
    spread = save(spread, "buckets")
    stats = spread.groupBy("bucket").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("node")).alias("x"), F.min("node").alias("least")).where("n > 1")
    once = stats.groupBy("n", "x", "least").agg(F.min("bucket").alias("bucket"))
    member = save(spread.join(once.select("bucket", "n"), "bucket"), "members")
    free(spread)
    texts = texts_of(docs, found, member.select("node").distinct(), id_col, text_col)

    parts = F.ceil(F.col("n") / F.lit(chunk)).cast("long")
    zero = F.lit(0).cast("long")
    own = member.select(F.xxhash64("bucket", F.pmod(F.xxhash64("node", "bucket"), parts)).alias("grp"), "node", F.lit(True).alias("side"))
    large = member.where(F.col("n") > chunk)
    some = F.when(F.pmod(F.xxhash64("node"), F.col("n")) < 8 * HUBS, F.col("node"))  # about 8 * HUBS of a bucket's nodes
    hubs = large.groupBy("bucket", "n").agg(F.slice(F.array_sort(F.collect_set(some)), 1, HUBS).alias("hubs"))
    dealt = hubs.select("bucket", F.explode(F.sequence(zero, parts - 1)).alias("i"), "hubs")
    shared = dealt.select(F.xxhash64("bucket", "i").alias("grp"), F.explode("hubs").alias("node"), F.lit(True).alias("side"))
    first = own.unionByName(shared).withColumn("component", F.col("node"))
    links = save(compare(first.join(texts, "node"), percent), "links-first")
    labels = components(links)

    if not large.isEmpty():
        links = links.unionByName(save(compare(blocks(large, labels, chunk).join(texts, "node"), percent), "links-rest"))
        labels = components(links)
    free(member, texts)
    least = labels.join(nodes, "node").groupBy("component").agg(F.min("first").alias("component_id"))
    of_node = labels.join(least, "component").select("node", "component", "component_id")
    own = F.when(F.col("component").isNull(), F.col("first")).otherwise(F.col("component_id"))
    every = nodes.join(of_node, "node", "left").select("node", own.alias("component_id"), F.coalesce("component", "node").alias("component"))
    return (
        found.select("doc_id", "n_shingles", "node", "text_hash")
        .join(every, "node", "left")
        .select("doc_id", "n_shingles", F.when(F.col("component").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), "component", "text_hash")
        .withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))
    )


def representatives(docs: DataFrame, *, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, that stand for their components: one row with the least doc_id of each.

    Of rows that share that doc_id and are in one component, that with the least hash of its text stays;
    of equal rows, one. Texts without words stay.
    """
    known = classes(docs, percent=percent, id_col=id_col, text_col=text_col).where("kept")
    group = F.coalesce("component", "text_hash")
    once = known.groupBy("doc_id", group.alias("g")).agg(F.min("text_hash").alias("_kept_hash"))
    rows = known.groupBy("doc_id", group.alias("g"), "text_hash").agg(F.count("*").alias("_kept_rows"))
    kept = once.alias("a").join(rows.alias("b"), F.col("a.doc_id").eqNullSafe(F.col("b.doc_id")) & (F.col("a.g") == F.col("b.g")) & (F.col("_kept_hash") == F.col("text_hash")))
    kept = kept.select(F.col("a.doc_id").alias("_kept_id"), "_kept_hash", "_kept_rows")
    names = [docs[c] for c in docs.columns]
    stay = docs.join(kept, docs[id_col].cast("long").eqNullSafe(F.col("_kept_id")) & (F.xxhash64(docs[text_col]) == F.col("_kept_hash"))).select(*names, "_kept_rows")
    stay = save(stay, "kept")
    single, repeated = (stay.where(c).drop("_kept_rows") for c in ("_kept_rows = 1", "_kept_rows > 1"))
    return single.unionByName(repeated.dropDuplicates([id_col, text_col]))


def blocks(large: DataFrame, labels: DataFrame, chunk: int) -> DataFrame:
    """Groups for large buckets that hold several components: chunks of the members outside the largest, each with every chunk of all."""
    now = save(large.join(labels, "node", "left").select("bucket", "n", "node", F.coalesce("component", "node").alias("component")), "large")
    sizes = now.groupBy("bucket", "component").agg(F.count("*").alias("k"))
    top = sizes.groupBy("bucket").agg(F.max(F.struct("k", "component")).alias("top"), F.sum("k").alias("n"))
    open_ = top.where(F.col("top.k") < F.col("n")).select("bucket", F.col("top.component").alias("main"), (F.col("n") - F.col("top.k")).alias("outside"))
    rows = now.join(open_, "bucket").withColumn("outer", F.col("component") != F.col("main"))
    a = F.ceil(F.col("outside") / F.lit(chunk)).cast("long")
    b = F.ceil(F.col("n") / F.lit(chunk)).cast("long")
    i, j = F.pmod(F.xxhash64("node", "bucket"), a), F.pmod(F.xxhash64("bucket", "node"), b)
    zero = F.lit(0).cast("long")
    left = rows.where("outer").select("bucket", "node", "component", F.lit(True).alias("side"), i.alias("i"), F.explode(F.sequence(zero, b - 1)).alias("j"))
    right = rows.select("bucket", "node", "component", F.lit(False).alias("side"), j.alias("j"), F.explode(F.sequence(zero, a - 1)).alias("i"))
    return left.unionByName(right).select(F.xxhash64("bucket", "i", "j").alias("grp"), "node", "component", "side")
