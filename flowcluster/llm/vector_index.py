"""Approximate nearest neighbours with an inverted multi-index.

The two halves of a vector are quantised apart, each with its own codebook; a cell is a pair of
centroids. A query visits cells in the order of the summed inner products of its halves with the
centroids, taken from a heap over the two sorted codebooks, until the visited cells hold a budget of
vectors; the last sum is the query's threshold, so a cell is visited if its sum reaches it. Vectors of
visited cells are ranked by their inner product in double precision.

Codebooks and budget come from a bounded sample: the budget is the share of the vectors that must be
visited for a stated recall among the sample itself, which is the harder case, as a query's nearest
vectors are nearer in a larger table. Every vector is indexed.

Equal vectors are one entry with their least ids, as many as a result can hold. Entries are dealt into
blocks by their first centroid, queries into blocks by number; a task compares blocks, and keeps a
bounded list for each query.

Defined results: rows whose vector is null, zero, of another length than most, or holds null or
non-finite components, take no part, neither do null ids; ties go to the smaller vec_id; queries with
fewer candidates return them all; rows that repeat a vec_id are candidates each for itself, and one query where their vectors are
equal; an empty table gives an empty result; other columns
are ignored, whatever their names.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import pieces, save

#: Distinct vectors that codebooks and budget are fitted on at most, about; centroids of a half.
SAMPLE, CENTROIDS = 20_000, 32
#: Recall that the budget aims at on the sample; queries of the sample that it is measured with.
AIM, TRIALS = 0.96, 400
#: Rows of an entry block, queries of a query block.
ENTRIES, QUERIES = 4_096, 1_024


@dataclass
class Index:
    """Codebooks of the halves, and the share of the vectors that a query visits."""

    first: np.ndarray
    second: np.ndarray
    share: float

    def cells(self, x: np.ndarray) -> np.ndarray:
        """The number of each vector's cell."""
        h = x.shape[1] // 2
        a, b = (((-2 * v @ c.T) + (c * c).sum(1)).argmin(1) for v, c in ((x[:, :h], self.first), (x[:, h:], self.second)))
        return a * len(self.second) + b

    def sums(self, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        h = q.shape[1] // 2
        return q[:, :h] @ self.first.T, q[:, h:] @ self.second.T


def visit(a: np.ndarray, b: np.ndarray, counts: np.ndarray, budget: float) -> float:
    """The least sum of visited cells, for a query's products with both codebooks and the cells' counts."""
    by_a, by_b = np.argsort(-a), np.argsort(-b)
    sa, sb, n = a[by_a].tolist(), b[by_b].tolist(), counts[np.ix_(by_a, by_b)].tolist()
    heap, seen, least = [(-(sa[0] + sb[0]), 0, 0)], 0, -np.inf
    while heap:
        least, i, j = heapq.heappop(heap)
        seen += n[i][j]
        if seen >= budget:
            return -least
        if j + 1 < len(sb):
            heapq.heappush(heap, (-(sa[i] + sb[j + 1]), i, j + 1))
        if j == 0 and i + 1 < len(sa):
            heapq.heappush(heap, (-(sa[i + 1] + sb[0]), i + 1, 0))
    return -np.inf


def _codebook(x: np.ndarray, k: int, rng: np.random.Generator, rounds: int = 12) -> np.ndarray:
    c = x[rng.choice(len(x), min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        at = ((-2 * x @ c.T) + (c * c).sum(1)).argmin(1)
        for i in range(len(c)):
            mine = x[at == i]
            if len(mine):
                c[i] = mine.mean(0)
    return c


def fit(x: np.ndarray, top: int, aim: float = AIM, centroids: int = CENTROIDS, seed: int = 11) -> Index:
    """Codebooks and budget from sample vectors (rows of x)."""
    rng = np.random.default_rng(seed)
    h = x.shape[1] // 2
    index = Index(_codebook(x[:, :h], centroids, rng), _codebook(x[:, h:], centroids, rng), 1.0)
    cells = index.cells(x)
    counts = np.bincount(cells, minlength=len(index.first) * len(index.second))
    q = rng.choice(len(x), min(TRIALS, len(x)), replace=False)
    a, b = index.sums(x[q])
    near = x[q] @ x.T
    near[np.arange(len(q)), q] = -np.inf
    best = np.argsort(-near, 1)[:, : min(top, len(x) - 1)]
    needed = []
    for i in range(len(q)):
        order = np.argsort(-(a[i][:, None] + b[i][None, :]).ravel())
        upto = np.empty(len(order))
        upto[order] = np.cumsum(counts[order])
        needed.append(upto[cells[best[i]]] / len(x))
    if best.size:
        index.share = float(min(1.0, np.quantile(np.concatenate(needed), aim) + 1 / len(x)))
    return index


def _vectors(column: pa.Array) -> np.ndarray:
    return np.asarray(column.flatten(), np.float64).reshape(len(column), -1)


def _best(score: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k largest scores of each row, ties to the smaller id; rows are not sorted."""
    if score.shape[1] > k:
        cut = -np.partition(-score, k - 1, 1)[:, k - 1 : k]
        # among scores equal to the cut, the smaller ids stay
        order = np.lexsort((np.broadcast_to(ids, score.shape), -np.where(score >= cut, score, -np.inf)), 1)[:, :k]
        return np.take_along_axis(score, order, 1), np.take_along_axis(np.broadcast_to(ids, score.shape), order, 1)
    return score, np.broadcast_to(ids, score.shape)


def search(table: DataFrame, is_query: Column, *, top: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", aim: float = AIM) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``top`` nearest entries of every row where ``is_query`` (over vec_id) holds."""
    v = F.col(vector_col)
    sound = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = table.select(F.col(id_col).cast("long").alias("vec_id"), v.cast("array<double>").alias("v")).where(F.col("vec_id").isNotNull() & F.coalesce(sound, F.lit(False)))
    sizes = rows.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").limit(1).collect()
    empty = "query_id long, rank int, vec_id long, score double"
    if not sizes:
        return table.sparkSession.createDataFrame([], empty)
    d = sizes[0]["d"]
    keep = top + 1  # a query may be among its own nearest
    # the least ids of each distinct vector; the row limit is applied before the shuffle too
    of_vector = F.row_number().over(W.partitionBy("v").orderBy("vec_id"))
    rows = rows.where(F.size("v") == d)
    least = rows.withColumn("k", of_vector).where(F.col("k") <= keep)
    entries = save(least.groupBy("v").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")).select(F.element_at("ids", 1).alias("entry"), "v", "ids"), "entries")
    n = entries.count()
    drawn = entries.where(F.pmod(F.xxhash64("entry"), F.lit(1 << 20)) < (1 << 20) * min(1.0, SAMPLE / n)).select("entry", "v").toPandas().sort_values("entry")
    if len(drawn) < 2:
        drawn = entries.select("entry", "v").limit(2).toPandas()
    index = fit(np.stack(drawn["v"].to_list()), top, aim)
    known = table.sparkSession.sparkContext.broadcast(index)
    width = len(index.second)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cells = known.value.cells(_vectors(batch.column(1))) if batch.num_rows else np.zeros(0, np.int64)
            yield pa.record_batch([*batch.columns, pa.array(cells.astype(np.int32))], names=["entry", "v", "cell"])

    placed = save(entries.select("entry", "v").mapInArrow(place, "entry long, v array<double>, cell int"), "cells")
    counts = np.zeros(len(index.first) * width, np.int64)
    for r in placed.groupBy("cell").agg(F.count("*").alias("n")).collect():  # at most one row for each cell
        counts[r["cell"]] = r["n"]
    tallied = table.sparkSession.sparkContext.broadcast((counts.reshape(-1, width), index.share * n))

    queries = rows.where(is_query)
    distinct = save(queries.select("v").distinct().join(entries.select("entry", "v"), "v").select("entry", "v"), "asked")
    query_blocks = max(1, -(-distinct.count() // QUERIES))  # each entry block is sent to each query block that visits it

    def pack_queries(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, QUERIES):
                part = batch.slice(at, QUERIES)
                x, ids = _vectors(part.column(1)), part.column(0).to_numpy()
                a, b = known.value.sums(x)
                least = np.array([visit(a[i], b[i], *tallied.value) for i in range(len(x))])
                reach = (a + b.max(1)[:, None] >= least[:, None]).any(0)  # first centroids with a visited cell
                cols = [pa.array([int(ids[0])], pa.int64()), pa.array([ids.tobytes()], pa.binary()), pa.array([x.tobytes()], pa.binary()), pa.array([least.tobytes()], pa.binary()), pa.array([np.flatnonzero(reach).tolist()], pa.list_(pa.int32()))]
                yield pa.record_batch(cols, names=["block", "q_ids", "q", "least", "firsts"])

    asked = distinct.repartition(query_blocks, "entry")
    asked = save(asked.mapInArrow(pack_queries, "block long, q_ids binary, q binary, least binary, firsts array<int>"), "queries")

    slices = np.maximum(1, -(-counts.reshape(-1, width).sum(1) // ENTRIES))
    of_first = F.element_at(F.array(*[F.lit(int(s)) for s in slices]), F.col("a") + 1)
    dealt = placed.withColumn("a", F.floor(F.col("cell") / width).cast("int")).withColumn("slice", F.pmod(F.xxhash64("entry"), of_first).cast("int"))

    def pack_entries(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["a", "slice", "e_ids", "e_cells", "e"]

        def packed(held: list[pa.RecordBatch]) -> pa.RecordBatch:
            t = pa.Table.from_batches(held).combine_chunks()
            raw = [t.column(c).to_numpy().tobytes() for c in ("entry", "cell")] + [_vectors(t.column("v").combine_chunks()).tobytes()]
            return pa.record_batch([pa.array([t.column(c)[0].as_py()], pa.int32()) for c in ("a", "slice")] + [pa.array([x], pa.binary()) for x in raw], names=names)

        held: list[pa.RecordBatch] = []
        for batch in batches:
            keys = list(zip(batch.column(3).to_pylist(), batch.column(4).to_pylist(), strict=True))
            at = 0
            for i in range(1, len(keys) + 1):
                if i == len(keys) or keys[i] != keys[at]:
                    if held and (held[0].column(3)[0].as_py(), held[0].column(4)[0].as_py()) != keys[at]:
                        yield packed(held)
                        held = []
                    held.append(batch.slice(at, i - at))
                    at = i
        if held:
            yield packed(held)

    blocks = dealt.select("entry", "v", "cell", "a", "slice").repartition(pieces(rows), "a", "slice").sortWithinPartitions("a", "slice", "cell")
    blocks = blocks.mapInArrow(pack_entries, "a int, slice int, e_ids binary, e_cells binary, e binary")
    routes = asked.select("block", F.explode("firsts").alias("a")).withColumn("slice", F.explode(F.sequence(F.lit(0), of_first - 1)))
    pairs = blocks.join(routes, ["a", "slice"]).join(asked.drop("firsts"), "block")
    pairs = pairs.repartition(pieces(rows), "block", F.pmod(F.xxhash64("a", "slice"), F.lit(8))).sortWithinPartitions("block")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, best = None, None
        q_ids = np.zeros(0, np.int64)

        def result() -> pa.RecordBatch:
            score, ids = best
            at, k = np.nonzero(score > -np.inf)
            return pa.record_batch([pa.array(q_ids[at]), pa.array(ids[at, k]), pa.array(score[at, k])], names=["query", "entry", "score"])

        for batch in batches:
            for r in batch.to_pylist():
                if r["block"] != block:
                    if best:
                        yield result()
                    block, best = r["block"], None
                    q_ids, least = np.frombuffer(r["q_ids"], np.int64), np.frombuffer(r["least"])
                    q = np.frombuffer(r["q"]).reshape(len(q_ids), -1)
                    a, b = known.value.sums(q)
                ids, cells = np.frombuffer(r["e_ids"], np.int64), np.frombuffer(r["e_cells"], np.int32)
                e = np.frombuffer(r["e"]).reshape(len(ids), -1)
                score = np.full((len(q), len(ids)), -np.inf)
                for cell in np.unique(cells):
                    mine = np.flatnonzero(cells == cell)
                    going = np.flatnonzero(a[:, cell // width] + b[:, cell % width] >= least)
                    if len(going):
                        score[np.ix_(going, mine)] = q[going] @ e[mine].T
                found = _best(score, ids, keep)
                if best:
                    score, ids = np.hstack([best[0], found[0]]), np.hstack([best[1], found[1]])
                    order = np.lexsort((ids, -score), 1)[:, :keep]
                    found = np.take_along_axis(score, order, 1), np.take_along_axis(ids, order, 1)
                best = found
        if best:
            yield result()

    found = pairs.select("block", "q_ids", "q", "least", "e_ids", "e_cells", "e").mapInArrow(compare, "query long, entry long, score double")
    nearest = W.partitionBy("query").orderBy(F.desc("score"), "entry")
    found = found.withColumn("k", F.row_number().over(nearest)).where(F.col("k") <= keep).drop("k")
    spread = found.join(entries.select("entry", "ids"), "entry").select("query", "score", F.explode("ids").alias("vec_id"))
    lists = spread.withColumn("k", F.row_number().over(W.partitionBy("query").orderBy(F.desc("score"), "vec_id"))).where(F.col("k") <= keep)
    lists = lists.groupBy("query").agg(F.array_sort(F.collect_list(F.struct("k", "vec_id", "score"))).alias("near"))
    named = queries.join(entries.select("entry", "v"), "v").select(F.col("vec_id").alias("query_id"), F.col("entry").alias("query")).distinct()
    out = named.join(lists, "query").select("query_id", F.slice(F.filter("near", lambda x: x["vec_id"] != F.col("query_id")), 1, top).alias("near"))
    return out.select("query_id", F.posexplode("near").alias("at", "x")).select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("x.vec_id").alias("vec_id"), F.col("x.score").alias("score"))
