"""The sequential run: one vertex after the other moves at once. The accuracy baseline, for graphs that fit one task's memory."""

from __future__ import annotations

import time
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.graph import FlowGraph, one_module_length
from ..operators.kernel import Moves, sorted_arcs
from ..sources.state import save
from .result import ClusterResult, Level, run_levels

#: Vertices that are handled at a time.
STEP = 1 << 16
LOG = pa.schema([("kind", pa.int32()), ("v", pa.int64()), ("module", pa.int64()), ("length", pa.float64()), ("moves", pa.int64())])


def settled(starts: list[int], near: array, w: array, v: np.ndarray, strength: np.ndarray, flow: np.ndarray, module: np.ndarray, total: int, key: np.ndarray, max_sweeps: int, entropy: float) -> tuple[list[int], list[tuple[int, float, int, int]]]:
    """Sweep until no vertex moves; the modules of the vertices (v, ascending), and for each sweep its number, length, moves and modules."""
    modules, of = np.unique(module, return_inverse=True)
    exits, flows = np.zeros(len(modules), np.int64), np.zeros(len(modules), np.int64)
    ends, weights = np.frombuffer(near, np.int32), np.frombuffer(w, np.int64)
    for a in range(0, len(v), STEP):  # a part of the vertices at a time, for memory
        first, last = starts[a], starts[min(a + STEP, len(v))]
        own = np.repeat(of[a : a + STEP], np.diff(starts[a : a + STEP + 1]))
        np.add.at(exits, own, np.where(own != of[ends[first:last]], weights[first:last], 0))
    np.add.at(flows, of, flow)
    members = np.bincount(of, minlength=len(modules))
    rows = zip(*(x.tolist() for x in (modules, flows, exits, members)), strict=True)
    held = Moves(v, ends, ends, weights, strength, flow, module, np.arange(len(v)), {m: [f, e, n] for m, f, e, n in rows}, int(exits.sum()), total, (starts, near, w))
    log: list[tuple[int, float, int, int]] = []
    held.settle(np.lexsort((v, key)).tolist(), most=max_sweeps, after=lambda k, moved: log.append((k, held.length(entropy), moved, sum(z[2] > 0 for z in held.sums.values()))))
    return held.at, log


def sweeps(src: np.ndarray, dst: np.ndarray, w: np.ndarray, v: np.ndarray, strength: np.ndarray, flow: np.ndarray, module: np.ndarray, total: int, key: np.ndarray, max_sweeps: int, entropy: float) -> tuple[dict[int, int], list[tuple[int, float, int, int]]]:
    """``settled`` on vertices and arcs in any order."""
    rank = np.argsort(v)
    v, strength, flow, module, key = (x[rank] for x in (v, strength, flow, module, key))
    found, log = settled(*sorted_arcs(len(v), np.searchsorted(v, src), np.searchsorted(v, dst), w), v, strength, flow, module, total, key, max_sweeps, entropy)
    return dict(zip(v.tolist(), found, strict=True)), log


def level(g: FlowGraph, assign: DataFrame, *, seed: int, max_sweeps: int, order: str) -> tuple[DataFrame, list[tuple[int, float, int, int]]]:
    """One level in one task: modules named by their least member, and the sweeps. Vertices come before arcs, arcs by their sources, so that the
    task reads them as a stream and keeps 12 bytes of an arc."""
    key = F.col("v") if order == "id" else F.xxhash64("v", F.lit(seed), F.lit(g.level))
    facts = g.vertices.join(assign, "v").select(F.lit(0).alias("kind"), "v", F.col("module").alias("x"), F.col("strength").alias("y"), F.col("flow").alias("z"), key.alias("key"))
    arcs = g.arcs.select(F.lit(1).alias("kind"), F.col("src").alias("v"), F.col("dst").alias("x"), F.col("w").alias("y"), F.lit(0).cast("long").alias("z"), F.lit(0).cast("long").alias("key"))
    total, entropy = g.total, g.node_entropy

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vertices: list[pa.RecordBatch] = []
        near, w = array("i"), array("q")
        facts: list[np.ndarray] | None = None
        degree = np.zeros(0, np.int64)

        def column(rows: list[pa.RecordBatch], c: str) -> np.ndarray:
            return np.concatenate([np.zeros(0, np.int64), *[b.column(c).to_numpy() for b in rows]])

        for b in batches:
            n = int(np.searchsorted(b.column("kind").to_numpy(), 1))
            if n:
                vertices.append(b.slice(0, n))
            if n < b.num_rows:
                if facts is None:
                    facts, vertices = [column(vertices, c) for c in ("v", "x", "y", "z", "key")], []
                    degree = np.zeros(len(facts[0]), np.int64)
                src, dst, weight = (b.column(c).to_numpy()[n:] for c in ("v", "x", "y"))
                at, count = np.unique(np.searchsorted(facts[0], src), return_counts=True)
                degree[at] += count
                near.frombytes(np.searchsorted(facts[0], dst).astype(np.int32).tobytes())
                w.frombytes(weight.astype(np.int64).tobytes())
        if facts is None:
            facts = [column(vertices, c) for c in ("v", "x", "y", "z", "key")]
            degree = np.zeros(len(facts[0]), np.int64)
        v, module, strength, flow, keys = facts
        if not len(v):
            return
        starts = np.concatenate([[0], np.cumsum(degree)]).tolist()
        found, log = settled(starts, near, w, v, strength, flow, module, total, keys, max_sweeps, entropy)
        names, first, of = np.unique(np.array(found, np.int64), return_index=True, return_inverse=True)
        module = v[first][of]  # v ascends: the first of a module is its least
        for a in range(0, len(v), STEP):
            n = len(v[a : a + STEP])
            yield pa.record_batch([pa.array(x) for x in (np.zeros(n, np.int32), v[a : a + STEP], module[a : a + STEP], np.zeros(n), np.zeros(n, np.int64))], schema=LOG)
        yield pa.RecordBatch.from_pylist([dict(zip(LOG.names, (1, k, c, length, n), strict=True)) for k, length, n, c in log], schema=LOG)

    rows = facts.unionByName(arcs).coalesce(1).sortWithinPartitions("kind", "v")
    rows = save(rows.mapInArrow(run, "kind int, v long, module long, length double, moves long"), "sequential")
    log = [(r["v"], r["length"], r["moves"], r["module"]) for r in rows.where("kind = 1").orderBy("v").collect()]
    return rows.where("kind = 0").select("v", "module"), log


def clustered(g: FlowGraph, given: DataFrame, trace: list[tuple], *, seed: int, max_sweeps: int, order: str, stage: str = "sequential") -> Level:
    """One level, with its sweeps added to the trace."""
    began = time.time()
    assign, log = level(g, given, seed=seed, max_sweeps=max_sweeps, order=order)
    spent = (time.time() - began) / max(1, len(log))
    trace += [(g.level, i, stage, x, n, m, spent) for i, x, n, m in log]
    return Level(assign, log[-1][1] if log else one_module_length(g))


def run_sequential(g: FlowGraph, *, theta: float = 1e-10, max_levels: int = 20, max_sweeps: int = 50, seed: int = 0, order: str = "hash", start: DataFrame | None = None, folder: str | None = None) -> ClusterResult:
    """Cluster ``g`` by asynchronous sweeps and contraction."""
    return run_levels(g, lambda k, at, given, trace: clustered(at, given, trace, seed=seed, max_sweeps=max_sweeps, order=order), theta=theta, max_levels=max_levels, start=start, folder=folder)
