"""Clustering inside each partition, on the partition's own view of the modules.

A partition's arcs lie in a bucket of their own and never move again. What moves in a round are the labels of the
vertices that a partition sees, each with what the partition believes of the vertex's module. A task gets both,
visits the vertices that it owns and moves them at once, in its view; of hubs, of which it has a share of the
arcs, it only tells. Its memory follows the partition's arcs, which placement evens out and MAX_ARCS bounds.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.state import free, save_bucketed
from .graph import FlowGraph
from .kernel import Moves
from .partition import Parted, owner

#: Arcs that a partition may hold; arcs that a run gives to each, and under which another is not worth its round trips.
MAX_ARCS, ARCS, LEAST_ARCS = 5_000_000, 2_000_000, 100_000
#: What a task tells of a vertex. LOW: the module of an own vertex; HUB_COST: the best module for a hub, by the partition's arcs
#: alone, and its cost; HUB_WEIGHT: the weight of a hub's arcs to a module, with the hub's and the module's own sums, and once with
#: weight 0 to the module that it is in.
LOW, HUB_COST, HUB_WEIGHT = 0, 1, 2
TOLD = "part int, kind int, v long, old long, module long, w long, delta double, strength long, flow long, m_flow long, m_exit long, m_members long"
SHARES = "part int, module long, flow long, exit long, members long"


def parts_for(g: FlowGraph, arcs: int, p: int | None = None) -> int:
    """Partitions for a graph: one for each core as long as that gives each enough arcs, or ``p``; but as many as keep them under ARCS."""
    cores = g.arcs.sparkSession.sparkContext.defaultParallelism
    return max(1, p or min(cores, arcs // LEAST_ARCS), -(-arcs // ARCS))


@dataclass
class Layout:
    """``arcs`` (slot, part, src, dst, w) and ``seen`` (slot, part, v, strength, flow, own, hub), which has every end of a
    partition's arcs and every vertex that it owns. ``slot`` is a number whose bucket no other partition shares."""

    arcs: DataFrame
    seen: DataFrame
    parted: Parted
    buckets: int

    def free(self) -> None:
        free(self.arcs, self.seen)


def slots(spark: SparkSession, p: int, buckets: int) -> list[int]:
    """For each partition a number that Spark's hash sends to a bucket of its own."""
    rows = spark.range(64 * buckets).select(F.col("id").cast("int").alias("i"))
    found = rows.groupBy(F.pmod(F.hash("i"), F.lit(buckets)).alias("bucket")).agg(F.min("i").alias("i")).where(F.col("bucket") < p).collect()
    given = {r["bucket"]: r["i"] for r in found}
    spare = 64 * buckets
    return [given.get(b, spare + b) for b in range(p)]


def layout(g: FlowGraph, parted: Parted) -> Layout:
    """Settle a placement for the rounds to come."""
    spark = g.arcs.sparkSession
    buckets = max(parted.p, int(spark.conf.get("spark.sql.shuffle.partitions")))
    numbers = F.array(*[F.lit(s) for s in slots(spark, parted.p, buckets)])

    def slot(part: Column) -> Column:
        return F.get(numbers, part).alias("slot")

    arcs = save_bucketed(parted.arcs.select(slot(F.col("part")), "part", "src", "dst", "w", "src_hub", "dst_hub"), "parted", "slot", buckets)
    ends = arcs.select("part", F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("src_hub").alias("hub")), F.struct(F.col("dst").alias("v"), F.col("dst_hub").alias("hub")))).alias("x")).select("part", "x.v", "x.hub").distinct()
    mine = g.vertices.select(parted.owner("v").alias("part"), "v").join(parted.hubs.select("v", F.lit(True).alias("hub")), "v", "left").select("part", "v", F.coalesce("hub", F.lit(False)).alias("hub"))
    seen = ends.unionByName(mine).distinct().join(g.vertices.select("v", "strength", "flow"), "v")
    seen = seen.select(slot(F.col("part")), "part", "v", "strength", "flow", (parted.owner("v") == F.col("part")).alias("own"), "hub")
    return Layout(arcs.select("slot", "part", "src", "dst", "w"), save_bucketed(seen, "seen", "v", buckets), parted, buckets)


def shares(lay: Layout, assign: DataFrame) -> DataFrame:
    """Rows of SHARES: each partition's share of every module. Flow and members come from the vertices that it owns, exit weight from its arcs."""
    labels = lay.seen.join(assign, "v").select("slot", "part", "v", "module", "flow", "own")

    def run(arcs: pa.Table, labels: pa.Table) -> pa.Table:
        v, module = (labels.column(c).to_numpy() for c in ("v", "module"))
        part = (labels if len(v) else arcs).column("part")[0].as_py()
        order = np.argsort(v)
        names, of = np.unique(module, return_inverse=True)
        src, dst = (of[order[np.searchsorted(v, arcs.column(c).to_numpy(), sorter=order)]] for c in ("src", "dst"))
        exits, flows, members = (np.zeros(len(names), np.int64) for _ in range(3))
        np.add.at(exits, src, np.where(src != dst, arcs.column("w").to_numpy(), 0))
        own = labels.column("own").to_numpy(zero_copy_only=False)
        np.add.at(flows, of[own], labels.column("flow").to_numpy()[own])
        np.add.at(members, of[own], 1)
        some = (exits > 0) | (members > 0)
        cols = [np.full(some.sum(), part, np.int32), names[some], flows[some], exits[some], members[some]]
        return pa.table([pa.array(c) for c in cols], names=[x.split()[0] for x in SHARES.split(", ")])

    return lay.arcs.groupBy("slot").cogroup(labels.groupBy("slot")).applyInArrow(run, SHARES)


def cluster(lay: Layout, assign: DataFrame, views: DataFrame, total_exit: int, total: int, *, guard: str, sweeps: int, seed: int, sweep: int, hub_eval: str, sums: DataFrame | None = None) -> DataFrame:
    """Rows of TOLD: the modules of each partition's own vertices after its sweeps, and what it tells of hubs.

    ``views``: (module, flow, exit, members), or with a column ``part`` what each partition believes. A module of which a
    partition knows nothing is no candidate. ``sums``: the modules' own sums, where hubs are judged by other ones than the views.
    """
    by = [c for c in ("part", "module") if c in views.columns]
    named = lambda df, keys, x: df.select(*keys, *[F.col(c).alias(f"{x}_{c}") for c in ("flow", "exit", "members")])
    labels = lay.seen.join(assign, "v").join(named(views, by, "m"), by, "left")
    if sums is not None:
        labels = labels.join(named(sums, ["module"], "x"), "module", "left")
    told = "m" if sums is None else "x"
    labels = labels.select("slot", "part", "v", "module", "strength", "flow", "own", "hub", "m_flow", "m_exit", "m_members", *([] if sums is None else ["x_flow", "x_exit", "x_members"]))

    def run(arcs: pa.Table, labels: pa.Table) -> pa.Table:
        fields = [x.split() for x in TOLD.split(", ")]
        if arcs.num_rows > MAX_ARCS:
            raise ValueError(f"a partition has {arcs.num_rows} arcs; {MAX_ARCS} may be in one: raise p")
        if not labels.num_rows:
            return pa.table({n: pa.array([], {"int": pa.int32(), "long": pa.int64(), "double": pa.float64()}[t]) for n, t in fields})
        labels = labels.sort_by("v")
        v, module, strength, flow = (labels.column(c).to_numpy() for c in ("v", "module", "strength", "flow"))
        own, hub = (labels.column(c).to_numpy(zero_copy_only=False) for c in ("own", "hub"))
        part = labels.column("part")[0].as_py()
        each, first = np.unique(module, return_index=True)
        known = labels.take(pa.array(first))
        facts = zip(each.tolist(), *[known.column(c).to_pylist() for c in ("m_flow", "m_exit", "m_members")], strict=True)
        src, dst = (np.searchsorted(v, arcs.column(c).to_numpy()) for c in ("src", "dst"))
        held = Moves(v, src, dst, arcs.column("w").to_numpy(), strength, flow, module, own, {m: [f, e, n] for m, f, e, n in facts if n is not None}, total_exit, total)
        now = held.sums

        def bound(old: int, new: int) -> bool:
            if guard == "boundary_min":  # into a module with members elsewhere only towards the smaller label
                return now[new][2] == now[new][3] or new < old
            return not (now[old][2] == 1 and now[new][2] == 1) or new < old

        allowed = None if guard in ("none", "tie_min") else bound
        low = np.flatnonzero(own & ~hub)
        rng = np.random.default_rng([seed, sweep, part])
        held.settle(low[rng.permutation(len(low))].tolist(), allowed, most=sweeps)
        at = np.array(held.at, np.int64)
        rows = [(LOW, v[low], module[low], at[low])]
        hubs = np.flatnonzero(hub)
        if len(hubs) and hub_eval == "local_min":
            found = [(i, *held.best(i, held.weights(i), allowed)) for i in hubs.tolist()]
            found = [x for x in found if x[1] != held.at[x[0]]]
            if found:
                i, to, cost = zip(*found, strict=True)
                rows.append((HUB_COST, v[list(i)], module[list(i)], np.array(to, np.int64), np.zeros(len(i), np.int64), np.array(cost, float)))
        elif len(hubs):
            some = np.flatnonzero(hub[src])
            i, m = np.concatenate([src[some], hubs]), np.concatenate([held.place[dst[some]], held.place[hubs]])
            w = np.concatenate([arcs.column("w").to_numpy()[some], np.zeros(len(hubs), np.int64)])
            order = np.lexsort((m, i))
            i, m = i[order], m[order]
            cuts = np.flatnonzero(np.concatenate([[True], (i[1:] != i[:-1]) | (m[1:] != m[:-1])]))
            w, i, m = np.add.reduceat(w[order], cuts), i[cuts], m[cuts]
            of = [known.column(f"{told}_{c}").fill_null(0).to_numpy()[m] for c in ("flow", "exit", "members")]
            rows.append((HUB_WEIGHT, v[i], module[i], each[m], w, np.zeros(len(i)), strength[i], flow[i], *of))
        filled = [(np.full(len(r[1]), part, np.int32), np.full(len(r[1]), r[0], np.int32), *r[1:], *[np.zeros(len(r[1]), float if t == "double" else np.int64) for _, t in fields[len(r) + 1 :]]) for r in rows]
        return pa.table([pa.array(np.concatenate(c)) for c in zip(*filled, strict=True)], names=[n for n, _ in fields])

    return lay.arcs.groupBy("slot").cogroup(labels.groupBy("slot")).applyInArrow(run, TOLD)
