"""The distributed run: partition-local sweeps, hub consensus, exchange of boundary labels and module records.

Stage 1 works on the input graph with delegates for hubs; each later stage on a contracted graph, placed by owner alone
on as many partitions as its arcs are worth. A round is one synchronous step of all partitions.

By default a round's moves count only if the exact length falls. If it does not, half of the movers (by a hash of their
ids) are tried, then a quarter, and so on. The label rule at borders binds every other round: bound for good, it
would keep vertices from modules with a larger label for ever. The preset ``paper`` takes every round's moves, with the
rule always bound; the best assignment seen is then the result, and repeated labels end the stage as an oscillation.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import local, swap
from ..operators.graph import FlowGraph, expanded
from ..operators.kernel import h, logs
from ..operators.local import HUB_COST, HUB_WEIGHT, LEAST_ARCS, LOW, Layout
from ..operators.partition import delegate, one_d, routes
from ..sources.state import free, save
from .result import ClusterResult, Level, run_levels

#: ``paper``: hubs from degree p, hub decisions by the least local cost, records of boundary modules, the label rule at borders,
#: one local sweep, every round's moves. ``exact_hubs``: the same with hub costs from all partitions' shares.
PRESETS = {
    "paper": {"d_high": "p", "hub_eval": "local_min", "swap_mode": "module", "dedupe": True, "guard": "boundary_min", "local_sweeps": 1, "accept": "all", "shrink": False},
    "exact_hubs": {"d_high": "p", "hub_eval": "global_sum", "swap_mode": "module", "dedupe": True, "guard": "boundary_min", "local_sweeps": 1, "accept": "all", "shrink": False},
}
COMPONENTS = "level int, sweep int, component string, seconds double"
#: The smallest share of movers that is tried is one of so many.
SHARES_OF_MOVERS = 64


def hub_moves(told: DataFrame, total_exit: int, total: int, guard: str, parts: int) -> DataFrame:
    """(v, module): the best moves of hubs by the sum of all partitions' shares of their arcs. What was told of a hub meets in one of ``parts`` tasks."""
    rows = told.where(F.col("kind") == HUB_WEIGHT).select("v", "old", "module", "w", "strength", "flow", "m_flow", "m_exit", "m_members").repartition(parts, "v")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not sum(b.num_rows for b in held):
            return
        columns = [np.concatenate([b.column(k).to_numpy() for b in held]) for k in range(9)]
        order = np.lexsort((columns[2], columns[0]))
        v, old, module, w, s, f, flow, exits, members = (c[order] for c in columns)
        cuts = np.flatnonzero(np.concatenate([[True], (v[1:] != v[:-1]) | (module[1:] != module[:-1])]))
        w = np.add.reduceat(w, cuts)
        v, old, module, s, f, flow, exits, members = (c[cuts] for c in (v, old, module, s, f, flow, exits, members))
        own = np.flatnonzero(module == old)  # one row for each hub
        a = own[np.searchsorted(v[own], v)]
        left, right = exits[a] - s + 2 * w[a], exits + s - 2 * w
        d = h(float(total_exit)) * -1.0 + logs(total_exit + left - exits[a] + right - exits)
        d = d - 2 * (logs(left) - logs(exits[a]) + logs(right) - logs(exits))
        d = d + logs(left + flow[a] - f) - logs(exits[a] + flow[a]) + logs(right + flow + f) - logs(exits + flow)
        d = np.round(d / total, 12)
        smaller = module < old
        passes = smaller if guard == "boundary_min" else smaller | ~((members[a] == 1) & (members == 1)) if guard == "singleton_min" else np.ones(len(v), bool)
        good = np.flatnonzero((d < -1e-12) & passes & (module != old) & (members > 0) & (members[a] > 0))
        good = good[np.lexsort((module[good], d[good], v[good]))]
        first = good[np.flatnonzero(np.concatenate([[True], v[good][1:] != v[good][:-1]]))] if len(good) else good
        yield pa.record_batch([pa.array(v[first]), pa.array(module[first])], names=["v", "module"])

    return rows.mapInArrow(run, "v long, module long")


def _least(rows: DataFrame) -> DataFrame:
    return rows.groupBy("v").agg(F.min(F.struct("delta", "module")).alias("x")).select("v", "x.module")


class Rounds:
    """A stage's rounds over one placement."""

    def __init__(self, g: FlowGraph, lay: Layout, hub_eval: str, swap_mode: str, dedupe: bool):
        self.g, self.lay, self.hub_eval, self.swap_mode, self.dedupe = g, lay, hub_eval, swap_mode, dedupe
        parted = lay.parted
        self.has_hubs = not parted.hubs.isEmpty()
        if swap_mode != "exact":
            self.ways = save(routes(parted), "routes")
            self.holders = lay.seen.where("hub").select("part", "v") if self.has_hubs else None
        self.kept: DataFrame | None = None

    def measure(self, assign: DataFrame, told: DataFrame | None = None) -> tuple[DataFrame, int, int, float, int, int]:
        """Shares of the modules, their total exit, their number and the length; of the labels told (v, old, module) the moves and a checksum."""
        stats = save(local.shares(self.lay, assign), "shares")
        row = expanded(self.g, self.sums(stats))
        if told is not None:
            row = row.join(F.broadcast(told.agg(F.count_if(F.col("module") != F.col("old")).alias("moves"), F.bit_xor(F.xxhash64("v", "module")).alias("check"))))
        r = row.first().asDict()
        return stats, int(r["total_exit"]), int(r["modules"]), float(r["codelength"]), r.get("moves", 0), r.get("check", 0)

    def sums(self, stats: DataFrame) -> DataFrame:
        return stats.groupBy("module").agg(*[F.sum(c).cast("long").alias(c) for c in ("flow", "exit", "members")]).where("members > 0")

    def views(self, stats: DataFrame, assign: DataFrame, chosen: DataFrame | None) -> DataFrame:
        """What partitions believe of modules.

        ``exact``: the modules' own sums, for all partitions; ``module``: own shares and the records received; ``labels``: own
        shares and, of a ghost's module, the ghost alone. ``chosen`` (v, module): the hubs decided on in the round before, whose
        modules' records go out anew; of other hubs' modules the last records still count.
        """
        if self.swap_mode == "exact":
            return self.sums(stats)
        if self.swap_mode == "labels":
            return swap.boundary_only(stats, self.ways, assign, self.g.vertices)
        told = swap.first_messages(stats, self.ways, assign) if self.dedupe else swap.messages(stats, self.ways, assign).drop("v")
        if self.has_hubs:
            hubs = assign.join(self.lay.parted.hubs.select("v"), "v") if chosen is None else chosen
            new = swap.hub_messages(stats, hubs, self.holders)
            if self.kept is not None:
                new = new.unionByName(self.kept.join(new.select("module").distinct(), "module", "left_anti"))
            self.kept, old = save(new, "hub-records"), self.kept
            free(old)
            told = told.unionByName(self.kept)
            if self.dedupe:  # a record may be due both for a boundary vertex and for a hub; the fresh one counts
                told = told.dropDuplicates(["from_part", "to_part", "module"])
        return swap.views(stats, told, dedupe=self.dedupe)


def stage(g: FlowGraph, lay: Layout, assign: DataFrame, *, hub_eval: str, swap_mode: str, dedupe: bool, guard: str, local_sweeps: int, accept: str, theta: float, max_sweeps: int, seed: int, name: str, trace: list[tuple], timed: list[tuple] | None = None) -> Level:
    """Rounds until nothing moves, the length stops falling, or labels repeat."""
    rounds = Rounds(g, lay, hub_eval, swap_mode, dedupe)
    stats, total_exit, count, length, *_ = rounds.measure(assign)
    by_sums = rounds.has_hubs and hub_eval == "global_sum" and swap_mode != "exact"
    best, best_length, seen, stale, chosen, share, quiet = assign, length, set(), 0, None, 1, 0
    for k in range(max_sweeps):
        clock = began = time.time()

        def lap(component: str) -> None:
            nonlocal clock
            if timed is not None:
                timed.append((g.level, k, component, time.time() - clock))
            clock = time.time()

        held = save if timed is not None else lambda df, name: df  # forced only where components are timed
        views = held(rounds.views(stats, assign, chosen), "views")
        lap("swap_boundary")
        rule = "none" if accept == "exact" and guard == "boundary_min" and k % 2 else guard
        told = save(local.cluster(lay, assign, views, total_exit, g.total, guard=rule, sweeps=local_sweeps, seed=seed, sweep=k, hub_eval=hub_eval, sums=rounds.sums(stats) if by_sums else None), "told")
        lap("find_best")
        low = told.where(F.col("kind") == LOW).select("v", "old", "module")
        if rounds.has_hubs:
            moves = hub_moves(told, total_exit, max(g.total, 1), rule, lay.buckets) if hub_eval == "global_sum" else _least(told.where(F.col("kind") == HUB_COST))
            decided = save(moves, "hub-moves")
            chosen = decided
            now = assign.join(lay.parted.hubs.select("v"), "v").withColumnRenamed("module", "old")
            low = low.unionByName(now.join(decided, "v", "left").select("v", "old", F.coalesce("module", "old").alias("module")))
            low = save(low, "labels")
        lap("broadcast_delegates")

        def mover(of: int) -> Column:
            return F.pmod(F.xxhash64("v", F.lit(seed), F.lit(k)), F.lit(of)) == k % of  # noqa: B023

        taken, fell, n, check = None, False, 1, 0
        while n:
            new = low.select("v", (F.when(mover(share), F.col("module")).otherwise(F.col("old")) if share > 1 else F.col("module")).alias("module"))
            new_stats, *found, n, check = rounds.measure(new, low)
            if n and (accept == "all" or found[2] < length - 1e-12):
                fell = found[2] < length - theta
                free(stats)
                taken, stats, (total_exit, count, length) = new, new_stats, found
                share = max(1, share // 2)
                break
            free(new_stats)
            if not n:
                break
            share *= 2
            if share > SHARES_OF_MOVERS:
                share = 1
                break
        lap("other")
        assign = assign if taken is None else taken
        trace.append((g.level, k, name, length, n if taken is not None else 0, count, time.time() - began))
        if length < best_length:
            best, best_length = assign, length
        if accept == "all":
            stale = 0 if fell else stale + 1
            if not n or stale >= 3:
                break
            if check in seen:
                return Level(save(best, "assign"), best_length, True)
            seen.add(check)
        else:
            quiet = 0 if fell else quiet + 1
            if quiet >= (2 if guard == "boundary_min" else 1):  # neither with the rule nor without
                break
    return Level(save(best, "assign"), best_length)


def run_distributed(g: FlowGraph, *, p: int | None = None, preset: str | None = None, partitioning: str = "delegate", scheme: str = "mod", rebalance: bool = True, d_high: int | str = "auto", hub_eval: str = "global_sum", swap_mode: str = "exact", dedupe: bool = True, guard: str = "boundary_min", local_sweeps: int = 10, accept: str = "exact", shrink: bool = True, theta: float = 1e-10, max_levels: int = 20, max_sweeps: int = 50, seed: int = 0, timed: list[tuple] | None = None, start: DataFrame | None = None, folder: str | None = None, laid: dict[tuple, Layout] | None = None) -> ClusterResult:
    """Cluster ``g`` on p partitions (by default, and at the least, as many as its arcs call for); a preset sets the variant's arguments.

    ``shrink``: later stages use as many partitions as their arcs are worth, at last one. ``laid`` keeps the placements of ``g`` itself for
    other runs on the same graph, by what they depend on; who gives it frees them.
    """
    opts = {"d_high": d_high, "hub_eval": hub_eval, "swap_mode": swap_mode, "dedupe": dedupe, "guard": guard, "local_sweeps": local_sweeps, "accept": accept, "shrink": shrink} | (PRESETS[preset] if preset else {})
    high, less = opts.pop("d_high"), opts.pop("shrink")
    first = local.parts_for(g, g.arcs.count(), p)

    def cluster(k: int, at: FlowGraph, given: DataFrame, trace: list[tuple]) -> Level:
        with_hubs = k == 0 and partitioning == "delegate"
        parts = first if k == 0 or not less else max(1, min(first, at.arcs.count() // LEAST_ARCS))
        key = (parts, scheme, (high, rebalance) if with_hubs else None)
        lay = laid.get(key) if laid is not None and k == 0 else None
        if lay is None:
            lay = local.layout(at, delegate(at, parts, d_high=high, rebalance=rebalance, scheme=scheme) if with_hubs else one_d(at, parts, scheme=scheme))
        out = stage(at, lay, save(given, "assign"), theta=theta, max_sweeps=max_sweeps, seed=seed, name="delegates" if with_hubs else "plain", trace=trace, timed=timed, **opts)
        if laid is not None and k == 0:
            laid[key] = lay
        else:
            lay.free()
        return out

    found = run_levels(g, cluster, theta=theta, max_levels=max_levels, start=start, folder=folder)
    found.parts = first
    return found
