"""The bulk run: all vertices judge their moves on one snapshot; DataFrame operations only.

A sweep's proposals are applied together if the exact length falls. If it does not, those of one hash colour are, of 2, 4,
... colours; the next sweep starts from the number of colours that worked. If none lowers the length, the best single
proposal is applied, which always does. A trial costs the movers' arcs only: the modules' sums are those before, plus
what the moves change. After the first sweep only vertices next to a mover, and those that were held back, are judged, until none
of them moves; then all are once more.

Contracted levels that fit one task are finished there, as in the sequential run.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import moves
from ..operators.graph import FlowGraph, expanded, module_delta, module_stats
from ..operators.local import LEAST_ARCS
from ..sources.state import free, save
from . import sequential
from .result import ClusterResult, Level, run_levels

COLOURS = 64


def measured(g: FlowGraph, modules: DataFrame) -> tuple[DataFrame, int, int, float]:
    """Saved modules, their total exit, their number and the length."""
    modules = save(modules, "modules")
    row = expanded(g, modules).first()
    return modules, int(row["total_exit"]), int(row["modules"]), float(row["codelength"])


def sweep(g: FlowGraph, assign: DataFrame, guard: str = "singleton_min", hubs: DataFrame | None = None) -> DataFrame:
    """(v, module) after one unconditional sweep."""
    modules = module_stats(g, assign)
    total_exit = int(modules.agg(F.sum("exit")).first()[0] or 0)
    found = moves.candidates(g, assign, modules, total_exit, hubs=hubs)
    return moves.apply(assign, moves.best(found, guard=guard))


def touched(g: FlowGraph, moved: DataFrame, held_back: DataFrame) -> DataFrame:
    """(v): movers and their neighbours, and proposals that were not taken."""
    near = g.arcs.join(moved.select(F.col("v").alias("src")), "src", "left_semi").select(F.col("dst").alias("v"))
    return near.unionByName(moved.select("v")).unionByName(held_back.select("v")).distinct()


def level(g: FlowGraph, assign: DataFrame, *, guard: str, theta: float, max_sweeps: int, trace: list[tuple], seed: int = 0, hubs: DataFrame | None = None) -> Level:
    """Sweep one level until it is quiet."""
    modules, total_exit, count, length = measured(g, module_stats(g, assign))
    active: DataFrame | None = None
    colours = 1
    for k in range(max_sweeps):
        began = time.time()
        arcs = g.arcs if active is None else g.arcs.join(active.select(F.col("v").alias("src")), "src", "left_semi")
        found = moves.candidates(g, assign, modules, total_exit, arcs=arcs, hubs=hubs)
        # the label rule binds every other sweep: bound for good, it would block later corrections
        rule = "none" if guard == "boundary_min" and k % 2 else guard
        proposals = save(moves.best(found, guard=rule), "proposals")
        n = proposals.count()
        if not n and rule != "none":  # what the rule holds back may still be worth a try
            proposals = save(moves.best(found, guard="none"), "proposals")
            n = proposals.count()
        if not n:
            if active is None:
                break
            free(active)
            active = None
            continue
        before = length
        while length >= before - 1e-12:
            if colours <= COLOURS:
                colour = F.pmod(F.xxhash64("v", F.lit(seed), F.lit(k)), F.lit(colours)) == k % colours
                some = proposals.where(colour) if colours > 1 else proposals
            else:
                some = proposals.orderBy("delta", "v").limit(1)
            new_modules, *facts = measured(g, module_delta(g, assign, modules, some))
            if facts[2] < before - 1e-12 or colours > COLOURS:
                moved = n if colours == 1 else some.count()
                new = save(moves.apply(assign, some), "assign")
                rest = proposals.join(some.select("v"), "v", "left_anti") if colours > 1 else proposals.where("false")
                was, active = active, save(touched(g, some, rest), "active")
                free(was, modules, assign)
                assign, modules, (total_exit, count, length) = new, new_modules, facts
                break
            free(new_modules)
            colours *= 2
        colours = max(1, colours // 2)
        trace.append((g.level, k, "bulk", length, moved, count, time.time() - began))
        free(proposals)
        if before - length < theta:
            break
    return Level(assign, length)


def run_bulk(g: FlowGraph, *, guard: str = "singleton_min", theta: float = 1e-10, max_levels: int = 20, max_sweeps: int = 100, seed: int = 0, start: DataFrame | None = None, hubs: DataFrame | None = None, small: int = LEAST_ARCS, folder: str | None = None) -> ClusterResult:
    """Cluster ``g``: sweep, contract, and repeat until the length stays; ``start`` (v, module) continues an earlier result.

    Contracted levels of up to ``small`` arcs are finished in one task; 0 keeps all in bulk.
    """

    def cluster(k: int, at: FlowGraph, given: DataFrame, trace: list[tuple]) -> Level:
        if k and 0 < at.arcs.count() <= small:
            return sequential.clustered(at, given, trace, seed=seed, max_sweeps=max_sweeps, order="hash", stage="task")
        return level(at, save(given, "assign"), guard=guard, theta=theta, max_sweeps=max_sweeps, trace=trace, seed=seed, hubs=hubs if k == 0 else None)

    return run_levels(g, cluster, theta=theta, max_levels=max_levels, start=start, folder=folder)
