"""What a run returns, the loop over levels that all runs share, and the flattening of its levels."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.graph import FlowGraph, contract, one_module_length, singleton_length, singletons
from ..sources.state import read_levels, save, write_level

TRACE = "level int, sweep int, stage string, codelength double, moves long, modules long, seconds double"


@dataclass
class ClusterResult:
    """``assign`` (v, module) of the original vertices, ``hierarchy`` (level, v, parent), the length and its change
    against single vertices, and the trace, one row for each sweep. ``parts``: a distributed run's partitions at first."""

    assign: DataFrame
    hierarchy: DataFrame
    codelength: float
    delta: float
    trace: DataFrame
    levels: list[tuple[int, int, int]] = field(default_factory=list)
    oscillated: bool = False
    parts: int = 1

    def merges(self) -> DataFrame:
        """(level, n_before, n_after)."""
        return self.assign.sparkSession.createDataFrame(self.levels, "level int, n_before long, n_after long")


@dataclass
class Level:
    """A level's outcome: (v, module) and the length."""

    assign: DataFrame
    length: float
    oscillated: bool = False


def run_levels(g: FlowGraph, cluster: Callable[[int, FlowGraph, DataFrame, list[tuple]], Level], *, theta: float, max_levels: int, start: DataFrame | None = None, folder: str | None = None) -> ClusterResult:
    """Cluster a level, contract it, and repeat until the length stays.

    If one module for all is shorter than what was found, it is the result. With ``folder``, finished levels are
    kept there, and a run that finds some goes on behind them.
    """
    spark, first, at = g.arcs.sparkSession, singleton_length(g), g
    trace: list[tuple] = []
    parents, levels, length, oscillated, done = [], [], first, False, False
    for tables, facts in read_levels(spark, folder, ("assign", "arcs", "vertices")) if folder else []:
        parents.append(tables["assign"])
        levels.append(tuple(facts["level"]))
        trace, length, oscillated, done = [tuple(r) for r in facts["trace"]], facts["length"], facts["oscillated"], facts["done"]
        if not done:
            at = replace(g, arcs=tables["arcs"], vertices=tables["vertices"], level=len(parents))
    for k in range(len(parents), max_levels):
        if done:
            break
        out = cluster(k, at, start if k == 0 and start is not None else singletons(at), trace)
        oscillated |= out.oscillated
        n, m = at.vertices.count(), out.assign.select("module").distinct().count()
        parents.append(out.assign)
        levels.append((k, n, m))
        drop, length = length - out.length, out.length
        done = m == n or m <= 1 or (drop < theta and (k > 0 or start is None))
        if not done:
            at = contract(at, out.assign)
        if folder:
            write_level(folder, k, {"assign": out.assign} | ({} if done else {"arcs": at.arcs, "vertices": at.vertices}), {"level": levels[-1], "length": length, "trace": trace, "oscillated": oscillated, "done": done})
    if parents and one_module_length(g) < length - 1e-12:
        below = parents[-1].select(F.col("module").alias("v")).distinct()
        parents.append(save(below.crossJoin(F.broadcast(below.agg(F.min("v").alias("module")))), "one-module"))
        levels.append((len(levels), levels[-1][2], 1))
        length = one_module_length(g)
    flat, rows = flatten(parents, g.vertices)
    return ClusterResult(save(flat, "result"), rows, length, length - first, spark.createDataFrame(trace, TRACE), levels, oscillated)


def flatten(parents: list[DataFrame], start: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(v, module) of the original vertices through all levels, and the levels as one table."""
    out = start.select("v", F.col("v").alias("module"))
    rows = None
    for level, p in enumerate(parents):
        out = out.join(p.select(F.col("v").alias("module"), F.col("module").alias("up")), "module").select("v", F.col("up").alias("module"))
        one = p.select(F.lit(level).alias("level"), "v", F.col("module").alias("parent"))
        rows = one if rows is None else rows.unionByName(one)
    if rows is None:
        rows = start.select(F.lit(0).alias("level"), "v", F.col("v").alias("parent"))
    return out, rows
