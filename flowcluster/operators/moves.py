"""Candidate modules of vertices, and their best moves."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..functions.objective import allowed, move_cost
from .graph import FlowGraph
from .skew import hub_join

#: Costs from here on are no improvement; costs are compared after rounding to this many places.
EPS, PLACES = 1e-12, 12


def to_modules(arcs: DataFrame, assign: DataFrame, hubs: DataFrame | None = None) -> DataFrame:
    """(src, module, w): each vertex's arc weight to each module among its neighbours.

    The weights are summed before they move on, so a hub's arcs fold into one row for each module and task.
    With ``hubs`` (v), arcs into hubs meet their labels by broadcast and only the others are shuffled.
    """
    labels = assign.select(F.col("v").alias("dst"), "module")
    joined = hub_join(arcs, labels, "dst", hubs.select(F.col("v").alias("dst"))) if hubs is not None else arcs.join(labels, "dst")
    return joined.groupBy("src", "module").agg(F.sum("w").alias("w"))


def candidates(g: FlowGraph, assign: DataFrame, modules: DataFrame, total_exit: int, *, arcs: DataFrame | None = None, hubs: DataFrame | None = None) -> DataFrame:
    """(v, module_from, module_to, w_old, w_new, delta, …) for every foreign module among each vertex's neighbours."""
    weights = to_modules(g.arcs if arcs is None else arcs, assign, hubs)
    own = assign.select(F.col("v").alias("src"), F.col("module").alias("old"))
    of_v = W.partitionBy("src")
    rows = weights.join(own, "src").withColumn("w_old", F.coalesce(F.sum(F.when(F.col("module") == F.col("old"), F.col("w"))).over(of_v), F.lit(0).cast("long"))).where("module <> old")
    vertex = g.vertices.select(F.col("v").alias("src"), "strength", "flow")
    a = modules.select(F.col("module").alias("old"), F.col("flow").alias("flow_a"), F.col("exit").alias("exit_a"), F.col("members").alias("members_a"))
    b = modules.select("module", F.col("flow").alias("flow_b"), F.col("exit").alias("exit_b"), F.col("members").alias("members_b"))
    rows = rows.join(vertex, "src").join(a, "old").join(b, "module")
    cost = move_cost(F.col("strength"), F.col("flow"), F.col("w_old"), F.col("w"), F.col("exit_a"), F.col("flow_a"), F.col("exit_b"), F.col("flow_b"), F.lit(total_exit), F.lit(max(g.total, 1)))
    return rows.select(F.col("src").alias("v"), F.col("old").alias("module_from"), F.col("module").alias("module_to"), "w_old", F.col("w").alias("w_new"), "members_a", "members_b", F.round(cost, PLACES).alias("delta"))


def best(found: DataFrame, *, guard: str = "singleton_min", eps: float = EPS, boundary: DataFrame | None = None) -> DataFrame:
    """(v, module_from, module_to, delta): the least cost below -eps of each vertex that the guard lets pass, ties to the smaller module."""
    if boundary is not None:
        found = found.join(boundary.select(F.col("module").alias("module_to"), F.lit(True).alias("at_border")), "module_to", "left")
    border = F.coalesce(F.col("at_border"), F.lit(False)) if boundary is not None else F.lit(True)
    passes = allowed(guard, F.col("module_from"), F.col("module_to"), F.col("members_a") == 1, F.col("members_b") == 1, border)
    good = found.where((F.col("delta") < -eps) & passes)
    top = good.groupBy("v").agg(F.min(F.struct("delta", "module_to", "module_from")).alias("x"))
    return top.select("v", "x.module_from", "x.module_to", "x.delta")


def apply(assign: DataFrame, proposals: DataFrame) -> DataFrame:
    """(v, module) after the proposals."""
    return assign.join(proposals.select("v", "module_to"), "v", "left").select("v", F.coalesce("module_to", "module").alias("module"))
