"""Loads, ghosts, messages, times, efficiency and speedup."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .graph import FlowGraph
from .partition import Parted
from .partition import ghosts as ghost_rows

#: Bytes of a module record: id, two sums, member count, sent flag.
RECORD_BYTES = 8 + 8 + 8 + 8 + 1


def _per_part(rows: DataFrame, p: int, name: str) -> DataFrame:
    parts = rows.sparkSession.range(p).select(F.col("id").cast("int").alias("part"))
    return parts.join(rows.groupBy("part").agg(F.count("*").alias(name)), "part", "left").na.fill(0, [name])


def workload(parted: Parted) -> DataFrame:
    """(part, arcs) for all parts, empty ones too."""
    return _per_part(parted.arcs, parted.p, "arcs")


def ghosts(parted: Parted) -> DataFrame:
    """(part, ghosts) for all parts."""
    return _per_part(ghost_rows(parted), parted.p, "ghosts")


def spread(per_part: DataFrame, column: str) -> DataFrame:
    """One row (least, most, mean, max_over_mean, cv) over all parts."""
    c = F.col(column)
    return per_part.agg(F.min(c).alias("least"), F.max(c).alias("most"), F.avg(c).alias("mean"), F.try_divide(F.max(c).cast("double"), F.avg(c)).alias("max_over_mean"), F.try_divide(F.stddev_pop(c), F.avg(c)).alias("cv"))


def messages(sent: DataFrame) -> DataFrame:
    """(from_part, to_part, records, unsent, bytes, unsent_bytes) of rows of MODULE_INFO."""
    n, new = F.count("*"), F.count_if(~F.col("is_sent"))
    return sent.groupBy("from_part", "to_part").agg(n.alias("records"), new.alias("unsent"), (n * RECORD_BYTES).alias("bytes"), (new * RECORD_BYTES).alias("unsent_bytes"))


def view_gap(views: DataFrame, modules: DataFrame) -> DataFrame:
    """One row (mean_gap, max_gap): relative difference of the partitions' exit and flow sums from the modules' own."""
    true = modules.select("module", F.col("flow").alias("f"), F.col("exit").alias("e"))
    gap = (F.abs(F.col("flow") - F.col("f")) + F.abs(F.col("exit") - F.col("e"))) / F.greatest(F.col("f") + F.col("e"), F.lit(1))
    return views.join(true, "module").agg(F.avg(gap).alias("mean_gap"), F.max(gap).alias("max_gap"))


def hub_share(g: FlowGraph, found: DataFrame) -> DataFrame:
    """One row (hubs, hub_arcs, arc_share)."""
    arcs = g.vertices.agg(F.sum("deg").alias("m"))
    return found.agg(F.count("*").alias("hubs"), F.coalesce(F.sum("deg"), F.lit(0)).alias("hub_arcs")).join(F.broadcast(arcs)).select("hubs", "hub_arcs", F.try_divide(F.col("hub_arcs").cast("double"), F.col("m").cast("double")).alias("arc_share"))


def breakdown(trace: DataFrame) -> DataFrame:
    """(level, sweep) with one column of seconds for each component, from (level, sweep, component, seconds)."""
    return trace.groupBy("level", "sweep").pivot("component", ["find_best", "broadcast_delegates", "swap_boundary", "other"]).agg(F.sum("seconds"))


def stage_times(trace: DataFrame) -> DataFrame:
    """(stage, sweeps, seconds)."""
    return trace.groupBy("stage").agg(F.count("*").alias("sweeps"), F.sum("seconds").alias("seconds"))


def efficiency(times: DataFrame) -> DataFrame:
    """(graph, p, tau) from (graph, p, seconds): p * T(p) of the smallest p over that of each p."""
    base = F.first(F.col("p") * F.col("seconds")).over(W.partitionBy("graph").orderBy("p"))
    return times.select("graph", "p", (base / (F.col("p") * F.col("seconds"))).alias("tau"))


def speedup(times: DataFrame, reference: DataFrame) -> DataFrame:
    """(graph, method, ratio): reference seconds over own."""
    ref = reference.select("graph", F.col("seconds").alias("ref"))
    return times.join(ref, "graph").select("graph", "method", (F.col("ref") / F.col("seconds")).alias("ratio"))
