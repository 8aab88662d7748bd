"""Relational operators around clusterings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .graph import FlowGraph


def select_communities(assign: DataFrame, modules: DataFrame, predicate: Column | str) -> DataFrame:
    """The members of the modules for which the predicate holds."""
    return assign.join(modules.where(predicate).select("module"), "module", "left_semi").select("v", "module")


def attach(df: DataFrame, assign: DataFrame, key: str) -> DataFrame:
    """``df`` with a column module, null where the key has none."""
    return df.join(assign.select(F.col("v").alias(key), "module"), key, "left")


def profile(df: DataFrame, assign: DataFrame, key: str, measures: list[Column], by: tuple[str, ...] = ("module",), mode: str = "rollup") -> DataFrame:
    """Measures of rows over the modules of their keys, with totals: rollup or cube over ``by``."""
    rows = attach(df, assign, key)
    return (rows.cube(*by) if mode == "cube" else rows.rollup(*by)).agg(*measures)


def topk_modules(modules: DataFrame, k: int, by: str = "flow") -> DataFrame:
    return modules.orderBy(F.desc(by), "module").limit(k)


def module_ranks(modules: DataFrame, slices: int = 4) -> DataFrame:
    """(module, flow, rank, dense, slice, share): modules in order of their flow, largest first.

    Ranks over all modules need them in one task; flows are folded to their distinct values first, so that task has a row for each value.
    """
    each = modules.groupBy("flow").agg(F.count("*").alias("n"))
    order = W.orderBy(F.desc("flow"))
    before = F.coalesce(F.sum("n").over(order.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    placed = each.select("flow", (before + 1).alias("rank"), F.row_number().over(order).cast("long").alias("dense"), F.sum("n").over(W.partitionBy()).alias("total"))
    share = F.when(F.col("total") > 1, (F.col("rank") - 1) / (F.col("total") - 1)).otherwise(F.lit(0.0))
    return modules.join(placed, "flow").select("module", "flow", "rank", "dense", (F.floor((F.col("rank") - 1) * slices / F.col("total")) + 1).alias("slice"), share.alias("share"))


def moving_activity(events: DataFrame, seconds: int, key: str = "user_id") -> DataFrame:
    """(event_id, recent): how many events of the same key lie in the time up to each event, itself included."""
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    recent = W.partitionBy(key).orderBy(at).rangeBetween(-seconds * 1_000_000, 0)
    return events.select("event_id", F.count("*").over(recent).alias("recent"))


def topk_members(g: FlowGraph, assign: DataFrame, k: int) -> DataFrame:
    """(module, v, strength, rank): the strongest members of each module."""
    rank = F.row_number().over(W.partitionBy("module").orderBy(F.desc("strength"), "v"))
    return g.vertices.join(assign, "v").select("module", "v", "strength", rank.alias("rank")).where(F.col("rank") <= k)


def neighbours(g: FlowGraph, start: DataFrame, hops: int) -> DataFrame:
    """(v, hop): vertices within ``hops`` steps of the start vertices, with the least step."""
    found = start.select("v").distinct().withColumn("hop", F.lit(0))
    for i in range(1, hops + 1):
        edge = found.where(F.col("hop") == i - 1).select(F.col("v").alias("src"))
        new = g.arcs.join(edge, "src").select(F.col("dst").alias("v")).distinct().join(found, "v", "left_anti")
        found = found.unionByName(new.withColumn("hop", F.lit(i)))
    return found


def _ends(g: FlowGraph, assign: DataFrame) -> DataFrame:
    at = lambda c, m: assign.select(F.col("v").alias(c), F.col("module").alias(m))
    return g.arcs.where("src < dst").join(at("src", "src_module"), "src").join(at("dst", "dst_module"), "dst")


def crossing_links(g: FlowGraph, assign: DataFrame) -> DataFrame:
    return _ends(g, assign).where("src_module <> dst_module")


def inner_links(g: FlowGraph, assign: DataFrame) -> DataFrame:
    return _ends(g, assign).where("src_module = dst_module")


def module_graph(g: FlowGraph, assign: DataFrame) -> DataFrame:
    """(src, dst, w): summed weights between modules, once for each pair."""
    c = crossing_links(g, assign)
    return c.groupBy(F.least("src_module", "dst_module").alias("src"), F.greatest("src_module", "dst_module").alias("dst")).agg(F.sum("w").alias("w"))


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(v, before, after) where two assignments differ; a missing vertex has null."""
    both = a.select("v", F.col("module").alias("before")).join(b.select("v", F.col("module").alias("after")), "v", "full")
    return both.where(~F.col("before").eqNullSafe(F.col("after")))


def stable(a: DataFrame, b: DataFrame) -> DataFrame:
    """(v, module) that both assignments hold."""
    return a.select("v", "module").intersect(b.select("v", "module"))


def asof_module(events: DataFrame, snapshots: DataFrame) -> DataFrame:
    """Events (v, ts, …) with the module of the latest snapshot (v, snapshot_ts, module) that is not after them.

    One union and one window by vertex; no pair of event and snapshot is built.
    """
    names = events.columns
    a = events.select(*names, F.lit(None).cast(snapshots.schema["module"].dataType).alias("module"), F.lit(1).alias("_late"))
    b = snapshots.select(*[F.col("v") if c == "v" else F.col("snapshot_ts").alias("ts") if c == "ts" else F.lit(None).cast(events.schema[c].dataType).alias(c) for c in names], "module", F.lit(0).alias("_late"))
    upto = W.partitionBy("v").orderBy("ts", "_late").rowsBetween(W.unboundedPreceding, W.currentRow)
    return a.unionByName(b).withColumn("module", F.last("module", ignorenulls=True).over(upto)).where("_late = 1").drop("_late")


def interval_pairs(events: DataFrame, seconds: int, key: str = "event_type") -> DataFrame:
    """(a, b, n): pairs of users with events of one key within ``seconds`` of each other, by buckets of that length."""
    rows = events.select(key, F.col("user_id").alias("u"), F.unix_timestamp(F.col("ts").cast("timestamp")).alias("t")).withColumn("bucket", F.floor(F.col("t") / seconds))
    near = rows.select(key, F.col("u").alias("b"), F.col("t").alias("tb"), F.explode(F.array(F.col("bucket") - 1, F.col("bucket"), F.col("bucket") + 1)).alias("bucket"))
    pairs = rows.join(near, [key, "bucket"]).where((F.col("u") < F.col("b")) & (F.abs(F.col("t") - F.col("tb")) <= seconds))
    return pairs.groupBy(F.col("u").alias("a"), "b").agg(F.count("*").alias("n"))


def path(hierarchy: DataFrame, levels: int) -> DataFrame:
    """(v, path): a vertex's modules from the top level down, from (level, v, parent)."""
    out = hierarchy.where("level = 0").select("v", F.col("parent").alias("top"), F.array("parent").alias("path"))
    for i in range(1, levels):
        up = hierarchy.where(F.col("level") == i).select(F.col("v").alias("top"), F.col("parent").alias("up"))
        out = out.join(up, "top").select("v", F.col("up").alias("top"), F.concat(F.array("up"), F.col("path")).alias("path"))
    return out.select("v", "path")


def sample_subgraph(g: FlowGraph, fraction: float, seed: int = 0) -> DataFrame:
    """Arcs among a reproducible random share of the vertices; no join is needed, the draw is a hash."""
    drawn = lambda c: F.pmod(F.xxhash64(F.col(c), F.lit(seed)), F.lit(1 << 20)) < int(fraction * (1 << 20))
    return g.arcs.where(drawn("src") & drawn("dst"))


def k_core(arcs: DataFrame, k: int) -> DataFrame:
    """Arcs among vertices that keep k neighbours while others are taken away."""
    from ..sources.state import save

    while True:
        keep = arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
        if keep.where(F.col("d") < k).isEmpty():
            return arcs
        keep = keep.where(F.col("d") >= k).select("v")
        arcs = save(arcs.join(keep.withColumnRenamed("v", "src"), "src", "left_semi").join(keep.withColumnRenamed("v", "dst"), "dst", "left_semi"), "core")


def degree_histogram(g: FlowGraph) -> DataFrame:
    return g.vertices.groupBy("deg").agg(F.count("*").alias("vertices"))
