"""What partitions tell each other: labels of boundary vertices, whole module records, hub decisions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .graph import FlowGraph
from .partition import Parted

MODULE_INFO = "from_part int, to_part int, module long, flow long, exit long, members long, is_sent boolean"


def local_stats(g: FlowGraph, parted: Parted, assign: DataFrame) -> DataFrame:
    """(part, module, flow, exit, members): each partition's share of every module.

    Flow and members come from the vertices that the partition owns, exit weight from its arcs, so the
    shares of all partitions add up to the module's sums.
    """
    owned = g.vertices.join(assign, "v").groupBy(parted.owner("v").alias("part"), "module").agg(F.sum("flow").alias("flow"), F.count("*").alias("members"))
    ends = parted.arcs.join(assign.select(F.col("v").alias("src"), F.col("module").alias("ms")), "src").join(assign.select(F.col("v").alias("dst"), F.col("module").alias("md")), "dst")
    exits = ends.groupBy("part", F.col("ms").alias("module")).agg(F.sum(F.when(F.col("ms") != F.col("md"), F.col("w")).otherwise(0)).alias("exit"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return owned.join(exits, ["part", "module"], "full").select("part", "module", zero("flow"), zero("exit"), zero("members"))


def labels(changed: DataFrame, routes: DataFrame) -> DataFrame:
    """(from_part, to_part, v, module): the new labels of boundary vertices, to the partitions that hold them as ghosts."""
    return routes.join(changed.hint("shuffle_hash"), "v").select("from_part", "to_part", "v", "module")


def messages(stats: DataFrame, routes: DataFrame, assign: DataFrame) -> DataFrame:
    """Rows of MODULE_INFO, one for each boundary vertex and receiver; of the rows of one (sender, receiver, module) all but the first are marked as sent."""
    at = routes.join(assign, "v").join(stats.withColumnRenamed("part", "from_part"), ["from_part", "module"])
    turn = F.row_number().over(W.partitionBy("from_part", "to_part", "module").orderBy("v"))
    return at.select("from_part", "to_part", "v", "module", "flow", "exit", "members", (turn > 1).alias("is_sent"))


def first_messages(stats: DataFrame, routes: DataFrame, assign: DataFrame) -> DataFrame:
    """The unsent rows only, without building the others: distinct (sender, receiver, module) before the records are joined."""
    once = routes.join(assign, "v").select("from_part", "to_part", "module").distinct()
    return once.join(stats.withColumnRenamed("part", "from_part"), ["from_part", "module"]).select("from_part", "to_part", "module", "flow", "exit", "members", F.lit(False).alias("is_sent"))


def hub_messages(stats: DataFrame, chosen: DataFrame, holders: DataFrame) -> DataFrame:
    """Records of the modules that hubs have moved to, from every partition with a share to the other holders of the hub.

    ``chosen`` (v, module): the hubs that the partitions agreed on; ``holders`` (part, v): where hubs have arcs.
    """
    to = chosen.join(holders, "v").select("module", F.col("part").alias("to_part")).distinct()
    out = stats.withColumnRenamed("part", "from_part").join(to, "module").where("from_part <> to_part")
    return out.select("from_part", "to_part", "module", "flow", "exit", "members", F.lit(False).alias("is_sent"))


def views(stats: DataFrame, received: DataFrame, *, dedupe: bool = True) -> DataFrame:
    """(part, module, flow, exit, members): what each partition believes of the modules it knows, its own share and what it received."""
    told = received.where(~F.col("is_sent")) if dedupe else received
    told = told.select(F.col("to_part").alias("part"), "module", "flow", "exit", "members")
    return stats.select("part", "module", "flow", "exit", "members").unionByName(told).groupBy("part", "module").agg(*[F.sum(c).alias(c) for c in ("flow", "exit", "members")])


def boundary_only(stats: DataFrame, routes: DataFrame, assign: DataFrame, facts: DataFrame) -> DataFrame:
    """(part, module, flow, exit, members): what partitions believe if only labels of boundary vertices are told: own shares, and of a
    ghost's module the ghost alone. ``facts`` (v, flow, strength)."""
    ghost = routes.join(assign, "v").join(facts.select("v", "flow", "strength"), "v")
    told = ghost.select(F.col("to_part").alias("part"), "module", "flow", F.col("strength").alias("exit"), F.lit(1).cast("long").alias("members"))
    return stats.select("part", "module", "flow", "exit", "members").unionByName(told).groupBy("part", "module").agg(*[F.sum(c).alias(c) for c in ("flow", "exit", "members")])


def border_modules(g: FlowGraph, parted: Parted, assign: DataFrame) -> DataFrame:
    """(module): modules with members at several owners."""
    at = assign.select("module", parted.owner("v").alias("part"))
    return at.groupBy("module").agg(F.min("part").alias("a"), F.max("part").alias("b")).where("a <> b").select("module")


def hub_consensus(proposals: DataFrame) -> DataFrame:
    """(v, module_from, module_to, delta): of all partitions' proposals for a hub the one with the least cost, ties to the smaller module."""
    top = proposals.groupBy("v").agg(F.min(F.struct("delta", "module_to", "module_from")).alias("x"))
    return top.select("v", "x.module_from", "x.module_to", "x.delta")
