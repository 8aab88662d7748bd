"""Placing arcs on partitions: by owner, with delegates for hubs, and with corrected loads."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..sources.state import save
from .graph import FlowGraph


SCHEMES = ("mod", "hash", "block")


def owner(v: Column | str, p: int, scheme: str = "mod", bounds: tuple[int, ...] = ()) -> Column:
    """The partition that owns a vertex: round robin by id, by a hash of it, or by the range of ids that it is in."""
    v = F.col(v) if isinstance(v, str) else v
    if scheme not in SCHEMES:
        raise ValueError(f"unknown placement {scheme!r}")
    if scheme == "block":
        return reduce(lambda a, b: a + b, [(v > b).cast("int") for b in bounds], F.lit(0))
    return F.pmod(v if scheme == "mod" else F.xxhash64(v), F.lit(p)).cast("int")


@dataclass(frozen=True)
class Parted:
    """Arcs on ``p`` partitions: (part, src, dst, w, src_hub, dst_hub), and the hubs (v, deg). ``bounds``: the last id of each range but the last."""

    arcs: DataFrame
    hubs: DataFrame
    p: int
    scheme: str = "mod"
    bounds: tuple[int, ...] = ()

    def owner(self, v: Column | str) -> Column:
        return owner(v, self.p, self.scheme, self.bounds)


def block_bounds(g: FlowGraph, p: int) -> tuple[int, ...]:
    """The last ids of p ranges with about as many arcs each, but the last: p - 1 quantiles of the vertices, weighted by degree.

    Ids are counted in 64 slices for each partition first, so that p * 64 rows reach the driver. A slice above the mean load leaves ranges empty.
    """
    if p == 1:
        return ()
    low, high = g.vertices.agg(F.min("v"), F.max("v")).first()
    if low is None:
        return ()
    width = -(-(high - low + 1) // (64 * p))
    slices = g.vertices.groupBy(F.expr(f"(v - {low}) div {width}").alias("i")).agg(F.sum("deg").alias("deg"), F.max("v").alias("last")).orderBy("i").collect()
    upto, done = [], 0
    for r in slices:
        done += r["deg"]
        upto.append((done * p, r["last"]))
    return tuple(next(last for n, last in upto if n >= done * j) for j in range(1, p))


def threshold(g: FlowGraph, p: int, d_high: int | str = "p") -> int:
    """The degree from which a vertex is a hub: p, a number, or for ``auto`` the larger of p and 4 mean degrees."""
    if d_high == "p":
        return p
    if d_high == "auto":
        n, m = g.vertices.agg(F.count("*"), F.sum("deg")).first()
        return max(p, round(4 * (m or 0) / max(n, 1)))
    return int(d_high)


def hubs(g: FlowGraph, d_high: int, strict: bool = False) -> DataFrame:
    """(v, deg) of vertices with d_high links or more (``strict``: more)."""
    return g.vertices.where(F.col("deg") > d_high if strict else F.col("deg") >= d_high).select("v", "deg")


def marked(g: FlowGraph, found: DataFrame) -> DataFrame:
    """Arcs with src_hub and dst_hub. Hubs are at most arcs / d_high; they are broadcast by Spark while small."""
    flag = lambda c: found.select(F.col("v").alias(c), F.lit(True).alias(f"{c}_hub"))
    rows = g.arcs.join(flag("src"), "src", "left").join(flag("dst"), "dst", "left")
    return rows.select("src", "dst", "w", F.coalesce("src_hub", F.lit(False)).alias("src_hub"), F.coalesce("dst_hub", F.lit(False)).alias("dst_hub"))


def split(g: FlowGraph, found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Arcs with a hub source, and the others."""
    rows = marked(g, found)
    return rows.where("src_hub"), rows.where("not src_hub")


def one_d(g: FlowGraph, p: int, *, scheme: str = "mod") -> Parted:
    """All arcs of a vertex at its owner; no hubs."""
    none = F.lit(False)
    bounds = block_bounds(g, p) if scheme == "block" else ()
    rows = g.arcs.select(owner("src", p, scheme, bounds).alias("part"), "src", "dst", "w", none.alias("src_hub"), none.alias("dst_hub"))
    return Parted(rows, g.vertices.where("false").select("v", "deg"), p, scheme, bounds)


def delegate(g: FlowGraph, p: int, *, d_high: int | str = "p", strict: bool = False, rebalance: bool = True, scheme: str = "mod") -> Parted:
    """Arcs of hubs at the owner of their target, other arcs at the owner of their source; then loads are evened out."""
    found = save(hubs(g, threshold(g, p, d_high), strict), "hubs")
    bounds = block_bounds(g, p) if scheme == "block" else ()
    rows = marked(g, found).withColumn("part", owner(F.when(F.col("src_hub"), F.col("dst")).otherwise(F.col("src")), p, scheme, bounds))
    parted = Parted(rows.select("part", "src", "dst", "w", "src_hub", "dst_hub"), found, p, scheme, bounds)
    return rebalanced(parted) if rebalance else parted


def shifts(parted: Parted) -> list[tuple[int, int, int, int]]:
    """How many hub arcs leave and reach each partition: (part, arcs, leaving, room), from p counts."""
    counts = {r["part"]: (r["n"], r["hub"]) for r in parted.arcs.groupBy("part").agg(F.count("*").alias("n"), F.count_if("src_hub").alias("hub")).collect()}
    target = -(-sum(n for n, _ in counts.values()) // parted.p)
    out = []
    for part in range(parted.p):
        n, hub = counts.get(part, (0, 0))
        out.append((part, n, min(max(n - target, 0), hub), max(target - n, 0)))
    return out


def rebalanced(parted: Parted) -> Parted:
    """Move hub arcs from partitions above the mean load to those below, in order of (part, dst, src).

    The plan has p rows. The marked arcs are saved, so that they are joined with the hubs once; an arc's place among those of
    its partition is found only for hub arcs of partitions that give some up, and an interval of the plan gives its new one.
    """
    parted = replace(parted, arcs=save(parted.arcs, "marked"))
    plan = shifts(parted)
    if not any(x[2] for x in plan):
        return parted
    starts, at = {}, 0
    for part, _, leaving, _ in plan:
        starts[part], at = at, at + leaving
    intervals, room = [], 0
    for part, _, _, free in plan:
        if free:
            intervals.append((room, room + free, part))
            room += free
    spark = parted.arcs.sparkSession
    leaving = spark.createDataFrame([(p, n, starts[p]) for p, _, n, _ in plan if n], "part int, leaving long, start long")
    to = spark.createDataFrame(intervals, "low long, high long, to int")
    rank = F.row_number().over(W.partitionBy("part").orderBy("dst", "src")).cast("long") - 1
    gives = parted.arcs.join(F.broadcast(leaving), "part", "left")
    stay = gives.where("leaving is null or not src_hub").select(parted.arcs.columns)
    ranked = gives.where("leaving is not null and src_hub").withColumn("rank", rank)
    place = F.when(F.col("rank") < F.col("leaving"), F.col("start") + F.col("rank"))
    moved = ranked.withColumn("place", place).join(F.broadcast(to), (F.col("place") >= F.col("low")) & (F.col("place") < F.col("high")), "left")
    moved = moved.withColumn("part", F.coalesce("to", "part")).select(parted.arcs.columns)
    return replace(parted, arcs=stay.unionByName(moved))


def ghosts(parted: Parted) -> DataFrame:
    """(part, v): vertices of a partition's arcs that it does not own and that are no hubs."""
    ends = parted.arcs.select("part", F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("src_hub").alias("hub")), F.struct(F.col("dst").alias("v"), F.col("dst_hub").alias("hub")))).alias("x"))
    return ends.select("part", "x.v", "x.hub").where(~F.col("hub") & (parted.owner("v") != F.col("part"))).select("part", "v").distinct()


def routes(parted: Parted) -> DataFrame:
    """(from_part, to_part, v): each ghost's way from its owner to the partition that holds it."""
    return ghosts(parted).select(parted.owner("v").alias("from_part"), F.col("part").alias("to_part"), "v")
