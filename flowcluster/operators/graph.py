"""Graphs as arcs and vertices, their flow, modules, description length, and contraction."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.objective import h, length, xlogx
from ..sources.state import save


@dataclass(frozen=True)
class FlowGraph:
    """A level's graph.

    ``arcs`` (src, dst, w) holds both directions of each link; ``vertices`` (v, deg, strength, flow): links,
    weight of links to others, and whole flow (inner flow of merged vertices included). ``total`` is the
    arc weight of level 0, ``node_entropy`` its minus sum of h(p): both stay fixed over the levels, so
    lengths of all levels compare.
    """

    arcs: DataFrame
    vertices: DataFrame
    total: int
    node_entropy: float
    level: int = 0


def orient(links: DataFrame) -> DataFrame:
    """(src, dst, w) with the smaller id first."""
    return links.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w")


def clean(links: DataFrame, *, self_loops: str = "drop", scale: int = 1) -> DataFrame:
    """One row for each pair, weights summed as integers (times ``scale``, rounded).

    Null ends, null and zero weights are dropped; a negative weight is an error. Without a column w, links weigh 1.
    """
    w = F.col("w") if "w" in links.columns else F.lit(1)
    rows = links.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), F.round(w * scale).cast("long").alias("w"))
    rows = rows.where("src is not null and dst is not null and w is not null and w <> 0")
    checked = F.when(F.col("w") < 0, F.raise_error(F.lit("a link has a negative weight"))).otherwise(F.col("w")).cast("long")
    rows = orient(rows.withColumn("w", checked))
    if self_loops == "drop":
        rows = rows.where("src <> dst")
    return rows.groupBy("src", "dst").agg(F.sum("w").alias("w"))


def arcs_of(links: DataFrame) -> DataFrame:
    """Both directions of each link, from one pass over the links."""
    both = F.explode(F.array(F.struct("src", "dst", "w"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")))
    return links.where("src <> dst").select(both.alias("x")).select("x.src", "x.dst", "x.w")


def degrees(arcs: DataFrame) -> DataFrame:
    """(v, deg, strength)."""
    return arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"), F.sum("w").alias("strength"))


def build(links: DataFrame, *, vertices: DataFrame | None = None, self_loops: str = "drop", scale: int = 1) -> FlowGraph:
    """The level-0 graph of links; ``vertices`` (v) may add vertices without links."""
    cleaned = save(clean(links, self_loops=self_loops, scale=scale), "links")
    arcs = save(arcs_of(cleaned).repartition("src"), "arcs")
    known = degrees(arcs)
    loops = cleaned.where("src = dst").select(F.col("src").alias("v"), (F.col("w") * 2).alias("inner"))
    if self_loops == "drop":
        known = known.withColumn("flow", F.col("strength"))
    else:
        known = known.join(loops, "v", "full").select("v", F.coalesce("deg", F.lit(0)).alias("deg"), F.coalesce("strength", F.lit(0)).alias("strength"), (F.coalesce("strength", F.lit(0)) + F.coalesce("inner", F.lit(0))).alias("flow"))
    if vertices is not None:
        known = vertices.select(F.col("v").cast("long").alias("v")).distinct().join(known, "v", "full").na.fill(0, ["deg", "strength", "flow"])
    known = save(known.select("v", F.col("deg").cast("long").alias("deg"), F.col("strength").cast("long").alias("strength"), F.col("flow").cast("long").alias("flow")), "vertices")
    total = int(known.agg(F.sum("flow")).first()[0] or 0)
    p = F.col("flow") / F.lit(float(max(total, 1)))
    entropy = float(known.agg(F.sum(-xlogx(p))).first()[0] or 0.0)
    return FlowGraph(arcs, known, total, entropy)


def of_strengths(strengths: DataFrame) -> FlowGraph:
    """A graph of which only (v, strength) is known, for the measures that need no arcs: it has none, and no degrees."""
    known = strengths.select("v", F.lit(None).cast("long").alias("deg"), F.col("strength").cast("long").alias("strength"), F.col("strength").cast("long").alias("flow"))
    known = save(known, "vertices")
    total = int(known.agg(F.sum("flow")).first()[0] or 0)
    entropy = float(known.agg(F.sum(-xlogx(F.col("flow") / F.lit(float(max(total, 1)))))).first()[0] or 0.0)
    return FlowGraph(known.sparkSession.createDataFrame([], "src long, dst long, w long"), known, total, entropy)


def visit_rates(g: FlowGraph) -> DataFrame:
    """(v, p)."""
    return g.vertices.select("v", (F.col("flow") / F.lit(float(max(g.total, 1)))).alias("p"))


def arc_flow(g: FlowGraph) -> DataFrame:
    """(src, dst, f): the share of the flow that takes the arc."""
    return g.arcs.select("src", "dst", (F.col("w") / F.lit(float(g.total))).alias("f"))


def directed_rates(arcs: DataFrame, *, damping: float = 0.85, tol: float = 1e-9, max_iter: int = 100) -> DataFrame:
    """(v, p): stationary visit rates of a directed graph with restarts; vertices without arcs out restart."""
    out = arcs.groupBy("src").agg(F.sum("w").alias("out"))
    steps = save(arcs.join(out, "src").select("src", "dst", (F.col("w") / F.col("out")).alias("f")), "steps")
    names = save(arcs.select(F.col("src").alias("v")).unionByName(arcs.select(F.col("dst").alias("v"))).distinct(), "names")
    n = names.count()
    if not n:
        return names.withColumn("p", F.lit(0.0))
    rates = names.withColumn("p", F.lit(1.0 / n))
    for _ in range(max_iter):
        moved = steps.join(rates.withColumnRenamed("v", "src"), "src").groupBy(F.col("dst").alias("v")).agg(F.sum(F.col("p") * F.col("f")).alias("q"))
        reached = names.join(moved, "v", "left").na.fill(0.0, ["q"])
        mass = float(reached.agg(F.sum("q")).first()[0])
        new = reached.select("v", (F.lit(damping) * F.col("q") + F.lit((1 - damping * mass) / n)).alias("p"))
        new = save(new, "rates")
        change = float(new.join(rates.withColumnRenamed("p", "old"), "v").agg(F.sum(F.abs(F.col("p") - F.col("old")))).first()[0])
        rates = new
        if change < tol:
            break
    return rates


def directed(links: DataFrame, *, damping: float = 0.85, scale: int = 1 << 40, tol: float = 1e-9) -> FlowGraph:
    """The flow graph of directed links (src, dst, w): every measure and run takes it like that of an undirected graph.

    A link carries the flow of its source's visit rate along its share of the source's weight; restarts carry none. Its flow is
    laid on both directions in halves: of what stays in a module in the long run, as much leaves it as enters, so half of what crosses
    its border is its exit. Flows and rates are rounded to integers, ``scale`` standing for 1.
    """
    arcs = save(clean_directed(links), "directed")
    rates = save(directed_rates(arcs, damping=damping, tol=tol), "rates")
    out = arcs.groupBy("src").agg(F.sum("w").alias("out"))
    flow = arcs.join(out, "src").join(rates.withColumnRenamed("v", "src"), "src").select("src", "dst", (F.col("p") * F.col("w") / F.col("out")).alias("f"))
    halves = orient(flow.withColumnRenamed("f", "w")).groupBy("src", "dst").agg(F.round(F.sum("w") * scale / 2).cast("long").alias("w"))
    both = save(arcs_of(halves.where("w > 0")).repartition("src"), "arcs")
    known = rates.join(degrees(both), "v", "left").na.fill(0, ["deg", "strength"]).select("v", "deg", "strength", F.round(F.col("p") * scale).cast("long").alias("flow"))
    known = save(known, "vertices")
    total = int(known.agg(F.sum("flow")).first()[0] or 0)
    entropy = float(known.agg(F.sum(-xlogx(F.col("flow") / F.lit(float(max(total, 1)))))).first()[0] or 0.0)
    return FlowGraph(both, known, total, entropy)


def clean_directed(links: DataFrame) -> DataFrame:
    """One row for each ordered pair, weights summed; null ends, loops and weights that are null or not positive are dropped."""
    w = F.col("w") if "w" in links.columns else F.lit(1)
    rows = links.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), w.cast("long").alias("w"))
    return rows.where("src <> dst and w > 0").groupBy("src", "dst").agg(F.sum("w").alias("w"))


def singletons(g: FlowGraph) -> DataFrame:
    """(v, module): each vertex its own module."""
    return g.vertices.select("v", F.col("v").alias("module"))


def from_labels(g: FlowGraph, labels: DataFrame) -> DataFrame:
    """(v, module) from (v, label): modules are named by their least member; unlabelled vertices stay alone."""
    least = g.vertices.join(labels.select("v", F.col("label")), "v").groupBy("label").agg(F.min("v").alias("module"))
    given = labels.join(least, "label").select("v", "module")
    return g.vertices.select("v").join(given, "v", "left").select("v", F.coalesce("module", "v").alias("module"))


def module_stats(g: FlowGraph, assign: DataFrame) -> DataFrame:
    """(module, flow, exit, members)."""
    flow = g.vertices.select("v", "flow").join(assign, "v").groupBy("module").agg(F.sum("flow").alias("flow"), F.count("*").alias("members"))
    ends = g.arcs.join(assign.select(F.col("v").alias("src"), F.col("module").alias("ms")), "src").join(assign.select(F.col("v").alias("dst"), F.col("module").alias("md")), "dst")
    exits = ends.where("ms <> md").groupBy(F.col("ms").alias("module")).agg(F.sum("w").alias("exit"))
    return flow.join(exits, "module", "left").select("module", "flow", F.coalesce("exit", F.lit(0)).cast("long").alias("exit"), "members")


def module_delta(g: FlowGraph, assign: DataFrame, modules: DataFrame, moved: DataFrame) -> DataFrame:
    """(module, flow, exit, members) after moves (v, module_to), from the sums before and the movers' arcs alone.

    An arc counts for the exit of its source's module if the modules of its ends differ. Of a mover's arc the other direction
    changes too; it is counted here unless its own source moves.
    """
    to = moved.select("v", F.col("module_to").alias("to"))
    movers = assign.join(to, "v").where("module <> to")
    ids = g.vertices.select("v", "flow").join(movers, "v")
    one = F.lit(1).cast("long")
    end = lambda m, f, n: F.struct(F.col(m).alias("module"), f.alias("flow"), n.alias("members"))
    ends = F.explode(F.array(end("module", -F.col("flow"), -one), end("to", F.col("flow"), one)))
    changed = ids.select(ends.alias("x")).select("x.module", "x.flow", F.lit(0).cast("long").alias("exit"), "x.members")
    own = g.arcs.join(movers.select(F.col("v").alias("src"), F.col("module").alias("a"), F.col("to").alias("a_new")), "src")
    far = assign.join(to, "v", "left").select(F.col("v").alias("dst"), F.col("module").alias("b"), F.coalesce("to", "module").alias("b_new"), (F.col("to").isNotNull() & (F.col("to") != F.col("module"))).alias("moves"))
    w, none = F.col("w"), F.lit(0).cast("long")
    side = lambda m, x: F.struct(F.col(m).alias("module"), x.alias("exit"))
    was, now = F.col("a") != F.col("b"), F.col("a_new") != F.col("b_new")
    there, back = F.when(was, -w).otherwise(none), F.when(now, w).otherwise(none)
    still = ~F.col("moves")
    rows = F.array(side("a", there), side("a_new", back), side("b", F.when(still, there).otherwise(none)), side("b_new", F.when(still, back).otherwise(none)))
    exits = own.join(far, "dst").select(F.explode(rows).alias("x")).where("x.exit <> 0").select("x.module", none.alias("flow"), "x.exit", none.alias("members"))
    sums = [F.sum(c).cast("long").alias(c) for c in ("flow", "exit", "members")]
    return modules.select("module", "flow", "exit", "members").unionByName(changed).unionByName(exits).groupBy("module").agg(*sums).where("members > 0")


def expanded(g: FlowGraph, modules: DataFrame) -> DataFrame:
    """One row (total_exit, modules, codelength): the length in its expanded form, from module sums."""
    total = F.lit(float(max(g.total, 1)))
    sums = modules.agg(
        F.coalesce(F.sum("exit"), F.lit(0)).alias("total_exit"),
        F.count("*").alias("modules"),
        F.coalesce(F.sum(xlogx(F.col("exit") / total)), F.lit(0.0)).alias("a"),
        F.coalesce(F.sum(xlogx((F.col("exit") + F.col("flow")) / total)), F.lit(0.0)).alias("b"),
    )
    return sums.select("total_exit", "modules", length(F.col("total_exit") / total, F.col("a"), F.col("b"), g.node_entropy).alias("codelength"))


def entropy_form(g: FlowGraph, assign: DataFrame) -> DataFrame:
    """One row (index_bits, module_bits, codelength): the length as weighted entropies of the index and module codebooks. Level-0 graphs only."""
    modules = module_stats(g, assign)
    w = float(max(g.total, 1))
    every = modules.agg(F.sum("exit")).first()[0] or 0
    q = every / w
    size = F.col("exit") + F.col("flow")
    inside = g.vertices.join(assign, "v").join(modules.select("module", "exit", F.col("flow").alias("module_flow")), "module")
    size_v = F.col("exit") + F.col("module_flow")
    nodes = inside.agg(F.coalesce(F.sum(F.when(size_v > 0, -xlogx(F.col("flow") / size_v) * size_v / w)), F.lit(0.0)).alias("n"))
    exits = modules.agg(
        F.coalesce(F.sum(F.when(size > 0, -xlogx(F.col("exit") / size) * size / w)), F.lit(0.0)).alias("e"),
        F.coalesce(F.sum(-xlogx(F.col("exit") / F.lit(float(every or 1)))) * F.lit(q), F.lit(0.0)).alias("index_bits"),
    )
    return nodes.crossJoin(F.broadcast(exits)).select("index_bits", (F.col("n") + F.col("e")).alias("module_bits"), (F.col("index_bits") + F.col("n") + F.col("e")).alias("codelength"))


def report(g: FlowGraph, assign: DataFrame) -> DataFrame:
    """Rows (part, bits): the length, its index and module parts, the node entropy, and the lengths of one module and of single vertices. Level-0 graphs only."""
    row = F.broadcast(entropy_form(g, assign))
    fixed = (("node_entropy", g.node_entropy), ("one_module", one_module_length(g)), ("singletons", singleton_length(g)))
    parts = [F.struct(F.lit(n).alias("part"), F.lit(float(x)).alias("bits")) for n, x in fixed] + [F.struct(F.lit(c).alias("part"), F.col(c).alias("bits")) for c in ("index_bits", "module_bits", "codelength")]
    return row.select(F.explode(F.array(*parts)).alias("x")).select("x.part", "x.bits")


def one_module_length(g: FlowGraph) -> float:
    """The length if all vertices share one module: the node entropy."""
    return g.node_entropy


def singleton_length(g: FlowGraph) -> float:
    """The length if each vertex is a module."""
    w = F.lit(float(max(g.total, 1)))
    s = g.vertices.agg(F.sum("strength").alias("q"), F.sum(xlogx(F.col("strength") / w)).alias("a"), F.sum(xlogx((F.col("strength") + F.col("flow")) / w)).alias("b")).first()
    return h((s["q"] or 0) / max(g.total, 1)) - 2 * (s["a"] or 0.0) + (s["b"] or 0.0) + g.node_entropy


def contract(g: FlowGraph, assign: DataFrame) -> FlowGraph:
    """Modules become vertices, named as they are; weights between modules are summed, weights inside stay as flow."""
    ends = g.arcs.join(assign.select(F.col("v").alias("src"), F.col("module").alias("ms")), "src").join(assign.select(F.col("v").alias("dst"), F.col("module").alias("md")), "dst")
    arcs = save(ends.where("ms <> md").groupBy(F.col("ms").alias("src"), F.col("md").alias("dst")).agg(F.sum("w").alias("w")), "arcs")
    flow = g.vertices.join(assign, "v").groupBy("module").agg(F.sum("flow").alias("flow"))
    known = flow.withColumnRenamed("module", "v").join(degrees(arcs), "v", "left")
    known = known.select("v", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"), F.coalesce("strength", F.lit(0)).cast("long").alias("strength"), "flow")
    return replace(g, arcs=arcs, vertices=save(known, "vertices"), level=g.level + 1)
