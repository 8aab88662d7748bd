"""Agreement of clusterings, modularity, module sizes and merge rates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .graph import FlowGraph


def contingency(a: DataFrame, b: DataFrame) -> DataFrame:
    """(x, y, n, nx, ny, total) from (v, module) twice: cells that hold vertices, their margins and the total."""
    left, right = (d.toDF("v", c) for d, c in ((a.select(*a.columns[:2]), "x"), (b.select(*b.columns[:2]), "y")))
    cells = left.join(right, "v").groupBy("x", "y").agg(F.count("*").alias("n"))
    nx, ny = (cells.groupBy(c).agg(F.sum("n").alias(f"n{c}")) for c in "xy")
    return cells.join(nx, "x").join(ny, "y").select("x", "y", "n", "nx", "ny")


def measures(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (nmi, nmi_max, nmi_sqrt, f_pair, f_match, jaccard, jaccard_match): clustering b against reference a.

    Pairs are counted from group sizes, never listed.
    """
    cells = contingency(a, b)
    one = lambda c: cells.select(c, f"n{c}").distinct()
    pairs = lambda c: F.col(c) * (F.col(c) - 1) / 2.0
    total = one("x").agg(F.sum("nx").alias("t"))
    h = lambda c, n: one(c).join(F.broadcast(total)).agg(F.sum(-(F.col(n) / F.col("t")) * F.ln(F.col(n) / F.col("t"))).alias(f"h{c}"), F.sum(pairs(n)).alias(f"p{c}"))
    n, nx, ny, t = (F.col(c).cast("double") for c in ("n", "nx", "ny", "t"))
    both = cells.join(F.broadcast(total)).agg(F.sum(n / t * F.ln(n * t / (nx * ny))).alias("i"), F.sum(pairs("n")).alias("p"))
    best = cells.groupBy("x", "nx").agg(F.max(2 * n / (nx + ny)).alias("f"), F.max(n / (nx + ny - n)).alias("j")).join(F.broadcast(total))
    match = best.agg(F.sum(nx / t * F.col("f")).alias("f_match"), F.sum(nx / t * F.col("j")).alias("jaccard_match"))
    row = both.join(F.broadcast(h("x", "nx"))).join(F.broadcast(h("y", "ny"))).join(F.broadcast(match))

    def share(over, under):
        return F.when((F.col("hx") < 1e-15) & (F.col("hy") < 1e-15), F.lit(1.0)).when(under < 1e-15, F.lit(0.0)).otherwise(over / under)

    hx, hy, i, p, px, py = (F.col(c) for c in ("hx", "hy", "i", "p", "px", "py"))
    return row.select(
        share(2 * i, hx + hy).alias("nmi"),
        share(i, F.greatest(hx, hy)).alias("nmi_max"),
        share(i, F.sqrt(hx * hy)).alias("nmi_sqrt"),
        F.when(px + py == 0, F.lit(1.0)).otherwise(2 * p / (px + py)).alias("f_pair"),
        "f_match",
        F.when(px + py - p == 0, F.lit(1.0)).otherwise(p / (px + py - p)).alias("jaccard"),
        "jaccard_match",
    )


def modularity(g: FlowGraph, modules: DataFrame) -> DataFrame:
    """One row (modularity), from module sums of a loop-free level-0 graph."""
    w = F.lit(float(g.total))
    return modules.agg(F.sum((F.col("flow") - F.col("exit")) / w - (F.col("flow") / w) * (F.col("flow") / w)).alias("modularity"))


def sizes(modules: DataFrame) -> DataFrame:
    """One row: number of modules, largest, mean and median size."""
    return modules.agg(F.count("*").alias("modules"), F.max("members").alias("largest"), F.avg("members").alias("mean"), F.percentile_approx("members", 0.5).alias("median"))


def size_histogram(modules: DataFrame) -> DataFrame:
    """(members, modules)."""
    return modules.groupBy("members").agg(F.count("*").alias("modules"))


def merge_rate(levels: DataFrame) -> DataFrame:
    """(level, merged_frac, remaining_frac) from (level, n_before, n_after), both against level 0's vertices."""
    n0 = F.max(F.when(F.col("level") == 0, F.col("n_before"))).over(W.partitionBy())
    return levels.select("level", ((F.col("n_before") - F.col("n_after")) / n0).alias("merged_frac"), (F.col("n_after") / n0).alias("remaining_frac"))
