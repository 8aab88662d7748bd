"""What SQL users get: temporary functions, an entropy aggregate, and a table function that clusters."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, LongType, StructType

#: SQL bodies, which Catalyst inlines.
FUNCTIONS = {
    "xlogx(x DOUBLE)": "CASE WHEN x > 0 THEN x * log2(x) ELSE 0D END",
    "move_cost(s DOUBLE, f DOUBLE, w_old DOUBLE, w_new DOUBLE, exit_a DOUBLE, flow_a DOUBLE, exit_b DOUBLE, flow_b DOUBLE, q DOUBLE, t DOUBLE)": (
        "xlogx((q + 2 * w_old - 2 * w_new) / t) - xlogx(q / t)"
        " - 2 * (xlogx((exit_a - s + 2 * w_old) / t) - xlogx(exit_a / t) + xlogx((exit_b + s - 2 * w_new) / t) - xlogx(exit_b / t))"
        " + xlogx((exit_a - s + 2 * w_old + flow_a - f) / t) - xlogx((exit_a + flow_a) / t)"
        " + xlogx((exit_b + s - 2 * w_new + flow_b + f) / t) - xlogx((exit_b + flow_b) / t)"
    ),
}


@pandas_udf(DoubleType())
def entropy_bits(x: pd.Series) -> float:
    """Entropy, in bits, of the shares that non-negative numbers have of their sum."""
    p = x[x > 0] / x[x > 0].sum()
    return float(-(p * np.log2(p)).sum())


@udtf(returnType=StructType().add("v", LongType()).add("module", LongType()))
class Clusters:
    """Modules of a table of links (src, dst, w), each partition a graph of its own: one level of sequential sweeps."""

    def __init__(self) -> None:
        self.links: list[tuple[int, int, int]] = []

    def eval(self, row) -> None:
        if row["src"] is not None and row["dst"] is not None and row["src"] != row["dst"] and row["w"]:
            self.links.append((row["src"], row["dst"], row["w"]))

    def terminate(self) -> Iterator[tuple[int, int]]:
        from ..plans.sequential import sweeps

        if not self.links:
            return
        a, b, w = (np.array(c, np.int64) for c in zip(*self.links, strict=True))
        src, dst, w = np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([w, w])
        v, at = np.unique(src, return_inverse=True)
        flow = np.bincount(at, weights=w).astype(np.int64)
        found, _ = sweeps(src, dst, w, v, flow, flow, v, int(w.sum()), v, 50, 0.0)
        name: dict[int, int] = {}
        for u, m in found.items():
            name[m] = min(name.get(m, u), u)
        yield from ((u, name[m]) for u, m in found.items())


def register(spark: SparkSession) -> None:
    """Make xlogx, move_cost, entropy_bits and clusters known to the session's SQL."""
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS DOUBLE RETURN {body}")
    spark.udf.register("entropy_bits", entropy_bits)
    spark.udtf.register("clusters", Clusters)


def xlogx_column(name: str):
    """The SQL function on a column."""
    return F.call_function("xlogx", F.col(name).cast("double"))
