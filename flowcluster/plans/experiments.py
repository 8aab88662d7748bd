"""The experiments: convergence, merge rate, agreement, load, ghosts, times, thresholds and ablations.

Each returns a DataFrame. Graphs are names of sources.workloads.GRAPHS.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import cost, quality
from ..operators.baselines import majority_vote, max_flow
from ..operators.graph import FlowGraph, build, expanded, module_stats, singletons
from ..operators.local import Layout
from ..operators.partition import delegate, hubs, one_d, threshold
from ..sources import workloads
from ..sources.state import save
from .bulk import run_bulk
from .distributed import COMPONENTS, run_distributed
from .result import ClusterResult
from .sequential import run_sequential

METHODS: dict[str, Callable[[FlowGraph], ClusterResult]] = {
    "sequential": run_sequential,
    "bulk": run_bulk,
    "distributed": lambda g: run_distributed(g, p=8),
    "distributed_1d": lambda g: run_distributed(g, p=8, partitioning="one_d"),
    "paper": lambda g: run_distributed(g, p=8, preset="paper"),
}
#: Graphs of the experiments: accuracy; loads and ghosts, with hubs; times.
ACCURACY, HUBS, TIMES = ("copurchase", "cosupply", "weblink", "coactive", "blocks"), ("geo", "trade", "weblink", "partsupp"), ("trade", "coactive", "partsupp", "blocks")


def union(parts: Sequence[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def graph(spark: SparkSession, sf_dir: str, name: str) -> FlowGraph:
    return build(workloads.GRAPHS[name](spark, sf_dir))


_runs: dict[tuple, tuple[FlowGraph, ClusterResult, float]] = {}


def runs(spark: SparkSession, sf_dir: str, names: Sequence[str], methods: Sequence[str]) -> dict[tuple[str, str], tuple[FlowGraph, ClusterResult, float]]:
    """Every method on every graph, with its seconds. Experiments of one process share their runs; results are saved tables."""
    out = {}
    for name in names:
        g = None
        for m in methods:
            key = (spark.sparkContext.applicationId, sf_dir, name, m)
            if key not in _runs:
                g = g or graph(spark, sf_dir, name)
                began = time.time()
                _runs[key] = (g, METHODS[m](g), time.time() - began)
            out[name, m] = _runs[key]
    return out


def _named(df: DataFrame, name: str, method: str) -> DataFrame:
    return df.select(F.lit(name).alias("graph"), F.lit(method).alias("method"), "*")


def x1_convergence(spark: SparkSession, sf_dir: str, names: Sequence[str] = ACCURACY, methods: Sequence[str] = ("sequential", "bulk", "distributed")) -> DataFrame:
    """(graph, method, level, sweep, codelength): the length after each sweep."""
    return union([_named(r.trace.select("level", "sweep", "codelength"), *k) for k, (_, r, _) in runs(spark, sf_dir, names, methods).items()])


def x2_merge_rate(spark: SparkSession, sf_dir: str, names: Sequence[str] = ACCURACY, methods: Sequence[str] = ("sequential", "bulk", "distributed")) -> DataFrame:
    """(graph, method, level, merged_frac, remaining_frac)."""
    return union([_named(quality.merge_rate(r.merges()), *k) for k, (_, r, _) in runs(spark, sf_dir, names, methods).items()])


def x3_quality(spark: SparkSession, sf_dir: str, names: Sequence[str] = ACCURACY, reference: str = "sequential", methods: Sequence[str] = ("bulk", "distributed")) -> DataFrame:
    """(graph, method, nmi, f_pair, jaccard, …) against the sequential result or the known groups."""
    found = runs(spark, sf_dir, names, [*(["sequential"] if reference == "sequential" else []), *methods])
    base = {n: found[n, "sequential"][1].assign if reference == "sequential" else workloads.truth(n, spark, sf_dir) for n in names}
    return union([_named(quality.measures(base[k[0]], r.assign), *k) for k, (_, r, _) in found.items() if k[1] in methods])


def _placed(spark: SparkSession, sf_dir: str, names: Sequence[str], ps: Sequence[int], measure: Callable, d_high: int | str) -> DataFrame:
    parts = []
    for name in names:
        g = graph(spark, sf_dir, name)
        for p in ps:
            ways = {"one_d": one_d(g, p), "delegate": delegate(g, p, d_high=d_high, rebalance=False), "delegate_rebalanced": delegate(g, p, d_high=d_high)}
            parts += [measure(w).select(F.lit(name).alias("graph"), F.lit(p).alias("p"), F.lit(k).alias("scheme"), "*") for k, w in ways.items()]
    return union(parts)


def x4_workload(spark: SparkSession, sf_dir: str, names: Sequence[str] = HUBS, ps: Sequence[int] = (8, 64), d_high: int | str = "p") -> DataFrame:
    """(graph, p, scheme, part, arcs)."""
    return _placed(spark, sf_dir, names, ps, cost.workload, d_high)


def x5_ghosts(spark: SparkSession, sf_dir: str, names: Sequence[str] = HUBS, ps: Sequence[int] = (8, 64), d_high: int | str = "p") -> DataFrame:
    """(graph, p, scheme, part, ghosts)."""
    return _placed(spark, sf_dir, names, ps, cost.ghosts, d_high)


_timed: dict[tuple, dict[int, tuple[list[tuple], ClusterResult]]] = {}
_timed_graphs: dict[tuple, FlowGraph] = {}


def timed_run(spark: SparkSession, sf_dir: str, name: str, p: int) -> tuple[list[tuple], ClusterResult]:
    """A distributed run to its end, with the seconds of each component of each round, by forced stage boundaries.

    A graph is built once for all p. Where its arcs call for more partitions than one p asks for, every p up to their number
    means the same run, which is made once.
    """
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _timed_graphs:
        _timed_graphs[key] = graph(spark, sf_dir, name)
    done = _timed.setdefault(key, {})
    for asked, (_, r) in list(done.items()):
        if r.parts > asked and p <= r.parts:
            done[p] = done[asked]
    if p not in done:
        timed: list[tuple] = []
        done[p] = (timed, run_distributed(_timed_graphs[key], p=p, timed=timed))
    return done[p]


def x6_breakdown(spark: SparkSession, sf_dir: str, names: Sequence[str] = TIMES, ps: Sequence[int] = (2, 8)) -> DataFrame:
    """(graph, p, level, sweep, component, seconds) of every round."""
    return union([spark.createDataFrame(timed_run(spark, sf_dir, n, p)[0], COMPONENTS).select(F.lit(n).alias("graph"), F.lit(p).alias("p"), "*") for n in names for p in ps])


def x7_scaling(spark: SparkSession, sf_dir: str, names: Sequence[str] = TIMES, ps: Sequence[int] = (2, 8)) -> DataFrame:
    """(graph, p, stage, seconds): time of the delegate stage and the plain stages, by number of partitions.

    The session's cores stay as they are; ``bench.py --cores`` times the same run on several numbers of cores.
    """
    return union([cost.stage_times(timed_run(spark, sf_dir, n, p)[1].trace).select(F.lit(n).alias("graph"), F.lit(p).alias("p"), "stage", "seconds") for n in names for p in ps])


def x8_efficiency(scaling: DataFrame) -> DataFrame:
    """(graph, p, tau) from the times of x7_scaling, or of bench.py's runs on different numbers of cores."""
    return cost.efficiency(scaling.groupBy("graph", "p").agg(F.sum("seconds").alias("seconds")))


def x9_speedup(spark: SparkSession, sf_dir: str, names: Sequence[str] = ACCURACY, baseline: str = "sequential") -> DataFrame:
    """(graph, method, ratio): the baseline's seconds over each method's."""
    found = runs(spark, sf_dir, names, ["sequential", "bulk", "distributed"])
    times = spark.createDataFrame([(n, m, s) for (n, m), (_, _, s) in found.items()], "graph string, method string, seconds double")
    return cost.speedup(times.where(F.col("method") != baseline), times.where(F.col("method") == baseline))


def x10_threshold(spark: SparkSession, sf_dir: str, names: Sequence[str] = ("geo",), ps: Sequence[int] = (8, 64), d_highs: Sequence[int | str] = ("p", "auto", 16, 256)) -> DataFrame:
    """(graph, p, d_high, hubs, max_arcs, max_ghosts)."""
    parts = []
    for name in names:
        g = graph(spark, sf_dir, name)
        for p in ps:
            for d in d_highs:
                t = threshold(g, p, d)
                way = delegate(g, p, d_high=t)
                n = hubs(g, t).agg(F.count("*").alias("hubs"))
                a, b = cost.workload(way).agg(F.max("arcs").alias("max_arcs")), cost.ghosts(way).agg(F.max("ghosts").alias("max_ghosts"))
                parts.append(n.join(F.broadcast(a)).join(F.broadcast(b)).select(F.lit(name).alias("graph"), F.lit(p).alias("p"), F.lit(t).alias("d_high"), "*"))
    return union(parts)


def x11_stage_split(spark: SparkSession, sf_dir: str, names: Sequence[str] = TIMES) -> DataFrame:
    """(graph, stage, sweeps, modules, seconds)."""
    parts = []
    for name in names:
        t = timed_run(spark, sf_dir, name, 8)[1].trace
        last = t.groupBy("stage").agg(F.count("*").alias("sweeps"), F.max_by("modules", F.struct("level", "sweep")).alias("modules"), F.sum("seconds").alias("seconds"))
        parts.append(last.select(F.lit(name).alias("graph"), "*"))
    return union(parts)


ABLATIONS = {
    "default": {},
    "hubs_by_least_local_cost": {"hub_eval": "local_min"},
    "labels_only_swap": {"swap_mode": "labels"},
    "records_swap": {"swap_mode": "module"},
    "records_without_suppression": {"swap_mode": "module", "dedupe": False},
    "all_moves_taken": {"accept": "all"},
    "one_local_sweep": {"local_sweeps": 1},
    "no_label_rule": {"guard": "none"},
    "singleton_rule": {"guard": "singleton_min"},
}


#: Ablations at once, after the first.
AT_ONCE = 4


def x12_ablation(spark: SparkSession, sf_dir: str, name: str = "blocks", variants: Sequence[str] = tuple(ABLATIONS)) -> DataFrame:
    """(graph, variant, codelength, nmi, sweeps, oscillated): variants of the distributed run, against the known groups.

    All are run to their end, on one placement as far as they share it; those after the first at once, since none is timed and a
    round's jobs leave cores idle.
    """
    g, known = graph(spark, sf_dir, name), save(workloads.truth(name, spark, sf_dir), "truth")
    laid: dict[tuple, Layout] = {}

    def row(v: str) -> DataFrame:
        r = run_distributed(g, p=8, laid=laid, **ABLATIONS[v])
        return quality.measures(known, r.assign).select(F.lit(name).alias("graph"), F.lit(v).alias("variant"), F.lit(r.codelength).alias("codelength"), "nmi", F.lit(r.trace.count()).alias("sweeps"), F.lit(r.oscillated).alias("oscillated"))

    parts = [row(v) for v in variants[:1]]
    with ThreadPoolExecutor(AT_ONCE) as pool:
        parts += pool.map(inheritable_thread_target(spark)(row), variants[1:])
    for lay in laid.values():
        lay.free()
    return union(parts)


def baselines_report(spark: SparkSession, sf_dir: str, name: str = "blocks", rounds: int = 5) -> DataFrame:
    """(graph, method, codelength, modules): label voting by count and by flow after some synchronous rounds."""
    g = graph(spark, sf_dir, name)
    parts = []
    for method, step in (("majority_vote", majority_vote), ("max_flow", max_flow)):
        a = singletons(g)
        for _ in range(rounds):
            a = save(step(g, a), "votes")
        parts.append(expanded(g, module_stats(g, a)).select(F.lit(name).alias("graph"), F.lit(method).alias("method"), "codelength", "modules"))
    return union(parts)
