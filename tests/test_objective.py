import random

import numpy as np
import pytest
from oracle import brute_force, codelength
from pyspark.sql import functions as F

from flowcluster.functions.objective import move_cost_of
from flowcluster.operators import graph as G
from flowcluster.operators import moves
from flowcluster.plans.bulk import run_bulk
from flowcluster.plans.distributed import run_distributed
from flowcluster.plans.sequential import run_sequential

TRIANGLES = [(0, 1), (0, 2), (1, 2), (3, 4), (3, 5), (4, 5), (2, 3)]
CLIQUES = [(a, b) for c in (0, 4) for a in range(c, c + 4) for b in range(a + 1, c + 4)] + [(3, 4)]
STAR = [(0, i) for i in range(1, 6)]
PATH = [(i, i + 1) for i in range(5)]


def links_of(spark, pairs, w=1):
    return spark.createDataFrame([(a, b, w) for a, b in pairs], "src long, dst long, w long")


def length(g, spark, module):
    a = spark.createDataFrame(list(module.items()), "v long, module long")
    return G.expanded(g, G.module_stats(g, a)).first()["codelength"]


def groups(assign):
    out = {}
    for v, m in assign.select("v", "module").collect():
        out.setdefault(m, []).append(v)
    return sorted(map(sorted, out.values()))


def test_toy_lengths(spark):
    g = G.build(links_of(spark, [(0, 1)]))
    assert length(g, spark, {0: 0, 1: 1}) == pytest.approx(3)
    assert length(g, spark, {0: 0, 1: 0}) == pytest.approx(1)
    assert length(g, spark, {0: 1, 1: 0}) == pytest.approx(3)
    g = G.build(links_of(spark, TRIANGLES))
    assert g.node_entropy == pytest.approx(2.556656707)
    assert G.singleton_length(g) == pytest.approx(4.556656707)
    two = spark.createDataFrame([(v, v // 3) for v in range(6)], "v long, module long")
    row = G.entropy_form(g, two).first()
    assert (row["index_bits"], row["module_bits"], row["codelength"]) == (pytest.approx(0.142857143), pytest.approx(2.177873214), pytest.approx(2.320730357))


def test_first_moves_of_two_triangles(spark):
    g = G.build(links_of(spark, TRIANGLES))
    a = G.singletons(g)
    m = G.module_stats(g, a)
    found = {(r["v"], r["module_to"]): r["delta"] for r in moves.candidates(g, a, m, m.agg(F.sum("exit")).first()[0]).collect()}
    assert found[0, 1] == pytest.approx(-0.483831707)
    assert found[0, 2] == pytest.approx(-0.413799565)
    assert found[2, 3] == pytest.approx(-0.361724139)


@pytest.mark.parametrize("pairs, best", [(TRIANGLES, 2.320730357), (CLIQUES, 2.464485108), (STAR, 2.160964047), (PATH, 2.501955001)])
def test_runs_reach_the_optimum_of_toys(spark, pairs, best):
    want, _ = brute_force([(a, b, 1) for a, b in pairs])
    assert want == pytest.approx(best)
    g = G.build(links_of(spark, pairs))
    r = run_sequential(g)
    assert r.codelength == pytest.approx(codelength([(a, b, 1) for a, b in pairs], dict(r.assign.select("v", "module").collect())))
    b = run_bulk(g)
    assert want - 1e-9 <= b.codelength <= want + 0.12
    assert b.codelength == pytest.approx(length(g, spark, dict(b.assign.select("v", "module").collect())))


def test_move_cost_equals_the_difference_of_lengths(spark):
    rng = random.Random(3)
    for _ in range(200):
        n = rng.randrange(3, 8)
        links = [(a, b, rng.randrange(1, 9)) for a in range(n) for b in range(a) if rng.random() < 0.7] or [(1, 0, 1)]
        names = sorted({v for a, b, _ in links for v in (a, b)})
        module = {v: rng.choice(names) for v in names}
        u, to = rng.choice(names), module[rng.choice(names)]
        if to == module[u]:
            continue
        w = 2 * sum(x for *_, x in links)
        arcs = [(a, b, x) for a, b, x in links] + [(b, a, x) for a, b, x in links]
        flow = {m: sum(x for a, _, x in arcs if module[a] == m) for m in names}
        leave = {m: sum(x for a, b, x in arcs if module[a] == m != module[b]) for m in names}
        mine = [(b, x) for a, b, x in arcs if a == u]
        to_m = lambda m: sum(x for b, x in mine if module[b] == m)
        s = sum(x for _, x in mine)
        d = move_cost_of(s, s, to_m(module[u]), to_m(to), leave[module[u]], flow[module[u]], leave[to], flow[to], sum(leave.values()), w)
        assert d == pytest.approx(codelength(links, module | {u: to}) - codelength(links, module), abs=1e-9)


def test_kernel_costs_and_sums(spark):
    import numpy as np

    from flowcluster.operators.kernel import Moves

    rng = random.Random(5)
    for _ in range(40):
        n = rng.randrange(4, 12)
        links = [(a, b, rng.randrange(1, 9)) for a in range(n) for b in range(a) if rng.random() < 0.6] + [(a + 1, a, 1) for a in range(n - 1)]
        arcs = np.array([(a, b, w) for a, b, w in links] + [(b, a, w) for a, b, w in links])
        module = {v: rng.randrange(4) for v in range(n)}
        strength = np.bincount(arcs[:, 0], weights=arcs[:, 2], minlength=n).astype(int)

        def sums():
            flow = {m: sum(int(strength[v]) for v in module if module[v] == m) for m in set(module.values())}  # noqa: B023
            leave = {m: sum(int(w) for a, b, w in arcs.tolist() if module[a] == m != module[b]) for m in flow}  # noqa: B023
            return {m: [flow[m], leave[m], sum(x == m for x in module.values())] for m in flow}  # noqa: B023

        now = sums()
        held = Moves(np.arange(n), arcs[:, 0], arcs[:, 1], arcs[:, 2], strength, strength, np.array([module[v] for v in range(n)]), np.arange(n), now, sum(x[1] for x in now.values()), int(strength.sum()))
        for _ in range(10):
            i = rng.randrange(n)
            weights = held.weights(i)
            costs = {m: codelength(links, module | {i: m}) - codelength(links, module) for m in weights if m != module[i]}
            to, d = held.best(i, weights)
            assert d == pytest.approx(min([0.0, *costs.values()]), abs=1e-9) and (to == module[i] or d == pytest.approx(costs[to], abs=1e-9))
            if costs:
                to = rng.choice(sorted(costs))
                held.move(i, to, weights)
                module[i] = to
                assert {m: z[:3] for m, z in held.sums.items() if z[2]} == sums()


@pytest.mark.parametrize("name", ["geo", "copurchase"])
def test_no_run_ends_above_one_module(spark, sf, name):
    from flowcluster.sources import workloads

    g = G.build(workloads.GRAPHS[name](spark, sf))
    found = [run_sequential(g), run_distributed(g, p=4)]
    assert all(r.codelength <= G.one_module_length(g) + 1e-9 for r in found)
    for r in found:
        assert r.codelength == pytest.approx(G.expanded(g, G.module_stats(g, r.assign)).first()["codelength"], abs=1e-9)
    assert found[1].codelength <= 1.02 * found[0].codelength


def test_directed_flow(spark):
    ring = [(i, (i + 1) % 4) for i in range(4)]
    links = links_of(spark, [*ring, *[(a + 4, b + 4) for a, b in ring], (0, 4), (4, 0)])
    g = G.directed(links, tol=0.1)
    p = {r["v"]: r["flow"] / g.total for r in g.vertices.collect()}
    assert sum(p.values()) == pytest.approx(1) and p[0] > p[2]
    # of the flow between 0 and 4 half the sum of both directions leaves either ring
    crossing = (p[0] / 2 + p[4] / 2) / 2
    two = spark.createDataFrame([(v, v // 4) for v in range(8)], "v long, module long")
    assert [r["exit"] / g.total for r in G.module_stats(g, two).collect()] == pytest.approx([crossing] * 2, abs=1e-6)


def test_singletons_cost_two_bits_more_and_weights_scale_out(spark):
    pairs = [(a, b) for a in range(9) for b in range(a) if (a * 7 + b * 3) % 4]
    g, g9 = G.build(links_of(spark, pairs)), G.build(links_of(spark, pairs, 1000))
    assert G.singleton_length(g) == pytest.approx(g.node_entropy + 2)
    assert G.singleton_length(g9) == pytest.approx(G.singleton_length(g))
    assert groups(run_bulk(g).assign) == groups(run_bulk(g9).assign)


def test_cleaning(spark):
    rows = [(0, 1, 2), (1, 0, 3), (None, 1, 1), (1, None, 1), (1, 2, None), (1, 2, 0), (2, 2, 5), (2, 3, 1)]
    found = sorted(map(tuple, G.clean(spark.createDataFrame(rows, "src long, dst long, w long")).collect()))
    assert found == [(0, 1, 5), (2, 3, 1)]
    with pytest.raises(Exception, match="negative"):
        G.clean(spark.createDataFrame([(0, 1, -1)], "src long, dst long, w long")).collect()
    g = G.build(spark.createDataFrame([(2**62, -5, 1)], "src long, dst long, w long"), vertices=spark.createDataFrame([(7,)], "v long"))
    assert {r["v"]: r["flow"] for r in g.vertices.collect()} == {2**62: 1, -5: 1, 7: 0}
    assert dict(run_bulk(g).assign.select("v", "module").collect()) == {2**62: -5, -5: -5, 7: 7}


def test_empty_graph(spark):
    g = G.build(spark.createDataFrame([], "src long, dst long, w long"))
    for run in (run_bulk, run_sequential, lambda x: run_distributed(x, p=2)):
        r = run(g)
        assert r.assign.count() == 0 and r.codelength == 0


def test_contraction_keeps_the_length(spark):
    g = G.build(links_of(spark, CLIQUES))
    a = spark.createDataFrame([(v, v // 2 * 2) for v in range(8)], "v long, module long")
    before = G.expanded(g, G.module_stats(g, a)).first()["codelength"]
    up = G.contract(g, a)
    after = G.expanded(up, G.module_stats(up, G.singletons(up))).first()["codelength"]
    assert after == pytest.approx(before) and up.vertices.count() == 4
    assert up.vertices.agg(F.sum("flow")).first()[0] == g.total


def test_bulk_never_raises_the_length_and_keeps_to_components(spark, sf):
    from flowcluster.operators.baselines import components
    from flowcluster.sources.workloads import talk

    links = talk(spark, sf)
    r = run_bulk(G.build(links))
    trace = [x["codelength"] for x in r.trace.orderBy("level", "sweep").collect()]
    assert trace == sorted(trace, reverse=True)
    both = r.assign.join(components(links), "v").groupBy("module").agg(F.countDistinct("component").alias("n"))
    assert both.where("n > 1").isEmpty()


@pytest.mark.parametrize("guarded", [False, True])
def test_vertices_of_many_arcs_move_as_others_do(monkeypatch, guarded):
    from flowcluster.operators import kernel

    rng = np.random.default_rng(4)
    n, m = 300, 9000
    a = rng.integers(0, n, m)
    b = np.where(rng.random(m) < 0.7, a // 20 * 20 + rng.integers(0, 20, m), rng.integers(0, n, m)) % n
    key, w = np.unique(np.minimum(a, b)[a != b] * n + np.maximum(a, b)[a != b], return_counts=True)
    src, dst, w = np.concatenate([key // n, key % n]), np.concatenate([key % n, key // n]), np.concatenate([w, w])
    strength = np.bincount(src, w, n).astype(np.int64)
    order, found = rng.permutation(n).tolist(), []
    for many in (1 << 30, 1, 60):
        monkeypatch.setattr(kernel, "MANY", many)
        held = kernel.Moves(np.arange(n), src, dst, w, strength, strength, np.arange(n), np.arange(n), {v: [s, s, 1] for v, s in enumerate(strength.tolist())}, int(strength.sum()), int(strength.sum()))
        now = held.sums
        held.settle(order, (lambda old, new: not (now[old][2] == 1 and now[new][2] == 1) or new < old) if guarded else None)
        found.append((held.at, held.total_exit, {k: z[:4] for k, z in now.items()}))
    assert found[0] == found[1] == found[2] and 1 < len(set(found[0][0])) < n


@pytest.mark.parametrize("guard", ["none", "singleton_min", "boundary_min"])
def test_hubs_move_by_all_shares_of_their_arcs(spark, sf, guard):
    """A hub's shares from several partitions add up; its best move is that of the bulk run's candidates."""
    from flowcluster.operators import local, moves, partition
    from flowcluster.plans import distributed
    from flowcluster.sources import workloads

    g = G.build(workloads.blocks(spark, sf))
    a = G.from_labels(g, g.vertices.selectExpr("v", "v % 60 AS label"))
    modules = G.module_stats(g, a)
    total_exit = modules.agg(F.sum("exit")).first()[0]
    parted = partition.delegate(g, 4, d_high=11)
    told = local.cluster(local.layout(g, parted), a, modules, total_exit, g.total, guard=guard, sweeps=0, seed=0, sweep=0, hub_eval="global_sum")
    found = {tuple(r) for r in distributed.hub_moves(told, total_exit, g.total, guard, 3).collect()}
    best = moves.best(moves.candidates(g, a, modules, total_exit).join(parted.hubs.select("v"), "v"), guard=guard)
    assert found == {tuple(r) for r in best.select("v", "module_to").collect()} and len(found) > 20
