import pytest
from pyspark.sql import functions as F

from flowcluster.operators import cost, quality, swap
from flowcluster.operators import graph as G
from flowcluster.operators import partition as P
from flowcluster.plans.distributed import run_distributed
from flowcluster.sources import workloads


def build(spark, pairs):
    return G.build(spark.createDataFrame([(a, b, 1) for a, b in pairs], "src long, dst long, w long"))


def column(df, name):
    return [r[name] for r in df.orderBy("part").collect()]


def test_a_hub_on_three_parts(spark):
    g = build(spark, [(1, i) for i in (0, *range(2, 9))])
    assert column(cost.workload(P.one_d(g, 3)), "arcs") == [3, 10, 3]
    assert column(cost.ghosts(P.one_d(g, 3)), "ghosts") == [1, 6, 1]
    d = P.delegate(g, 3, d_high=5)
    assert column(cost.workload(d), "arcs") == [6, 4, 6]
    assert column(cost.ghosts(d), "ghosts") == [0, 0, 0]


def test_rebalancing_moves_one_hub_arc(spark):
    pairs = "0-1 0-2 0-4 0-8 1-5 1-6 1-8 2-3 2-4 2-5 2-7 3-5 3-8 5-8".split()
    g = build(spark, [tuple(map(int, p.split("-"))) for p in pairs])
    assert [r["v"] for r in P.hubs(g, 5).collect()] == [2] and P.hubs(g, 5, strict=True).isEmpty()
    assert column(cost.workload(P.one_d(g, 2)), "arcs") == [16, 12]
    before, after = (P.delegate(g, 2, d_high=5, rebalance=r) for r in (False, True))
    assert column(cost.workload(before), "arcs") == [13, 15]
    assert column(cost.workload(after), "arcs") == [14, 14]
    assert column(cost.ghosts(P.one_d(g, 2)), "ghosts") == [4, 4] and column(cost.ghosts(before), "ghosts") == [3, 3]


def test_records_are_counted_once(spark):
    pairs = [tuple(map(int, p.split("-"))) for p in "0-3 1-2 2-3 3-5 4-5 5-6 5-8 6-7 7-8".split()]
    part = {0: 0, 1: 0, 2: 0, 3: 0, 4: 1, 5: 1, 6: 2, 7: 2, 8: 2}
    module = {0: 0, 3: 0, 1: 1, 2: 1, 4: 4, 5: 4, 6: 6, 7: 6, 8: 6}
    # ids whose remainder by 3 is the part
    name = {v: v * 3 + part[v] for v in part}
    g = build(spark, [(name[a], name[b]) for a, b in pairs])
    a = spark.createDataFrame([(name[v], name[m]) for v, m in module.items()], "v long, module long")
    parted = P.one_d(g, 3)
    stats, ways = swap.local_stats(g, parted, a), P.routes(parted)
    told = swap.messages(stats, ways, a)
    view = lambda dedupe: {r["module"]: (r["flow"], r["exit"], r["members"]) for r in swap.views(stats, told, dedupe=dedupe).where("part = 1").collect()}
    assert view(True)[name[6]] == (6, 2, 3)
    assert view(False)[name[6]] == (12, 4, 6)
    assert view(True)[name[0]] == (4, 2, 2)
    firsts = sorted(map(tuple, swap.first_messages(stats, ways, a).drop("is_sent").collect()))
    assert firsts == sorted(map(tuple, told.where("not is_sent").drop("v", "is_sent").collect()))


@pytest.mark.parametrize("name, p, one_d, before, after", [("geo", 8, None, None, None)])
def test_loads_add_up_and_hubs_are_no_ghosts(spark, sf, name, p, one_d, before, after):
    g = G.build(workloads.GRAPHS[name](spark, sf))
    m = g.arcs.count()
    for way in (P.one_d(g, p), P.one_d(g, p, scheme="hash"), P.one_d(g, p, scheme="block"), P.delegate(g, p, rebalance=False), P.delegate(g, p)):
        assert sum(column(cost.workload(way), "arcs")) == m
        assert P.ghosts(way).join(way.hubs, "v").isEmpty()
    assert max(column(cost.workload(P.delegate(g, p)), "arcs")) <= -(-m // p)


@pytest.mark.parametrize("scheme", P.SCHEMES)
def test_every_scheme_gives_each_part_whole_vertices(spark, sf, scheme):
    from flowcluster.operators import local

    g = G.build(workloads.blocks(spark, sf))
    way = P.one_d(g, 4, scheme=scheme)
    rows = way.arcs.select("part", "src", "dst").collect()
    owners = {r["v"]: r["o"] for r in g.vertices.select("v", way.owner("v").alias("o")).collect()}
    assert all(owners[r["src"]] == r["part"] for r in rows) and len(set(owners.values())) == 4
    want = {(r["part"], r["dst"]) for r in rows if owners[r["dst"]] != r["part"]}
    assert {tuple(r) for r in P.ghosts(way).collect()} == want
    lay = local.layout(g, way)
    modules = {r["module"]: tuple(r)[1:] for r in local.shares(lay, G.singletons(g)).groupBy("module").agg(*[F.sum(c) for c in ("flow", "exit", "members")]).collect()}
    assert modules == {r["v"]: (r["flow"], r["strength"], 1) for r in g.vertices.collect()}
    if scheme == "block":
        assert run_distributed(g, p=4, partitioning="one_d", scheme=scheme).codelength < 5.8


def test_unknown_placement_is_an_error(spark):
    with pytest.raises(ValueError, match="placement"):
        P.owner("v", 2, "ring")


def test_a_partition_has_a_greatest_size(spark, monkeypatch):
    from flowcluster.operators import local

    monkeypatch.setattr(local, "MAX_ARCS", 3)
    with pytest.raises(Exception, match="raise p"):
        run_distributed(build(spark, [(0, i) for i in range(1, 6)]), p=1)


def test_flat_degrees_have_no_hubs(spark):
    g = build(spark, [(i, (i + 1) % 12) for i in range(12)])
    a, b = P.delegate(g, 4), P.one_d(g, 4)
    assert a.hubs.isEmpty() and column(cost.workload(a), "arcs") == column(cost.workload(b), "arcs")


def test_known_measures(spark):
    a = spark.createDataFrame([(i, int(x)) for i, x in enumerate("000111")], "v long, module long")
    b = spark.createDataFrame([(i, int(x)) for i, x in enumerate("001111")], "v long, module long")
    want = {"nmi": 0.478703971, "nmi_max": 0.459147917, "nmi_sqrt": 0.479138767, "f_pair": 0.615384615, "jaccard": 0.444444444, "f_match": 0.828571429, "jaccard_match": 0.708333333}
    assert quality.measures(a, b).first().asDict() == pytest.approx(want)
    assert quality.measures(a, a).first()["nmi"] == pytest.approx(1)
    one = a.withColumn("module", F.lit(0))
    assert quality.measures(one, one).first()["nmi"] == 1 and quality.measures(a, one).first()["nmi"] == 0


def test_one_partition_has_no_borders_and_finds_the_cliques(spark):
    g = build(spark, [(a, b) for c in (0, 4) for a in range(c, c + 4) for b in range(a + 1, c + 4)] + [(3, 4)])
    r = run_distributed(g, p=1, partitioning="one_d")
    assert r.codelength == pytest.approx(2.464485108)
    for way in ({"d_high": 4, "swap_mode": "module"}, {"preset": "paper"}):
        assert run_distributed(g, p=2, **way).codelength <= G.one_module_length(g) + 1e-9
    assert run_distributed(g, p=2).codelength == pytest.approx(2.464485108)


def test_a_run_goes_on_behind_saved_levels(spark, sf, tmp_path):
    import shutil

    from flowcluster.plans.sequential import run_sequential

    g = G.build(workloads.blocks(spark, sf))
    for name, run in (("d", lambda folder: run_distributed(g, p=4, folder=folder)), ("s", lambda folder: run_sequential(g, folder=folder))):
        folder = f"{tmp_path}/{name}"
        whole = run(folder)
        kept = sorted(int(x.name) for x in (tmp_path / name).iterdir())
        assert len(kept) >= 2
        shutil.rmtree(f"{folder}/{kept[-1]}/facts")  # as if the run had ended inside the last level
        again = run(folder)
        assert again.codelength == pytest.approx(whole.codelength, abs=1e-9) and again.levels == whole.levels
        assert again.assign.exceptAll(whole.assign).isEmpty()
        assert run(folder).assign.exceptAll(whole.assign).isEmpty()  # nothing is left to do


def test_sequential_runs_have_no_bound_and_read_arcs_in_batches(spark, sf, monkeypatch):
    from flowcluster.plans import sequential

    g = G.build(workloads.blocks(spark, sf))
    whole = sequential.run_sequential(g)
    monkeypatch.setattr(sequential, "MAX_ARCS", 3, raising=False)
    monkeypatch.setattr(sequential, "STEP", 7)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "5")
    try:
        parts = sequential.run_sequential(g)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert parts.levels == whole.levels and parts.assign.exceptAll(whole.assign).isEmpty()
    assert G.expanded(g, G.module_stats(g, parts.assign)).first()["codelength"] == pytest.approx(parts.codelength, abs=1e-9)


def test_given_partitions_are_as_many_as_the_arcs_call_for(spark, sf, monkeypatch):
    from flowcluster.operators import local

    g = G.build(workloads.blocks(spark, sf))
    monkeypatch.setattr(local, "ARCS", 300)
    monkeypatch.setattr(local, "MAX_ARCS", 600)
    assert local.parts_for(g, 1_446, 2) == 5 and local.parts_for(g, 1_446, 8) == 8
    found = run_distributed(g, p=2)
    assert G.expanded(g, G.module_stats(g, found.assign)).first()["codelength"] == pytest.approx(found.codelength, abs=1e-9)
