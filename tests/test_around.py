import time
from types import SimpleNamespace

import numpy as np
import pytest
from pyspark.sql import functions as F

from flowcluster.operators import baselines, relops, skew
from flowcluster.operators import graph as G
from flowcluster.sources import tables, workloads
from flowcluster.streaming import links as stream


def test_hub_join_equals_join(spark):
    left = spark.range(1000).select((F.col("id") % 7).alias("k"), F.col("id").alias("x"))
    right = spark.range(7).select(F.col("id").alias("k"), (F.col("id") * 2).alias("y"))
    hubs = spark.createDataFrame([(0,), (3,)], "k long")
    a, b = skew.hub_join(left, right, "k", hubs).select("k", "x", "y"), left.join(right, "k").select("k", "x", "y")
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_edge_lists(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# comment\n1 2\n2\t3 5\n\n")
    assert sorted(map(tuple, tables.edge_text(spark, str(tmp_path / "e.txt")).collect())) == [(1, 2, 1), (2, 3, 5)]
    links = spark.createDataFrame([(1, 2, 4)], "src long, dst long, w long")
    for fmt in ("parquet", "orc", "json", "csv"):
        tables.write(links, f"{tmp_path}/{fmt}", fmt)
        assert [tuple(r) for r in tables.edges(spark, f"{tmp_path}/{fmt}", fmt).collect()] == [(1, 2, 4)]


def test_powerlaw_is_reproducible_and_skewed(spark):
    a, b = (workloads.powerlaw(spark, 2000, 500, seed=s) for s in (1, 1))
    assert a.exceptAll(b).isEmpty()
    d = [r["deg"] for r in G.degrees(G.arcs_of(a)).collect()]
    assert max(d) > 4 * sum(d) / len(d)


def test_components_of_a_long_path(spark):
    links = spark.range(60).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    assert {r["component"] for r in baselines.components(links).collect()} == {0}


def test_asof(spark):
    e = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "v long, ts long")
    s = spark.createDataFrame([(1, 3, 7), (1, 5, 8)], "v long, snapshot_ts long, module long")
    assert sorted(map(tuple, relops.asof_module(e, s).collect()), key=str) == [(1, 1, None), (1, 5, 8), (2, 9, None)]


def test_next_in_order_crosses_ranges(spark):
    rows = spark.createDataFrame([(k, k + 1) for k in (0, 5, 70_000, 200_000)], "k long, v long")
    assert [r["next_value"] for r in workloads.next_in_order(rows, "k", "v").orderBy("k").collect()] == [6, 70_001, 200_001, None]


def test_directed_rates(spark):
    arcs = spark.createDataFrame([(0, 1, 1), (1, 2, 1), (2, 0, 1), (2, 3, 1)], "src long, dst long, w long")
    p = {r["v"]: r["p"] for r in G.directed_rates(arcs).collect()}
    assert sum(p.values()) == pytest.approx(1) and p[2] > p[3]


def test_late_rows_are_dropped(spark, tmp_path):
    rows = spark.sql("SELECT id AS event_id, timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, id) AS ts, 1L AS user_id, 'x' AS event_type, 0D AS value, '' AS props FROM range(10)")
    rows.coalesce(1).write.parquet(f"{tmp_path}/e/a")
    found = stream.to_memory(stream.window_counts(stream.events(spark, f"{tmp_path}/e/a"), late="1 hour"), "late_test")
    assert found.agg(F.sum("n")).first()[0] == 8  # windows still open at the end are not put out


def test_vector_labels_are_unrelated(spark, sf):
    from flowcluster.operators.quality import measures

    v = spark.read.parquet(f"{sf}/embeddings.parquet")
    row = measures(v.select(F.col("vec_id").alias("v"), F.col("label").alias("module")), v.select(F.col("vec_id").alias("v"), (F.col("vec_id") % 10).alias("module"))).first()
    assert row["nmi"] < 0.1


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_bulk_moves_stay_in_the_jvm_and_scans_are_pruned(spark, sf):
    from flowcluster.operators import moves

    g = G.build(workloads.blocks(spark, sf))
    a = G.singletons(g)
    m = G.module_stats(g, a)
    plan = plan_of(moves.best(moves.candidates(g, a, m, 1)))
    assert "Python" not in plan and "Pandas" not in plan and "Cartesian" not in plan
    scan = plan_of(workloads.trade(spark, sf))
    assert "l_quantity" not in scan and "o_totalprice" not in scan


def test_sql_surface(spark):
    from flowcluster.functions import sqlapi

    sqlapi.register(spark)
    row = spark.sql("SELECT xlogx(8D) AS a, xlogx(0D) AS b, round(move_cost(2, 2, 0, 1, 2, 2, 2, 2, 14, 14), 9) AS c").first()
    assert (row["a"], row["b"], row["c"]) == (24, 0, -0.483831707)
    spark.createDataFrame([(0, 1, 1), (1, 2, 1), (0, 2, 1), (7, 8, 1), (None, 1, 1), (3, 3, 1)], "src long, dst long, w long").createOrReplaceTempView("toy_links")
    found = dict(map(tuple, spark.sql("SELECT * FROM clusters(TABLE(SELECT *, src DIV 5 AS part FROM toy_links) PARTITION BY part)").collect()))
    assert found == {0: 0, 1: 0, 2: 0, 7: 7, 8: 7}
    assert spark.sql("SELECT entropy_bits(x) AS h FROM VALUES (1D), (1D), (0D), (2D) t(x)").first()["h"] == pytest.approx(1.5)


def test_knn_blocks_agree(spark, sf):
    a, b = (workloads.knn(spark, sf, k=3, block=n) for n in (10_000, 64))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty() and a.count() > 500


def test_neighbours_by_planes(spark, tmp_path):
    rng = np.random.default_rng(4)
    x = np.repeat(rng.standard_normal((40, 16)), 12, axis=0) + 0.15 * rng.standard_normal((480, 16))
    spark.createDataFrame([(i, v) for i, v in enumerate(x.tolist())], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    a, b = ({(r["src"], r["dst"]) for r in workloads.knn(spark, str(tmp_path), k=5, block=100, planes=n).collect()} for n in (0, 4))
    assert len(a & b) >= 0.9 * len(a)


def test_hot_groups_in_blocks(spark):
    rows = spark.range(60).select((F.col("id") % 2).alias("k"), (F.col("id") % 41).alias("x"))
    a, b = ({tuple(r) for r in workloads.pairs_within(rows, ["k"], "x", block=n).collect()} for n in (1000, 4))
    assert a == b and len(a) > 400


@pytest.mark.parametrize("block, cells", [(8192, 1 << 22), (7, 50), (3, 1)])
def test_pairs_are_counted_in_blocks(spark, monkeypatch, block, cells):
    rows = spark.range(400).selectExpr("id % 3 AS k", "if(id % 50 = 9, null, id * id % 41) AS x", "if(id % 70 = 3, null, id % 5) AS h")
    want = {tuple(r) for r in workloads.pairs_within(rows, ["k", "h"], "x").collect()}
    monkeypatch.setattr(workloads, "CELLS", cells)
    monkeypatch.setattr(workloads, "pairs_within", None)
    found = workloads.pairs_of_blocks(rows, ["k", "h"], "x", block=block)
    got = [tuple(r) for r in found.collect()]
    assert set(got) == want and len(got) == len(want) > 200
    assert "least(" not in plan_of(found)


def test_pairs_far_fewer_than_the_matrix_are_joined(spark, monkeypatch):
    rows = spark.range(200).selectExpr("id div 2 AS k", "id AS x")
    monkeypatch.setattr(workloads, "_counted", None)
    assert {tuple(r) for r in workloads.pairs_of_blocks(rows, ["k"], "x").collect()} == {(2 * i, 2 * i + 1, 1) for i in range(100)}


def test_links_of_coactive_users_shuffle_no_pairs(spark, tmp_path):
    from flowcluster import catalog

    assert "least(" not in plan_of(catalog.queries()["links_coactive"](spark, coactive_toy(spark, tmp_path)))


def test_sampled_arcs_are_among_the_drawn(spark, sf):
    g = G.build(workloads.geo(spark, sf))
    a, b = (relops.sample_subgraph(g, 0.5, seed=3) for _ in range(2))
    n = a.count()
    assert 0 < n < g.arcs.count() and a.exceptAll(b).isEmpty() and relops.sample_subgraph(g, 1.0).count() == g.arcs.count()


def test_scratch_needs_a_shared_folder_on_a_cluster():
    from flowcluster.sources import state

    def session(master):
        return SimpleNamespace(conf=SimpleNamespace(get=lambda *a: None), sparkContext=SimpleNamespace(master=master))

    assert state.root(session("local[4]")).startswith("file:")
    for master in ("spark://host:7077", "yarn", "local-cluster[3,2,1024]"):
        with pytest.raises(ValueError, match="checkpoint"):
            state.root(session(master))


def test_reclustering_takes_new_links(spark, tmp_path):
    from flowcluster.plans.bulk import run_bulk

    cliques = [(a, b, 1) for c in (0, 4) for a in range(c, c + 4) for b in range(a + 1, c + 4)]
    for i, links in enumerate((cliques[:6], cliques[6:] + [(3, 4, 1)])):
        spark.createDataFrame(links, "src long, dst long, w long").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        rows = spark.readStream.schema("src long, dst long, w long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
        stream.recluster(rows, str(tmp_path), lambda g, start: run_bulk(g, start=start)).awaitTermination()
        found = dict(map(tuple, spark.read.parquet(f"{tmp_path}/modules-{i}").select("v", "module").collect()))
        assert set(found) == set(range(4 * (i + 1)))
        assert all((found[a] == found[b]) == (a // 4 == b // 4) for a in found for b in found)  # a module may have any member's name
    assert spark.read.parquet(f"{tmp_path}/links-1").count() == 13


def test_entry(spark):
    import __spark_entry__ as entry

    out = entry.entry(spark)
    assert out.columns == ["v", "module"] and out.count() == 150
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_near_duplicates_of_common_text(spark, tmp_path):
    base = [f"w{i}" for i in range(40)]
    texts = [" ".join(base)] * 205 + [" ".join([*base, *(f"x{i}-{d}" for i in range(10 + d))]) for d in range(12)] + ["", "a b", "A  b", None]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    sets = []
    for t in texts:
        w = t.lower().split() if t else [""]
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if t is not None else set())
    want = set()
    for a in range(len(sets)):
        for b in range(a + 1, len(sets)):
            k = len(sets[a] & sets[b])
            if k and 2 * k >= len(sets[a] | sets[b]):
                want.add((a, b, 100 * k // len(sets[a] | sets[b])))
    assert {tuple(r) for r in workloads.neardup(spark, str(tmp_path)).collect()} == want and len(want) > 20_000


def test_registered_distributed_runs_are_not_cut_short(monkeypatch):
    from flowcluster import catalog
    from flowcluster.plans import distributed, experiments

    seen = []

    class Seen(Exception):
        pass

    def run(g, **options):
        seen.append(options)
        raise Seen

    monkeypatch.setattr(distributed, "run_distributed", run)
    monkeypatch.setattr(experiments, "run_distributed", run)
    monkeypatch.setattr(experiments, "graph", lambda *a: None)
    monkeypatch.setattr(experiments, "save", lambda *a: None)
    monkeypatch.setattr(workloads, "truth", lambda *a: None)
    spark = SimpleNamespace(sparkContext=SimpleNamespace(applicationId="none"), createDataFrame=None)
    calls = [lambda n=n: catalog.queries()[n](spark, "") for n in ("distributed_blocks", "distributed_1d_blocks", "distributed_local_min_trade", "x6_breakdown", "x7_scaling", "x8_efficiency", "x12_ablation")]
    calls += [lambda m=m: experiments.METHODS[m](None) for m in ("distributed", "distributed_1d")]
    for call in calls:
        with pytest.raises(Seen):
            call()
    assert len(seen) == 9 and not any({"max_sweeps", "max_levels"} & set(o) for o in seen)


@pytest.mark.parametrize("name", ["stream_assign", "stream_sessions", "stream_coactive_links"])
def test_streams_leave_no_rows_in_the_driver(spark, sf, name, monkeypatch):
    from pyspark.sql.streaming import DataStreamWriter

    from flowcluster import catalog

    into, sinks = DataStreamWriter.format, []
    monkeypatch.setattr(DataStreamWriter, "format", lambda self, source: sinks.append(source) or into(self, source))
    assert not catalog.queries()[name](spark, sf).isEmpty() and "memory" not in sinks


def test_streamed_tables_equal_the_memory_sink(spark, tmp_path):
    rows = spark.range(50).selectExpr("id AS event_id", "timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, id) AS ts", "id % 3 AS user_id", "'x' AS event_type", "0D AS value", "'' AS props")
    rows.repartition(3).write.parquet(f"{tmp_path}/e")
    for n, mode in enumerate(("complete", "append")):
        a = stream.to_table(stream.sessions(stream.events(spark, f"{tmp_path}/e", files_per_trigger=1), "70 minutes", "30 days"), mode)
        b = stream.to_memory(stream.sessions(stream.events(spark, f"{tmp_path}/e", files_per_trigger=1), "70 minutes", "30 days"), f"kept_{n}", mode)
        assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    assert a.columns == b.columns and a.isEmpty()  # all sessions are still open: nothing was put out


def test_streamed_links_over_batches(spark, tmp_path, monkeypatch):
    """A batch for each file: new users meet those of batches before once, and events of an hour that an earlier batch's watermark passed are dropped."""
    made = "event_id long, user_id long, event_type string, at string"
    batches = [
        [(1, 5, "a", "00:10:00"), (2, 3, "a", "00:20:00"), (3, 3, "a", "00:59:59"), (4, 4, "b", "00:00:00"), (5, None, "a", "00:10:00"), (6, 9, None, "00:10:00")],
        [(7, 1, "a", "00:30:00"), (8, 5, "a", "00:40:00"), (9, 8, "a", "01:00:00"), (10, 7, "b", "00:05:00")],
        [(11, 9, "a", "00:00:01"), (12, 8, "b", "09:00:00")],
        [(13, 2, "a", "00:15:00"), (14, 6, "b", "09:30:00"), (15, 2, "a", "09:30:00")],
        [(16, 12, "a", "00:15:00"), (17, 11, "b", "00:30:00"), (18, 7, "b", "09:30:00")],
    ]
    for rows in batches:
        spark.createDataFrame(rows, made).selectExpr("event_id", "to_timestamp_ntz('2024-01-01 ' || at) AS ts", "user_id", "event_type", "0D AS value", "'' AS props").coalesce(1).write.mode("append").parquet(f"{tmp_path}/e")
        time.sleep(1.1)
    for piece in (512, 2):
        monkeypatch.setattr(stream, "PIECE", piece)
        groups = stream.to_table(stream.coactive_groups(stream.events(spark, f"{tmp_path}/e", files_per_trigger=1)))
        found = stream.links_of_groups(groups).selectExpr("hour(hour) AS h", "event_type", "src", "dst")
        got = sorted(map(tuple, found.collect()))
        alike = [(0, "a", x, y) for x in (1, 2, 3, 5, 9) for y in (1, 2, 3, 5, 9) if x < y]
        assert got == sorted(alike + [(0, "b", 4, 7), (9, "b", 6, 7), (9, "b", 6, 8), (9, "b", 7, 8)])
    whole = stream.to_table(stream.coactive_links(stream.events(spark, f"{tmp_path}/e", files_per_trigger=1)))
    assert sorted(map(tuple, whole.selectExpr("hour(hour) AS h", "event_type", "src", "dst").collect())) == got


def test_streamed_links_are_kept_as_groups(spark, sf):
    """What a stream of links writes are its groups' users, no row for each pair."""
    from flowcluster import catalog

    plan = plan_of(catalog.queries()["stream_coactive_links"](spark, sf))
    assert "Generate" in plan and "users" in plan


def test_top_order_does_not_depend_on_the_order_of_rows(spark, tmp_path):
    from flowcluster import catalog

    nan = float("nan")
    orders = [(1, 7, 5.0), (2, 7, 9.0), (3, 7, 9.0), (4, 8, None), (5, 8, -1.0), (6, 9, None), (7, 9, None), (8, 10, 3.0), (9, 10, nan), (10, None, 1.0), (11, 99, 1.0)]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_totalprice double").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame([(7,), (8,), (9,), (10,), (11,), (None,)], "c_custkey long").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame([(1, 0), (1, 1)], "conv_id long, turn int").write.parquet(f"{tmp_path}/conversations.parquet")
    found = catalog.queries()["sql_lateral_top_order"](spark, str(tmp_path))
    assert sorted(map(tuple, found.collect())) == [(7, 2), (8, 5), (9, 6), (10, 9)]
    assert "row_number" not in plan_of(found)


def coactive_toy(spark, tmp_path):
    """Users 1, 11 and 21 are active alike, as are 2 and 12; 4 is alone in its group, and some events lack a field."""
    seen = [(u, h, k) for u in (1, 11, 21) for h, k in ((0, "a"), (1, "b"))] + [(u, 1, "b") for u in (2, 12)] + [(3, 0, "a"), (3, 5, "a"), (4, 7, "a"), (3, 0, "a"), (None, 0, "a"), (1, 0, None), (5, None, "a")]
    rows = spark.createDataFrame(seen, "user_id long, h int, event_type string")
    rows.selectExpr("monotonically_increasing_id() AS event_id", "timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, h) AS ts", "user_id", "event_type").write.parquet(f"{tmp_path}/events.parquet")
    return str(tmp_path)


def test_coactive_lengths_need_no_links(spark, tmp_path, monkeypatch):
    from flowcluster import catalog

    d = coactive_toy(spark, tmp_path)
    g = G.build(workloads.coactive(spark, d))
    want = {"singletons": G.singleton_length(g), "one_module": G.one_module_length(g)}
    monkeypatch.setattr(workloads, "pairs_within", None)
    for name, length in want.items():
        assert catalog.queries()[f"codelength_{name}_coactive"](spark, d).first()[0] == pytest.approx(length, abs=1e-9)


def test_classes_of_coactive_users_hold_every_link(spark, tmp_path):
    from flowcluster import catalog

    d = coactive_toy(spark, tmp_path)
    rows = catalog.queries()["links_coactive"](spark, d).collect()
    name = {r["dst"]: (r["src"], r["w"]) for r in rows if r["kind"] == "member"}
    links = {(r["src"], r["dst"]): r["w"] for r in rows if r["kind"] == "link"}
    assert {u: n for u, (n, _) in name.items()} == {1: 1, 11: 1, 21: 1, 2: 2, 12: 2, 3: 3, 4: 4} and len(links) == 2
    found = set()
    for a in name:
        for b in name:
            (x, w), (y, _) = name[a], name[b]
            w = w if x == y else links.get((min(x, y), max(x, y)))
            if a < b and w:
                found.add((a, b, w))
    assert found == {tuple(r) for r in workloads.coactive(spark, d).collect()}


@pytest.mark.parametrize("name", ["efficiency", "speedup"])
def test_time_formulas_read_a_table(spark, sf, name):
    from flowcluster import catalog

    found = catalog.queries()[name](spark, sf)
    assert "lineitem.parquet" in plan_of(found) and found.count() == 21


def test_classes_of_near_duplicates(spark, tmp_path):
    from flowcluster import catalog

    base = [f"w{i}" for i in range(40)]
    texts = [" ".join(base)] * 30 + [" ".join([*base, *(f"x{i}" for i in range(10))])] * 20 + ["far off"] * 2 + ["alone", None]
    d = str(tmp_path)
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(i, 1, i % 2) for i in range(54)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    rows = [tuple(r) for r in catalog.queries()["links_neardup"](spark, d).collect()]
    assert [r for r in rows if r[0] == "link"] == [("link", 0, 30, 78)]
    assert sorted(r[1:] for r in rows if r[0] == "member") == [*((0, i, 100) for i in range(30)), *((30, i, 100) for i in range(30, 50)), (50, 50, 100), (50, 51, 100), (52, 52, 100)]
    found = {tuple(r) for r in catalog.queries()["labels_by_near_duplicates"](spark, d).select("module", "n", "toxic", "quality").collect()}
    assert found == {(0, 50, 25, 50), (50, 2, 1, 2), (None, 2, 1, 2), (None, 54, 27, 54)}  # documents without links have no module; the last row is of all


def test_ablations_share_their_placement(spark, sf, monkeypatch):
    """One placement of the input graph for all variants, and the same results as runs by themselves."""
    from flowcluster.operators import local
    from flowcluster.plans import distributed, experiments

    settle, laid = local.layout, []
    monkeypatch.setattr(local, "layout", lambda g, parted: laid.append(g.level) or settle(g, parted))
    variants = ("default", "one_local_sweep", "records_swap")
    out = {r["variant"]: r for r in experiments.x12_ablation(spark, sf, variants=variants).collect()}
    assert laid.count(0) == 1 and list(out) == list(variants)
    r = distributed.run_distributed(experiments.graph(spark, sf, "blocks"), p=8, **experiments.ABLATIONS["records_swap"])
    assert (out["records_swap"]["codelength"], out["records_swap"]["sweeps"]) == (pytest.approx(r.codelength, abs=1e-12), r.trace.count())


def test_timed_runs_of_the_same_partitions_are_one(monkeypatch):
    """A graph that calls for 29 partitions is run once for p = 2 and 8; one that calls for 4 is run for both; each is built once."""
    from flowcluster.plans import experiments

    built, ran, least = [], [], {"many": 29, "few": 4}
    monkeypatch.setattr(experiments, "graph", lambda spark, d, name: built.append(name) or name)
    monkeypatch.setattr(experiments, "run_distributed", lambda g, p, timed: ran.append((g, p)) or SimpleNamespace(parts=max(p, least[g])))
    spark = SimpleNamespace(sparkContext=SimpleNamespace(applicationId="timed"))
    found = {(n, p): experiments.timed_run(spark, "", n, p) for n in least for p in (2, 8, 40)}
    assert ran == [("many", 2), ("many", 40), ("few", 2), ("few", 8), ("few", 40)] and built == ["many", "few"]
    assert found["many", 2] is found["many", 8] and found["few", 8][1].parts == 8
