import hashlib
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from flowcluster.llm import fingerprints as fp
from flowcluster.llm import vector_index as vi


def brute(rows, top):
    good = {}
    for i, v in rows:
        if i is not None and v is not None and len(v) == 8 and all(x is not None and math.isfinite(x) for x in v) and any(v):
            good[i] = np.array(v, np.float32).astype(float)
    return {q: sorted(((-float(good[q] @ v), i) for i, v in good.items() if i != q))[:top] for q in good if q % 20 == 0}


def check(spark, rows, top=20, recall=0.9):
    t = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    out = {}
    for r in sorted(vi.search(t, F.col("vec_id") % 20 == 0, top=top).collect(), key=lambda r: (r["query_id"], r["rank"])):
        out.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    want = brute(rows, top)
    want = {q: x for q, x in want.items() if x}
    assert set(out) == set(want)
    hit = total = 0
    for q, near in want.items():
        assert [r for r, *_ in out[q]] == list(range(1, len(near) + 1))
        assert all(a[2] >= b[2] - 1e-12 for a, b in zip(out[q], out[q][1:]))
        hit += len({i for _, i in near} & {i for _, i, _ in out[q]})
        total += len(near)
    assert hit >= recall * total
    return out, want


def test_search(spark):
    rng = np.random.default_rng(0)
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(rng.normal(size=(600, 8)).astype(np.float32))]
    rows += [(700, None), (720, [0.0] * 8), (740, [1.0] * 7 + [None]), (760, [float("nan")] * 8), (780, [float("inf")] + [1.0] * 7), (800, [1.0] * 9), (None, [1.0] * 8)]
    check(spark, rows)


def test_equal_vectors_come_by_least_id(spark):
    rows = [(i, [1.0, 2.0, 0.0, 0.0, 0.0, 0.0, 0.0, 1.0]) for i in range(100, 0, -1)] + [(i, [float(i % 5), 0.0, 0.0, 0.0, 1.0, 0.0, 0.0, 0.5]) for i in range(101, 131)]
    out, want = check(spark, rows)
    assert [i for _, i, _ in out[20]] == [i for i in range(1, 22) if i != 20][:20] == [i for _, i in want[20]][:20]


def test_vectors_beside_clashing_columns(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in v], i, "x", 1.0, [1]) for i, v in enumerate(rng.normal(size=(50, 8)).astype(np.float32))]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<float>, entry int, cell string, score double, ids array<int>")
    out = {(r["query_id"], r["rank"]): r["vec_id"] for r in vi.search(t, F.col("vec_id") % 20 == 0, top=3, aim=1.0).collect()}
    want = brute([r[:2] for r in rows], 3)
    assert out == {(q, k + 1): i for q, near in want.items() for k, (_, i) in enumerate(near)}


def test_few_and_no_vectors(spark):
    check(spark, [(0, [1.0] * 8), (1, [2.0] * 8), (20, [-1.0] + [0.0] * 7)], recall=1)
    t = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert vi.search(t, F.col("vec_id") % 20 == 0).count() == 0


def test_heap_visits_in_order():
    rng = np.random.default_rng(1)
    a, b, n = rng.normal(size=6), rng.normal(size=5), rng.integers(0, 4, (6, 5))
    sums = np.sort((a[:, None] + b).ravel())[::-1]
    by = np.argsort(-(a[:, None] + b).ravel())
    upto = np.cumsum(n.ravel()[by])
    for budget in (1, 7, 20):
        assert vi.visit(a, b, n, budget) == pytest.approx(sums[np.searchsorted(upto, budget)])
    assert vi.visit(a, b, n, 10_000) == -np.inf


def text(seed, n=3000):
    return " ".join(f"w{x}" for x in np.random.default_rng(seed).integers(0, 900, n))


def test_fingerprints():
    a, b = text(1), text(2)
    assert fp.likeness(fp.fingerprint(a), fp.fingerprint(a)) == 1
    assert fp.likeness(fp.fingerprint(a), fp.fingerprint(b)) < 0.1
    assert fp.likeness(fp.fingerprint(a), fp.fingerprint(a[:5000] + "x" + a[5000:])) > 0.9
    assert 0.4 < fp.likeness(fp.fingerprint(a), fp.fingerprint(fp.edited(a, b))) < 0.8
    assert fp.likeness(fp.fingerprint(None), fp.fingerprint("")) == 1 and fp.likeness(fp.fingerprint("a"), fp.fingerprint("")) == 0
    block, *levels = fp.fingerprint(a).split(":")
    assert int(block) % 3 == 0 and len(levels) == fp.LEVELS and len(levels[0]) >= 64
    assert sorted(map(len, levels), reverse=True) == list(map(len, levels))


def test_common_length():
    def plain(a, b):
        row = [0] * (len(b) + 1)
        for x in a:
            new = [0]
            for j, y in enumerate(b):
                new.append(row[j] + 1 if x == y else max(row[j + 1], new[j]))
            row = new
        return row[-1]

    rng = np.random.default_rng(3)
    for _ in range(100):
        a, b = ("".join(rng.choice(list("abcd"), rng.integers(0, 30))) for _ in range(2))
        assert fp.common_length(a, b) == plain(a, b)


def test_against_edits(spark):
    rows = {1: text(1), 2: None, 3: "", 5: "é", 7: text(4), 9: text(4), 11: "x" * 100_000, 13: "日本" * 30}
    docs = spark.createDataFrame(list(rows.items())[::-1], "doc_id long, text string").withColumn("part", F.lit("clash"))
    out = {r["doc_id"]: r for r in fp.against_edits(docs).collect()}
    names = sorted(rows)
    for i, d in enumerate(names):
        t, n = rows[d] or "", rows[names[(i + 1) % len(names)]] or ""
        e = t[: len(t) - len(t) // 2] + n[: len(t) // 2]
        r = out[d]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(e.encode()).hexdigest()
        assert r["fingerprint"] == fp.fingerprint(t) and r["edited_fingerprint"] == fp.fingerprint(e)
        assert r["near_edited"] == fp.likeness(fp.fingerprint(t), fp.fingerprint(e)) and r["near_next"] == fp.likeness(fp.fingerprint(t), fp.fingerprint(n))
    assert out[7]["near_next"] == 1
    assert fp.against_edits(docs.where("false")).count() == 0
    one = fp.against_edits(docs.where("doc_id = 1")).collect()
    assert len(one) == 1 and one[0]["near_next"] == 1
    assert {r["doc_id"]: r["fingerprint"] for r in fp.add(docs).collect()} == {d: fp.fingerprint(t) for d, t in rows.items()}
