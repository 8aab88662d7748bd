import numpy as np
import pytest

from flowcluster.llm import near_dedup as nd

WORDS = [f"w{i}" for i in range(400)]


def text(a, b, *extra):
    return " ".join([*WORDS[a:b], *extra])


def found(spark, rows, **kw):
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    return {(r["doc_id"], r["component_id"], r["kept"], r["n_shingles"]) for r in nd.classes(docs, **kw).collect()}


def brute(rows, percent):
    sets = []
    for d, t in rows:
        w = (t or "").encode().lower().split()
        k = min(5, len(w))
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if w else set())
    label = list(range(len(rows)))
    for _ in rows:
        for i, a in enumerate(sets):
            for j, b in enumerate(sets):
                if i != j and a and b and 100 * len(a & b) >= percent * len(a | b):
                    label[i] = label[j] = min(label[i], label[j])
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[label[i]] = min(least.get(label[i], d), d)
    return {(d, least.get(label[i]), d == least.get(label[i]), len(sets[i])) for i, (d, _) in enumerate(rows)}


def test_signatures_estimate_similarity():
    rng = np.random.default_rng(0)
    a = rng.integers(0, 1 << 63, 900).astype(np.uint64)
    s = nd.signatures([a[:600], a[100:700], a[600:900], a[:3]])
    assert abs((s[0] == s[1]).mean() - 500 / 700) < 0.15 and (s[0] == s[2]).mean() < 0.03
    steps = s >> np.uint64(32)
    assert (steps[3] > 20).any() and (steps < 120).all() and steps[0].max() < 4


def test_edges(spark):
    rows = [(1, None), (2, ""), (3, " \n"), (4, "a b"), (5, "A  b"), (6, "a b c"), (7, text(0, 200)), (8, text(0, 199, "z")), (9, text(0, 200)), (10, text(200, 400)), (11, "x " * 20_000)]
    assert found(spark, rows) == brute(rows, 85)


def test_empty_table(spark):
    assert found(spark, []) == set()


def test_repeated_rows_and_null_ids(spark):
    rows = [(1, text(0, 50)), (1, text(0, 50)), (1, text(100, 150)), (2, text(100, 150)), (None, text(0, 50))]
    got = found(spark, rows)
    assert {(1, 1, True, 46), (2, 1, False, 46), (None, 1, False, 46)} == got


@pytest.mark.parametrize("other_first", [False, True])
def test_every_text_of_a_repeated_id_is_compared(spark, other_first):
    rows = []
    for k in range(20):  # two texts under one id, and a near copy of the second under the next
        own = [f"t{k}_{i}" for i in range(100)]
        two = [(3 * k, " ".join(own)), (3 * k, f"other {k} " + " ".join(f"o{k}_{i}" for i in range(60)))]
        rows += [*(two[::-1] if other_first else two), (3 * k + 1, " ".join([*own[:99], "z"]))]
    want = brute(rows, 85)
    assert len({c for _, c, *_ in want}) == 20 and found(spark, rows) == want


def test_null_ids_are_compared(spark):
    rows = [(None, text(0, 100)), (None, text(0, 100)), (None, text(200, 300)), (None, text(200, 299, "y")), (8, text(0, 99, "x")), (9, text(200, 298, "a", "b")), (None, text(300, 350)), (None, text(300, 350, "q"))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((str(r["doc_id"]), str(r["component_id"])) for r in nd.classes(docs).collect())
    assert got == sorted([("None", "8"), ("None", "8"), ("8", "8"), ("None", "9"), ("None", "9"), ("9", "9"), ("None", "None"), ("None", "None")])


@pytest.mark.parametrize("chunk", [512, 6])
def test_chains_and_large_groups(spark, chunk):
    rng = np.random.default_rng(5)
    rows = []
    for i in range(60):  # copies of one text with a few words changed, so that some pairs link and some don't
        w = WORDS[:150].copy()
        for p in rng.choice(150, 2, replace=False):
            w[p] = f"x{i}_{p}"
        rows.append((int(1000 - i), " ".join(w)))
    rows += [(2000 + i, text(3 * i, 3 * i + 120)) for i in range(20)]  # each overlaps the next
    assert found(spark, rows, chunk=chunk) == brute(rows, 85)


def test_representatives_keep_columns(spark):
    rows = [(1, text(0, 80), "a"), (2, text(0, 80), "b"), (2, text(0, 80), "b"), (3, None, "c"), (4, text(90, 180), "d"), (4, text(90, 180), "d"), (4, text(200, 300), "e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, component string")
    out = sorted((r["doc_id"], r["component"]) for r in nd.representatives(docs).collect())
    assert out == [(1, "a"), (3, "c"), (4, "d"), (4, "e")]
    assert nd.representatives(docs).columns == docs.columns
