from collections import defaultdict

import numpy as np
import pytest

from flowcluster.llm import suffix_dedup as sd


def words(rng, n):
    return [f"w{x}" for x in rng.integers(0, 5000, n)]


def spans(spark, rows):
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    cover, gone = defaultdict(set), defaultdict(set)
    for d, a, b, removed in sd.passages(docs).collect():
        cover[d] |= set(range(a, b))
        if removed:
            gone[d] |= set(range(a, b))
    return cover, gone


def brute(rows):
    at = defaultdict(set)
    for d, t in rows:
        w = (t or "").lower().split()
        for i in range(len(w) - 49):
            at[tuple(w[i : i + 50])].add((d, i))
    cover, gone = defaultdict(set), defaultdict(set)
    for where in at.values():
        docs = {d for d, _ in where}
        if len(docs) > 1:
            for d, i in where:
                cover[d] |= set(range(i, i + 50))
                if d > min(docs):
                    gone[d] |= set(range(i, i + 50))
    return cover, gone


def test_against_brute_force(spark):
    rng = np.random.default_rng(1)
    shared = [words(rng, n) for n in (49, 50, 51, 60, 75, 130)]
    rows = []
    for d in range(40):
        parts = []
        for p in rng.permutation(6)[:3]:
            s = shared[p]
            cut = int(rng.integers(0, 8)) if d % 3 == 0 else 0
            parts += words(rng, int(rng.integers(0, 40))) + s[cut:]
        rows.append((d, " ".join(parts + words(rng, 10))))
    rows += [(100, rows[3][1].upper()), (101, rows[3][1])]
    got, want = spans(spark, rows), brute(rows)
    assert got == want


def test_every_window_retains_a_place():
    rng = np.random.default_rng(2)
    w = rng.integers(0, 1 << 62, 3000).astype(np.uint64)
    kept = set(sd.retained(w).tolist())
    assert all(any(p in kept for p in range(i, i + sd.WINDOW)) for i in range(3000 - 49))
    assert len(kept) < 3000 / 8
    assert not len(sd.retained(w[:49])) and len(sd.retained(np.zeros(60, np.uint64)))


def test_edges(spark):
    rng = np.random.default_rng(3)
    p = words(rng, 60)
    inner = " ".join(p + ["x"] + p)
    rows = [(1, None), (2, ""), (3, "a"), (None, " ".join(p)), (4, inner), (5, "b " * 30_000), (6, "c " * 100)]
    cover, _ = spans(spark, rows)
    assert not cover  # a repeat within one document does not count, not even in a very long one, and a null id takes no part
    cover, gone = spans(spark, [*rows[:5], (7, "b " * 100), (8, "b " * 30_000)])
    assert cover[7] == set(range(100)) and not gone[7] and cover[8] == gone[8] == set(range(30_000))
    assert not spans(spark, [])[0]


@pytest.mark.parametrize(("rows_of_head", "hot"), [(17, 8), (100, 512), (5000, 512)])
def test_text_behind_a_common_start_stays(spark, monkeypatch, rows_of_head, hot):
    """Documents with one common start of 45 words that go on in two ways: only what an earlier document holds is removed."""
    monkeypatch.setattr(sd, "HOT", hot)
    rng = np.random.default_rng(rows_of_head)
    start, ways = words(rng, 45), [words(rng, 40), words(rng, 40)]
    rows = [(d, " ".join([*words(rng, 3), *start, *ways[int(rng.integers(0, 2))]])) for d in range(rows_of_head)]
    got, want = spans(spark, rows), brute(rows)
    assert got == want and min(want[1]) > 0 and len(want[1]) == rows_of_head - 2


def test_removal_keeps_the_first_and_all_columns(spark):
    rng = np.random.default_rng(4)
    p, a, b = words(rng, 70), words(rng, 30), words(rng, 30)
    rows = [(1, " ".join(a + p), "x"), (2, "\n".join([*b, " ".join(p)]), "y"), (3, " ".join(p), "z"), (4, None, "n"), (5, "", "e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, head string")
    out = {r["doc_id"]: (r["text"], r["head"]) for r in sd.without_repeats(docs).collect()}
    assert out[1] == (rows[0][1], "x") and out[4] == (None, "n") and out[5] == ("", "e") and 3 not in out
    assert out[2][0].split() == b


def test_cut():
    assert sd.cut("a  b\nc d ", [(1, 3)]) == "a  d "
    assert sd.cut("a b", [(0, 2)]) == "" and sd.cut("a b", []) == "a b"


def test_first_copies_around_a_hot_head_stay(spark, monkeypatch):
    monkeypatch.setattr(sd, "HOT", 20, raising=False)
    rng = np.random.default_rng(5)
    for n in (26, 38, 49):
        template, rows = words(rng, n), []
        for d in range(0, 60, 2):  # each two share words of their own around the template
            left, right = words(rng, 24), words(rng, 24)
            rows += [(d + k, " ".join(words(rng, 9) + left + template + right + words(rng, 9))) for k in (0, 1)]
        got, want = spans(spark, rows), brute(rows)
        assert got == want and set(want[0]) == set(range(60)) and set(want[1]) == set(range(1, 60, 2))


def test_a_hot_head_in_many_partitions(spark, monkeypatch):
    rng = np.random.default_rng(6)
    template = words(rng, 45)
    rows = []
    for pair in range(60):  # two documents that agree on one side of the template and differ on the other
        same, left = words(rng, 15), pair % 2 == 0
        rows += [(d, " ".join(words(rng, 20) + same * left + template + same * (not left) + words(rng, 20))) for d in (pair, 1000 - pair)]
    want = brute(rows)
    assert len(want[0]) == 120
    for hot in (20, 10_000):
        monkeypatch.setattr(sd, "HOT", hot, raising=False)
        assert spans(spark, rows) == want
