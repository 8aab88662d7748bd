"""The pipeline's stages against plain versions, on the smallest tables."""

from collections import defaultdict

import corpus_pipeline as cp
from pyspark.sql import functions as F

from flowcluster.llm import toxicity
from flowcluster.llm.common import save, table


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    before = {r["doc_id"]: r for r in docs.collect()}
    names = [n for n, _ in cp.STAGES]
    assert names == ["toxicity", "near_duplicates", "repeated_passages", "mixture", "bpe"]
    stages = dict(cp.STAGES)

    lexicon = toxicity.fit(table(spark, sf, "documents", "doc_id", "text"), table(spark, sf, "labels", "doc_id", "toxic"), F.lit(True))
    m = toxicity.Matcher(lexicon)
    one = save(stages["toxicity"](spark, docs, sf), "t1")
    got = {r["doc_id"] for r in one.collect()}
    assert got == {d for d, r in before.items() if m.score(r["text"]) < cp.TOXIC_FROM} and one.columns == docs.columns

    two = save(stages["near_duplicates"](spark, one, sf), "t2")
    sets = {}
    for d in sorted(got):
        w = (before[d]["text"] or "").encode().lower().split()
        k = min(5, len(w))
        sets[d] = frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if w else frozenset()
    label = {d: d for d in sets}

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b]:
                k = len(sets[a] & sets[b])
                if 100 * k >= 80 * (len(sets[a]) + len(sets[b]) - k):
                    x, y = find(a), find(b)
                    label[max(x, y)] = min(x, y)
    assert {r["doc_id"] for r in two.collect()} == {d for d in sets if find(d) == d}

    three = save(stages["repeated_passages"](spark, two, sf), "t3")
    words = {r["doc_id"]: r["text"].lower().encode().split() for r in two.collect() if r["text"]}
    where = defaultdict(set)
    for d, w in words.items():
        for i in range(len(w) - 49):
            where[tuple(w[i : i + 50])].add((d, i))
    gone = defaultdict(set)
    for at in where.values():
        for d, i in at:
            if d > min(x for x, _ in at):
                gone[d] |= set(range(i, i + 50))
    left = {r["doc_id"]: r["text"] for r in three.collect()}
    for d, w in words.items():
        rest = [x for i, x in enumerate(w) if i not in gone[d]]
        assert (left[d].lower().encode().split() if d in left else []) == rest

    four = save(stages["mixture"](spark, three, sf), "t4")
    times = defaultdict(int)
    for r in four.collect():
        times[r["doc_id"]] += 1
        assert r["text"] == left[r["doc_id"]]
    total = sum(len(t.encode().split()) for t in left.values() if t)
    mixed = sum(n * len(left[d].encode().split()) for d, n in times.items())
    assert max(times.values()) <= 2 and abs(mixed - 1.5 * total) < 0.05 * total

    five = stages["bpe"](spark, four, sf).collect()
    assert len(five) == sum(times.values()) and all(len(r["ids"]) == 4 * r["n_tokens"] for r in five)


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def written(spark, folder, rows):
    spark.createDataFrame(rows, SCHEMA + ", head string, node int").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(r[0], 0, 0) for r in rows], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return str(folder)


def test_stages_on_odd_rows(spark, tmp_path):
    p = " ".join(f"w{i}" for i in range(70))
    texts = [(1, None), (2, ""), (3, "a b"), (3, "a b"), (4, p), (4, p), (5, "x y z " + p), (6, "long " * 30_000), (None, "some text of its own"), (7, "x y z " + p[:-3] + "q")]
    sf = written(spark, tmp_path, [(d, t, None, "s" if d and d % 2 else None, 0, "h", 1) for d, t in texts])
    docs, kept = table(spark, sf, "documents"), []
    for name, stage in cp.STAGES[:-1]:
        out = save(stage(spark, docs, sf), f"odd-{name}")
        assert out.columns == docs.columns
        docs = out
        kept.append(sorted((str(r["doc_id"]), r["text"]) for r in out.select("doc_id", "text").collect() if r["text"]))
    every = sorted((str(d), t) for d, t in texts if t)
    assert kept[0] == every
    once = sorted({(d, t) for d, t in every if d not in ("5", "7")})  # 5 and 7 are near copies of 4
    assert kept[1] == kept[2] == once
    assert {d for d, _ in kept[3]} <= {d for d, _ in once} and kept[3]
    coded = cp.STAGES[-1][1](spark, docs, sf).collect()
    assert len(coded) == docs.count() and all(r["n_tokens"] > 0 for r in coded)


def test_stages_on_an_empty_table(spark, tmp_path):
    assert cp.run(spark, written(spark, tmp_path, [])).count() == 0


def test_run(spark, sf):
    a, b = (sorted(map(tuple, cp.run(spark, sf).select("doc_id", "ids_sha256").collect())) for _ in range(2))
    assert a and a == b
