import zlib

import numpy as np
import pytest

from flowcluster.llm import language, mixing, toxicity, url_filter
from flowcluster.llm.queries import URL_RULES

EN = "the quick brown fox jumps over the lazy dog and then it goes home to sleep"
DE = "der schnelle braune fuchs springt über den faulen hund und geht dann nach hause schlafen"
FR = "le rapide renard brun saute par dessus le chien paresseux et rentre ensuite à la maison"


def shuffled(text, i):
    w = text.split()
    return " ".join(w[(j * 7 + i) % len(w)] for j in range(len(w) + i % 5))


def test_language(spark):
    rows = [(3 * i + k, shuffled(t, i), n) for i in range(60) for k, (n, t) in enumerate((("en", EN), ("de", DE), ("fr", FR)))]
    rows += [(1001, None, "en"), (1002, "", None), (1003, "123 !?", "de"), (1004, "DER HUND", None), (1005, "a " * 50_000 + EN * 500, "en")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = {r["doc_id"]: r for r in language.identify(docs).collect()}
    assert len(out) == len(rows)
    held = [(d, n) for d, _, n in rows[:180] if zlib.crc32(str(d).encode()) % 5 == 0]
    assert held and all(out[d]["held_out"] for d, _ in held)
    assert sum(out[d]["lang_pred"] == n for d, n in held) > 0.95 * len(held)
    assert all(out[d]["lang_pred"] == "und" and out[d]["score"] == 0 and not out[d]["accepted"] for d in (1001, 1002, 1003))
    assert out[1004]["lang_pred"] == "de" and all(0 <= r["score"] <= 1 for r in out.values())


def test_language_against_the_plain_mean(spark):
    """The query against a model fitted on the same rows, its folded table summed subword by subword."""
    rows = [(3 * i + k, shuffled(t, i), n) for i in range(30) for k, (n, t) in enumerate((("en", EN), ("de", DE), ("fr", FR)))]
    rows += [(500, EN + " " + DE, None), (501, "x1 2y", None), (502, "Straße " * 3000, "de"), (502, "Straße " * 3000, "de"), (None, FR, "fr"), (503, "...", "en")]
    docs = spark.createDataFrame([(*r, 1, "x", True) for r in rows], "doc_id long, text string, lang string, label int, score string, learn boolean")
    out = sorted((str(r["doc_id"]), r["lang_pred"], r["score"]) for r in language.identify(docs).collect())
    known = sorted({(n, t, d) for d, t, n in rows if n and zlib.crc32(("" if d is None else str(d)).encode()) % 5}, key=lambda r: (r[0], r[1]))
    m = language.train([t for _, t, _ in known], [n for n, *_ in known])
    want = []
    for d, t, _ in rows:
        if not any(c.isalpha() for c in t):
            want.append((str(d), "und", 0.0))
            continue
        mean = m.table[[b for w in t.lower().split() for b in language.subwords(w)]].mean(0)
        z = (mean + m.bias) / m.temperature
        p = np.exp(z - z.max()) / np.exp(z - z.max()).sum()
        want.append((str(d), m.languages[int(p.argmax())], float(p.max())))
    assert [(d, x) for d, x, _ in out] == [(d, x) for d, x, _ in sorted(want)]
    assert [s for *_, s in out] == pytest.approx([s for *_, s in sorted(want)])


def test_language_hashes_new_words_together(monkeypatch):
    """Scores of new words take the buckets of all at once, and these are those of each word by itself."""
    words = ["a", "hund", "straße", "l’été", "ё", "漢字かな", "😀ok", "é", "<x>", "w" * 300, "\x00z"]
    want = [language.subwords(w) for w in words]
    model = language.Model(["x", "y"], np.random.default_rng(0).normal(size=(language.BUCKETS, 2)), np.zeros(2))
    means = [model.probabilities(model.table[b].mean(0)).max() for b in want]

    def one_by_one(word):
        raise AssertionError(f"{word} is hashed alone")

    monkeypatch.setattr(language, "subwords", one_by_one)
    some = language.Predictor(model, room=8)
    assert [some.predict(w)[1] for w in ("hund", "straße", "漢字かな")] == pytest.approx([means[1], means[2], means[5]])
    for part in (words, words[:2], words[5:6]):
        buckets, sizes = language.subwords_of(part)
        assert [b.tolist() for b in np.split(buckets, np.cumsum(sizes)[:-1])] == [want[words.index(w)] for w in part]


def test_language_without_labels(spark):
    docs = spark.createDataFrame([(1, "text", None)], "doc_id long, text string, lang string")
    assert [r["lang_pred"] for r in language.identify(docs).collect()] == ["und"]
    assert language.identify(docs.where("false")).count() == 0


def test_folding():
    assert toxicity.fold("1D10T!") == " idiot  " and toxicity.fold("іdі\u200bоt") == " idiot "
    assert toxicity.fold("p@thetic cash$") == " pathetic cash  " and toxicity.fold(None) == " "


def corpus():
    clean = [(i, f"{shuffled(EN, i)} trash can {i}", 0) for i in range(120)]
    toxic = [(200 + i, f"{shuffled(EN, i)} you are an 1d1ot and trash {i}", 1) for i in range(60)]
    return clean + toxic


def test_lexicon_learns_words_and_exceptions():
    rows = corpus()
    lexicon = toxicity.learn([t for _, t, _ in rows], [y for *_, y in rows])
    m = toxicity.Matcher(lexicon)
    assert any(x.strip().startswith("idi") for x in lexicon.weights)
    assert m.score("what an IDIOT") > 0.7 > m.score("put it in the trash can")
    assert m.score("what an idiot") > 0.7 > m.score(None) and m.score("") == m.score(None)
    assert toxicity.Matcher(toxicity.learn([], [])).score("idiot") == 0.5
    assert toxicity.Matcher(toxicity.learn(["a", None], [0, 0])).score("idiot") < 0.7


def test_toxicity_query(spark):
    rows = corpus()
    docs = spark.createDataFrame([(d, t, "x") for d, t, _ in rows] + [(900, None, "x"), (901, "idiot " * 20_000, "x")], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(d, y) for d, _, y in rows] + [(None, 1), (999, 1), (3, None)], "doc_id long, toxic int")
    out = {r["doc_id"]: r for r in toxicity.predict(docs, labels).collect()}
    truth = {d: y for d, _, y in rows}
    held = [d for d in truth if zlib.crc32(str(d).encode()) % 3 == 1]
    assert held and all(out[d]["held_out"] and out[d]["predicted"] == truth[d] for d in held)
    assert out[900]["predicted"] == 0 and out[901]["predicted"] == 1
    kept = toxicity.without_toxic(docs, toxicity.fit(docs, labels, labels.doc_id.isNotNull()), 0.7)
    assert kept.columns == docs.columns and kept.where("doc_id between 200 and 899").isEmpty() and kept.where("doc_id < 200").count() == 120
    assert toxicity.predict(docs.where("false"), labels.where("false")).count() == 0


def plain_score(lexicon, text):
    """The score by looking for every entry at every place."""
    t = toxicity.fold(text)
    hits = sorted((i + len(e), -len(e), e) for e in lexicon.weights for i in range(len(t)) if t.startswith(e, i))
    total, last = 0.0, -1
    for end, minus, entry in hits:
        start = end + minus
        before, behind = t[:start].split(), t[end:].split(" ", 1)[-1].split()
        spared = lexicon.exceptions.get(entry, set())
        if start == last or ("-", before[-1] if before else "") in spared or ("+", behind[0] if behind else "") in spared:
            continue
        total, last = total + lexicon.weights[entry], start
    a, b, c = lexicon.curve
    return 1 / (1 + np.exp(-np.clip(a + b * total + c * total / np.sqrt(1 + t.count(" ")), -60, 60)))


def test_toxicity_against_plain_matching(spark):
    rows = corpus()
    rows += [(d, f"{EN} idiot savant {d}", 0) for d in range(700, 720) if zlib.crc32(str(d).encode()) % 3 != 1][:4]
    rows += [(900, None, None), (901, "", None), (902, "!!", None), (903, "Idi0t trash can IDIOTS 1d\u200b1ot, trash", None), (905, "an idiot. " * 300, None), (905, "an idiot. " * 300, None)]
    docs = spark.createDataFrame([(d, t, "x", 1) for d, t, _ in rows], "doc_id long, text string, toxic string, predicted int")
    labels = spark.createDataFrame([(d, y, "t") for d, _, y in rows if y is not None], "doc_id long, toxic int, text string")
    out = sorted((r["doc_id"], r["score"], r["predicted"]) for r in toxicity.predict(docs, labels).collect())
    known = sorted((d, t, y) for d, t, y in rows if y is not None and zlib.crc32(str(d).encode()) % 3 != 1)
    lexicon = toxicity.learn([t for _, t, _ in known], [y for *_, y in known])
    assert lexicon.weights and lexicon.exceptions
    want = sorted((d, plain_score(lexicon, t)) for d, t, _ in rows)
    assert [d for d, *_ in out] == [d for d, _ in want] and [s for _, s, _ in out] == pytest.approx([s for _, s in want])
    assert all(p == (s >= 0.7) for _, s, p in out)


def test_urls_beside_clashing_columns(spark):
    pages = spark.createDataFrame([(1, "http://x.net/a", "h", "p", "r", "v", "c", True)] * 2 + [(None, "http://spam.com/" + "a" * 50_000, *"hprvc", False)], "page_id long, url string, host string, path string, rule string, verdict string, canonical string, is_listed boolean")
    listed = spark.createDataFrame([("http://spam.com/" + "a" * 50_000, 1)], "url string, canonical int")
    out = sorted(map(tuple, url_filter.judge(pages, listed, URL_RULES).select("page_id", "host", "rule", "verdict").collect()), key=str)
    assert out == [(1, "x.net", "net/", "block")] * 2 + [(None, "spam.com", None, "block")]


def test_urls(spark):
    urls = ["http://A.example.NET/en/1", "https://x.net", "https://x.net/", "http://example.com/de/", "http://notexample.com/de/x", "http://sub.org/fr/a?b", "ftp://spam.com/a/?utm_x=1&b=2&a=1#f", "http://www.spam.com/a?a=1&b=2", "http://ok.com/a", None, "no url", "://", "http://spam.com/a", "x://h#f/y"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    listed = spark.createDataFrame([("http://spam.com/a?b=2&a=1",), ("http://spam.com/a?b=2&a=1",), (None,), ("nothing",)], "url string")
    out = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge(pages, listed, URL_RULES).collect()}
    assert out[0] == ("a.example.net", "/en/1", "example.net/en/", "allow")
    assert out[1] == ("x.net", "", None, "allow") and out[2] == ("x.net", "/", "net/", "block")
    assert out[3][2:] == ("example.com/de/", "block") and out[4][2:] == (None, "allow") and out[5][2:] == ("org/fr/", "allow")
    assert out[6][3] == out[7][3] == "block" and out[8][3] == "allow" and out[12][3] == "allow"
    assert out[9] == ("", "", None, "allow") == out[10] == out[11] and out[13][:2] == ("h", "")
    assert url_filter.judge(pages.where("false"), listed, URL_RULES).count() == 0
    assert url_filter.judge(pages, listed.where("false"), URL_RULES).where("verdict = 'block'").count() == 2


def test_filter_passes_all_listed_and_few_others(spark):
    listed = spark.range(4000).selectExpr("concat('h.com/', id) AS canonical")
    n = 4000
    blocks = -(-n * url_filter.BITS_PER_URL // 256)
    assert url_filter.bloom(listed, blocks).count() <= blocks
    rows = spark.range(8000).selectExpr("id", "concat('h.com/', id) AS canonical")
    out = url_filter.listed_only(rows, listed)
    assert out.count() == 8000 and out.where("is_listed = (id < 4000)").count() == 8000


def plain_mix(rows, weights=(3, 1, 2), share=1.5, most=2.0):
    """Targets by sharing the excess again and again."""
    sizes = {}
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + len((t or "").split())
    order = sorted([s for s in sizes if s is not None], key=lambda s: s.encode()) + [s for s in sizes if s is None]
    w = {s: weights[i % 3] for i, s in enumerate(order)}
    target, free, left = {}, set(order), share * sum(sizes.values())
    while free:
        each = left / sum(w[s] for s in free)
        full = {s for s in free if each * w[s] > most * sizes[s]}
        if not full:
            target |= {s: each * w[s] for s in free}
            break
        target |= {s: most * sizes[s] for s in full}
        left -= sum(most * sizes[s] for s in full)
        free -= full
    return sizes, target


@pytest.mark.parametrize("rows_of_bucket", [4096, 3])
def test_mixing(spark, rows_of_bucket):
    rows = [(i, "w " * (i % 17), ["b", "a", "é", None, "Z", "hot", "hot", "hot"][i % 8]) for i in range(300)] + [(500, None, "a"), (501, "", "empty"), (7, "x y", "a"), (7, "x y", "a")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    out = mixing.plan(docs, bucket_rows=rows_of_bucket).collect()
    sizes, target = plain_mix(rows)
    assert len(out) == len(rows)
    taken = {}
    for r in out:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(target[r["source"]]) and r["taken"] <= 2 * r["size"]
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
    assert all(abs(taken[s] - target[s]) <= 9 for s in sizes)
    assert sorted(map(tuple, out), key=str) == sorted(map(tuple, mixing.plan(docs.repartition(7), bucket_rows=5).collect()), key=str)
    assert mixing.plan(docs.where("false")).count() == 0


def test_mix_repeats_rows(spark):
    docs = spark.createDataFrame([(i, "w " * 5, "ab"[i % 2], i) for i in range(40)], "doc_id long, text string, source string, size long")
    times = {r["doc_id"]: r["times"] for r in mixing.plan(docs).collect()}
    mixed = mixing.mix(docs)
    got = {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    assert mixed.columns == docs.columns and got == {d: n for d, n in times.items() if n}
