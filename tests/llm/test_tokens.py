import hashlib
import json
import random
import zlib

import numpy as np
import pytest

from flowcluster.llm import bpe, token_store

P = pytest.importorskip("flowcluster._tokenizer_assets")
tokenizers = pytest.importorskip("tokenizers")

TEXTS = [None, "", " ", "Hello world, it's 2024!", "  two  blanks\n\n new\tline ", "ÀÉ ñandú straße İstanbul ΣΑΣ", "日本語 🙂 é  x y", "<|endoftext|> a<|endoftext|>b <|startoftext|>", "\x1c\x1d a\x1cb", "a" * 3000, "the the the. The THE 'S 's'll", "x" * 5 + " " * 50 + "y"]


def fuzz(n, seed=0):
    rng = random.Random(seed)
    letters = "aabbceinorst  \n\t.,'!$%é’1İ日"
    return ["".join(rng.choice(letters) for _ in range(rng.randrange(60))) for _ in range(n)]


def test_automaton_equals_the_library():
    path = P.path("byte_bpe_50k.json")
    lib, mine = tokenizers.Tokenizer.from_file(path), bpe.Encoder(open(path).read())
    for t in [*TEXTS, *fuzz(3000)]:
        want = lib.encode(t or "", add_special_tokens=False).ids
        got = mine.encode(t).tolist()
        assert got == want, t
        assert mine.automaton.decode(got) == lib.decode(want, skip_special_tokens=False)


def test_automaton_on_small_merges():
    spec = '{"added_tokens": [], "model": {"vocab": {"a": 0, "b": 1, "aa": 2, "ab": 3, "aaab": 4}, "merges": ["a a", "a b", "aa ab"]}}'
    a = bpe.Automaton(spec)
    assert a.word(b"aaa") == [2, 0] and a.word(b"aab") == [2, 1] and a.word(b"aaab") == [4] and a.word(b"abab") == [3, 3]
    assert a.decode([4, 3]) == "aaabab" and a.arc(a.target[0], 2) < 0
    assert len(a.label) == 4 and a.arc(0, 4) == a.target[4] and a.arc(a.target[2], 3) < 0 <= a.arc(a.target[2], 1)  # the start and a copy for each merge
    with pytest.raises(ValueError, match="no symbol"):
        a.word(b"ac")
    with pytest.raises(ValueError):
        bpe.Automaton('{"added_tokens": [], "model": {"vocab": {"a": 0, "aa": 1, "aaa": 2}, "merges": ["a a", "aa a", "a aa"]}}')


def merged(symbols, merges):
    """The pair with the first merge again and again, all its places from the left."""
    rank = {m: i for i, m in enumerate(merges)}
    while True:
        found = min((rank[p] for p in zip(symbols, symbols[1:], strict=False) if p in rank), default=None)
        if found is None:
            return symbols
        out, i = [], 0
        while i < len(symbols):
            hit = tuple(symbols[i : i + 2]) == merges[found]
            out.append("".join(symbols[i : i + 1 + hit]))
            i += 1 + hit
        symbols = out


def test_automaton_on_random_merges():
    rng = random.Random(3)
    for _ in range(60):
        tokens, merges = list("abc"), []
        while len(merges) < 25:
            u, v = rng.choice(tokens), rng.choice(tokens)
            if u + v not in tokens and len(u + v) < 12:
                tokens.append(u + v)
                merges.append((u, v))
        vocab = {t: i for i, t in enumerate(tokens)}
        a = bpe.Automaton(json.dumps({"added_tokens": [], "model": {"vocab": vocab, "merges": [" ".join(m) for m in merges]}}), states=50)
        for _ in range(100):
            word = "".join(rng.choice("abc") for _ in range(rng.randrange(1, 30)))
            assert [tokens[t] for t in a.word(word.encode())] == merged(list(word), merges), (word, merges)


def test_small_caches_give_the_same():
    path = P.path("byte_bpe_50k.json")
    a, b = bpe.Encoder(open(path).read()), bpe.Encoder(open(path).read(), room=3)
    b.automaton.most = 40
    long = ["".join(random.Random(8).choices("abcdefgh0123", k=20_000))]
    assert all((a.encode(t) == b.encode(t)).all() for t in [*TEXTS, *long])
    assert max(map(len, a.words)) <= bpe.CACHE_LENGTH


def test_round_trip_query(spark):
    rows = [(i, t, "x", 1.5, i) for i, t in enumerate(TEXTS)]  # other columns that are named like those of the result
    docs = spark.createDataFrame([*rows, rows[3]], "doc_id long, text string, decoded string, ids double, n_tokens long")
    lib = tokenizers.Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    out = bpe.round_trip(docs, P.path("byte_bpe_50k.json")).collect()
    assert len(out) == len(rows) + 1
    for r in out:
        ids = lib.encode(TEXTS[r["doc_id"]] or "", add_special_tokens=False).ids
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256((TEXTS[r["doc_id"]] or "").encode()).hexdigest()
    assert bpe.round_trip(docs.where("false"), P.path("byte_bpe_50k.json")).count() == 0
    assert bpe.round_trip(docs.selectExpr("cast(null as long) AS doc_id", "text"), P.path("byte_bpe_50k.json")).where("doc_id is null").count() == len(out)


def test_word_encoder_equals_the_library():
    path = P.path("word_bpe_49k.json")
    lib, mine = tokenizers.Tokenizer.from_file(path), token_store.WordEncoder(open(path).read())
    assert mine.plain
    for t in [*TEXTS, *fuzz(3000, 1)]:
        assert mine.ids(t).tolist() == lib.encode(t or "", add_special_tokens=False).ids, t


def test_word_encoder_keeps_no_long_words():
    path = P.path("word_bpe_49k.json")
    lib, mine = tokenizers.Tokenizer.from_file(path), token_store.WordEncoder(open(path).read())
    rng = random.Random(2)
    for _ in range(100):  # texts without white space, plain and other
        for letters in ("abcdefgh", "日本語文字列"):
            t = "".join(rng.choices(letters, k=5000)) + " end"
            assert mine.ids(t).tolist() == lib.encode(t, add_special_tokens=False).ids
    assert list(mine.cache) == ["end"]
    assert mine.ids("end " + "x" * 101 + " end").tolist() == lib.encode("end " + "x" * 101 + " end", add_special_tokens=False).ids


def test_word_encoder_cuts_very_long_texts(monkeypatch):
    path = P.path("word_bpe_49k.json")
    lib, mine = tokenizers.Tokenizer.from_file(path), token_store.WordEncoder(open(path).read())
    split, seen = mine.split, []
    monkeypatch.setattr(mine, "split", lambda t: seen.append(len(t)) or split(t))
    for t in ("He'll  say: 42\n" * 150_000, "x" * 40 + "\x1c é日 <|endoftext|>\x0b" * 100_000):
        assert mine.ids(t).tolist() == lib.encode(t, add_special_tokens=False).ids
    assert len(seen) == 5 and max(seen) < (1 << 20) + 100
    assert mine.ids("a" * (1 << 20) + "b c").tolist() == lib.encode("a" * (1 << 20) + "b c", add_special_tokens=False).ids
    assert seen[5:] == [(1 << 20) + 1, 2]


def test_portions_are_bounded():
    every = [np.full(n, n, np.uint32) for n in [1] * 600 + [200_000] * 7 + [1 << 20, 3]]
    lists = list(token_store.portions(iter(every)))
    assert [len(x) for x in lists] == [512, 91, 3, 2, 1]
    assert [len(a) for x in lists for a in x] == [len(a) for a in every] and list(token_store.portions([])) == []


@pytest.mark.parametrize("n", [0, 1, 3, 4, 5, 1000])
def test_variable_length_code(n):
    rng = np.random.default_rng(n)
    x = (rng.integers(0, 1 << 32, n, dtype=np.uint64) >> rng.integers(0, 32, n, dtype=np.uint64)).astype("<u4")
    control, data = token_store.pack(x)
    assert (token_store.unpack(control, data, n) == x).all() and len(control) == -(-n // 4)


def test_files(spark, tmp_path):
    texts = {d: t for d, t in enumerate([*TEXTS, *fuzz(40)])}
    order = list(texts)
    random.Random(1).shuffle(order)
    docs = spark.createDataFrame([(d, texts[d]) for d in order] + [(5, texts[5])], "doc_id long, text string")
    out = token_store.round_trip(docs, P.path("word_bpe_49k.json"), 1, path=f"{tmp_path}/t").orderBy("start").collect()
    lib, at = tokenizers.Tokenizer.from_file(P.path("word_bpe_49k.json")), 0
    assert [r["doc_id"] for r in out] == sorted([*texts, 5])
    for r in out:
        ids = [*lib.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids, 1]
        raw = np.array(ids, "<u4").tobytes()
        assert (r["start"], r["n_tokens"], r["ids_crc32"], bytes(r["ids"])) == (at, len(ids), zlib.crc32(raw), raw)
        at += len(ids)
    ranks = np.frombuffer(spark.read.parquet(f"{tmp_path}/t/ranks").first()[0], "<u4")
    assert ranks[0] == np.bincount(np.concatenate([np.frombuffer(r["ids"], "<u4") for r in out])).argmax()


def test_files_beside_clashing_columns(spark):
    rows = [(2, "b a " * 40_000), (1, None), (1, ""), (3, "a"), (3, "a")]
    docs = spark.createDataFrame([(d, t, 5, "x", b"y") for d, t in rows], "doc_id long, text string, n_tokens int, packed string, freq binary")
    lib = tokenizers.Tokenizer.from_file(P.path("word_bpe_49k.json"))
    out = token_store.round_trip(docs, P.path("word_bpe_49k.json"), 1).orderBy("start").collect()
    assert [(r["doc_id"], r["n_tokens"]) for r in out] == [(1, 1), (1, 1), (2, len(lib.encode("b a " * 40_000, add_special_tokens=False).ids) + 1), (3, 2), (3, 2)]


def test_empty_files(spark):
    assert token_store.round_trip(spark.createDataFrame([], "doc_id long, text string"), P.path("word_bpe_49k.json"), 1).count() == 0
    nulls = spark.createDataFrame([(None, "a"), (3, None)], "doc_id long, text string")
    assert [(r["doc_id"], r["n_tokens"]) for r in token_store.round_trip(nulls, P.path("word_bpe_49k.json"), 1).orderBy("start").collect()] == [(None, 2), (3, 1)]
