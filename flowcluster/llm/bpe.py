"""Byte-pair encoding by a deterministic tokenization automaton.

The automaton reads tokens and accepts exactly the token sequences that the merges produce. It is compiled
merge by merge. It starts as one state with a loop for each single symbol. A merge ``u v -> w`` finds the
state that arcs ``u`` lead to; if that state has an arc ``v``, a gadget is added: a copy of the state without
arc ``v``, to which all arcs ``u`` lead from now on, and arcs ``w``, from every state that has an arc ``u``, to
where ``v`` led. All arcs of one label so lead to one state, and a state is kept as its origin and the arc
that its copy lost: ``arc`` is the transition function, at a cost that follows the merges inside the two tokens.

Words are read symbol by symbol through a second table, the automaton joined with the spelling of the
tokens and made deterministic: a state there holds the token states that reading may be in, each with the
part of a next token read since, and the token that ends here. Every prefix of a word has one accepted token
sequence, so one token ends at each place; the word's tokens are read off from its end. Rows of
this table are made when first needed and kept up to a number of states. A word is decoded by emitting the
labels of its arcs.

Defined results: a null text is encoded as the empty text; an empty text has no tokens; equal rows and ids that
repeat give a row each, with equal results; a null id stays null; very long texts and words are encoded whole, in
memory that follows one text; no two token sequences tie, since each prefix has one; an empty table gives
an empty result; other columns of the table are ignored, whatever their names, unless named in ``keep``.
"""

from __future__ import annotations

import hashlib
import json
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Distinct words, their greatest length, and states of the symbol table that a worker keeps; each table starts anew when full.
CACHE_WORDS, CACHE_LENGTH = 300_000, 100
STATES = 60_000

#: A blank between two characters that are no white space always starts a new piece.
_BLANK = re.compile(r"(?<=\S) (?=\S)")
_RUNS = re.compile(r"\s\s")
#: Texts of these characters only are split here; the library splits the rest, by the same rule.
_KNOWN = re.compile(r"[\t\n\r -~À-ÖØ-öø-ÿ]*")
# fixed values: the byte-level split rule, with its classes written out for the characters above
_WORDS = re.compile(r"'(?:s|t|re|ve|m|ll|d)| ?[A-Za-zÀ-ÖØ-öø-ÿ]+| ?[0-9]+| ?[^\sA-Za-z0-9À-ÖØ-öø-ÿ]+|\s+(?!\S)|\s+")


_NODE = 0xFFFFFFFF


def byte_symbols() -> dict[str, int]:
    """The byte that each printable stand-in character of a byte-level vocabulary means."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Automaton:
    """The automaton of one byte-level vocabulary file (its JSON text).

    State 0 is the start. State q > 0 was copied for label ``label[q]`` at merge ``made[q]``; ``first[x]`` is the state
    that arcs x led to when label x was made, ``target[x]`` the one that they lead to now, and ``lost[u, v]``
    the merge at which the states of label u lost arc v. Labels made by a merge have their parts in ``left``
    and its number in ``born``.
    """

    def __init__(self, spec: str, states: int = STATES):
        d = json.loads(spec)
        model = d["model"]
        vocab: dict[str, int] = model["vocab"]
        self.specials = {t["content"]: t["id"] for t in d["added_tokens"]}
        size = max([*vocab.values(), *self.specials.values()]) + 1
        as_byte = byte_symbols()
        self.labels = [b""] * size
        for token, i in vocab.items():
            self.labels[i] = bytes(as_byte[c] for c in token) if token not in self.specials else b""
        for token, i in self.specials.items():
            self.labels[i] = token.encode()
        self.left, self.born = [-1] * size, [-1] * size
        self.first, self.target = [-1] * size, [-1] * size
        self.label, self.made = [-1], [-1]
        self.lost: dict[tuple[int, int], int] = {}
        for c, i in vocab.items():
            if len(c) == 1 and c in as_byte:
                self.first[i] = self.target[i] = 0
        for rule, pair in enumerate(model["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            self.merge(rule, vocab[a], vocab[b], vocab[a + b])
        self.spell()
        self.most = states
        self.restart((-1, 0))

    def merge(self, rule: int, u: int, v: int, w: int) -> None:
        """Add the gadget of one merge; without an arc v behind arcs u it is never used and changes nothing."""
        if self.target[w] >= 0 or (u, v) in self.lost:
            raise ValueError(f"two merges make {self.labels[w]!r}")
        if self.target[u] < 0 or self.arc(self.target[u], v) < 0:
            return
        self.left[w], self.born[w] = u, rule
        self.first[w] = self.target[w] = self.target[v]
        self.lost[u, v] = rule
        self.target[u] = len(self.label)
        self.label.append(u)
        self.made.append(rule)

    def arc(self, q: int, x: int) -> int:
        """The state behind arc x of state q, -1 if q has no such arc.

        A state has the arcs of its origin but the one lost, and an arc made later if it had the arc's left part when that was made.
        """
        if self.target[x] < 0:
            return -1
        while q:
            u, until = self.label[q], self.made[q]
            z, later = x, 1 << 60
            while z >= 0:
                rule = self.lost.get((u, z))
                if rule is not None and rule <= until and rule <= later:
                    return -1
                later, z = self.born[z], self.left[z]
            q = self.first[u]
        return self.target[x]

    def spell(self) -> None:
        """The spelling of all tokens with arcs, as a tree: the nodes behind each node by symbol, and the token that ends there."""
        self.behind: list[dict[int, int]] = [{}]
        self.ends = [-1]
        for token, state in enumerate(self.target):
            node = 0
            for c in self.labels[token] if state >= 0 else b"":
                node = self.behind[node].setdefault(c, len(self.ends))
                if node == len(self.ends):
                    self.behind.append({})
                    self.ends.append(-1)
            if node:
                self.ends[node] = token

    def restart(self, key: tuple[int, ...]) -> int:
        """Empty the symbol table but for one state; its number."""
        self.numbers = {key: 0}
        self.rows: list[dict[int, int]] = [{}]
        self.held = [key]
        return 0

    def step(self, state: int, symbol: int) -> int:
        """Make the entry of the symbol table for one state and symbol.

        A state's key is the token that ends here, then a number for each token state and the node reached since.
        """
        token, reached = -1, []
        for pair in self.held[state][1:]:
            node = self.behind[pair & _NODE].get(symbol)
            if node is None:
                continue
            if self.behind[node]:
                reached.append(pair & ~_NODE | node)
            if token < 0 <= self.ends[node] and self.arc(pair >> 32, self.ends[node]) >= 0:
                token = self.ends[node]
        if token < 0:
            raise ValueError(f"the vocabulary has no symbol {symbol}")
        key = (token, *reached, self.target[token] << 32)
        number = self.numbers.get(key)
        if number is None:
            if len(self.held) >= self.most:
                return self.restart(key)
            number = self.numbers[key] = len(self.held)
            self.rows.append({})
            self.held.append(key)
        self.rows[state][symbol] = number
        return number

    def word(self, symbols: bytes) -> list[int]:
        """The tokens of one pre-split word."""
        if len(self.held) >= self.most or self.held[0][0] >= 0:
            self.restart((-1, 0))
        state, last = 0, []
        for c in symbols:
            after = self.rows[state].get(c)
            state = self.step(state, c) if after is None else after
            last.append(self.held[state][0])
        out, at = [], len(last)
        while at:
            out.append(last[at - 1])
            at -= len(self.labels[out[-1]])
        return out[::-1]

    def decode(self, ids: list[int]) -> str:
        """The text of token ids; bytes that are no UTF-8 become U+FFFD."""
        return b"".join(map(self.labels.__getitem__, ids)).decode("utf-8", "replace")


class Encoder:
    """Whole texts to ids, with a cache of words. Words are split by the library's byte-level rule."""

    def __init__(self, spec: str, room: int = CACHE_WORDS):
        from tokenizers import pre_tokenizers

        self.automaton, self.room = Automaton(spec), room
        self.library_split = pre_tokenizers.ByteLevel(add_prefix_space=False).pre_tokenize_str
        self.words: dict[str, bytes] = {}
        names = sorted(self.automaton.specials, key=len, reverse=True)
        self.special = re.compile("(" + "|".join(map(re.escape, names)) + ")") if names else None

    def split(self, text: str) -> list[str]:
        """Pre-split words; the concatenation is the text."""
        if _KNOWN.fullmatch(text):
            return _WORDS.findall(text)
        plain = not (_RUNS.search(text) or text[0].isspace() or text[-1].isspace())
        first, *rest = text.split(" ") if plain else _BLANK.split(text)
        out = []
        for piece in [first, *[" " + x for x in rest]]:
            if _KNOWN.fullmatch(piece):
                out += _WORDS.findall(piece)
            else:
                out += [piece[a:b] for _, (a, b) in self.library_split(piece)]
        return out

    def encode(self, text: str | None) -> np.ndarray:
        """Ids as unsigned 32-bit integers."""
        found: list[bytes] = []
        for part in self.special.split(text or "") if self.special else [text or ""]:
            if self.special and part in self.automaton.specials:
                found.append(array("I", [self.automaton.specials[part]]).tobytes())
            elif part:
                words, known = self.split(part), self.words
                new = {w for w in words if w not in known}
                if len(known) + len(new) > self.room:
                    known.clear()
                    new = set(words)
                made = {w: array("I", self.automaton.word(w.encode())).tobytes() for w in new}
                known.update((w, ids) for w, ids in made.items() if len(w) <= CACHE_LENGTH)
                found += [known[w] if w in known else made[w] for w in words]
        return np.frombuffer(b"".join(found), np.uint32)


_encoders: dict[str, Encoder] = {}


def encoder_of(spec: str) -> Encoder:
    """One encoder for each vocabulary in a worker process, kept over its tasks."""
    key = hashlib.sha256(spec.encode()).hexdigest()
    if key not in _encoders:
        _encoders.clear()
        _encoders[key] = Encoder(spec)
    return _encoders[key]


def round_trip(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, n_tokens, ids, ids_sha256, decoded, decoded_sha256) of every whole text, and the columns in ``keep``.

    ``ids``: little-endian unsigned 32-bit integers. ``decoded`` comes from the ids.
    """
    with open(tokenizer_path, encoding="utf-8") as f:
        spec = docs.sparkSession.sparkContext.broadcast(f.read())
    kinds = {c: t for c, t in docs.dtypes if c in keep}
    schema = "doc_id long, n_tokens long, ids binary, ids_sha256 string, decoded string, decoded_sha256 string" + "".join(f", `{c}` {kinds[c]}" for c in keep)
    names = ["doc_id", "n_tokens", "ids", "ids_sha256", "decoded", "decoded_sha256", *keep]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(spec.value)
        decimal = [str(i) for i in range(len(encoder.automaton.labels))]
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part, rows = batch.slice(at, 256), []
                for text in part.column(1):
                    raw = encoder.encode(text.as_py())
                    ids = raw.tolist()
                    decoded = encoder.automaton.decode(ids)
                    listed = ",".join(map(decimal.__getitem__, ids))
                    rows.append((len(ids), raw.astype("<u4").tobytes(), hashlib.sha256(listed.encode()).hexdigest(), decoded, hashlib.sha256(decoded.encode()).hexdigest()))
                types = [pa.int64(), pa.binary(), pa.string(), pa.string(), pa.string()]
                cols = [pa.array([r[k] for r in rows], t) for k, t in enumerate(types)]
                yield pa.record_batch([part.column(0), *cols, *part.columns[2:]], names=names)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), *keep).mapInArrow(run, schema)
