"""Byte-level BPE as a deterministic automaton over tokens.

The automaton starts with one state that every byte loops on. Merges are compiled in order of rank by gadgets: for the
merge of ``a`` and ``b``, the state that ``a`` leads to is replaced, as ``a``'s goal, by a copy that refuses ``b``; and
wherever ``a`` may be read, so may the new token, which leads to where ``b`` led. What it accepts, in the end, is just the
token sequences that merging in order of rank yields, one for each word. All arcs of a token lead to
one state and a copy differs from its original by one refused token, so the tables are as long as the vocabulary: a
state's arc for a token is looked up along the line of copies that the state comes from and, for states older than the
token, at the token's left part. Arcs looked up once are kept.

A pre-split word is encoded by running its bytes through the automaton, longest arc first: the accepted path is unique,
so a position that was left in vain needs no second visit. Decoding emits the byte labels of the arcs. Each worker keeps
the paths of words it has met.

Defined results. Null and empty texts: no tokens. Very long texts: whole. The special token's string within a text is the
special token. Null or repeated ids and repeated rows: encoded like any others. Other columns: not read by the query.
"""

from __future__ import annotations

import hashlib
import json
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import ArrayType, IntegerType, LongType, StringType, StructField, StructType

from .common import release, slices, table

#: Bytes of words and paths, and numbers of arcs and of beginnings, that a worker keeps before it starts over.
CACHE_BYTES, CACHE_ARCS, CACHE_STARTS = 24 << 20, 400_000, 200_000
#: Fixed value: the pattern by which byte-level BPE of this kind splits a text into words.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: The same for texts whose characters all lie below U+0250, with the classes spelled out.
_L, _N, _S = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\u024f", "0-9\xb2\xb3\xb9\xbc-\xbe", "\\t-\\r \x85\xa0"
LATIN_SPLIT = f"'s|'t|'re|'ve|'m|'ll|'d| ?[{_L}]+| ?[{_N}]+| ?[^{_S}{_L}{_N}]+|[{_S}]+(?![^{_S}])|[{_S}]+"


def _byte_names() -> dict[str, int]:
    """The printable stand-ins under which byte-level vocabularies write bytes."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def load_vocabulary(path: str) -> dict:
    """Tokens, merges and special tokens of a ``tokenizers`` JSON file of byte-level BPE."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    names = _byte_names()
    label = lambda s: bytes(names[c] for c in s)
    vocab = spec["model"]["vocab"]
    merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
    return {
        "labels": {i: label(t) for t, i in vocab.items()},
        "merges": [(vocab[a], vocab[b], vocab[a + b]) for a, b in merges],
        "special": {t["content"]: t["id"] for t in spec.get("added_tokens", [])},
    }


class _Paths(dict):
    """Packed ids (little-endian 32-bit) of the words met so far."""

    def __init__(self, automaton: Automaton):
        super().__init__()
        self.automaton, self.held = automaton, 0

    def __missing__(self, word: str) -> bytes:
        ids = self.automaton.path(word.encode("utf-8", "surrogatepass"))
        got = b"".join([t.to_bytes(4, "little") for t in ids])
        self.held += 200 + len(word) + len(got)  # with what Python takes for an entry
        if self.held > CACHE_BYTES:
            self.clear()
            self.held = 200 + len(word) + len(got)
        self[word] = got
        return got


def splitter():
    """The function that cuts a text into words; texts of Latin letters alone go by a faster, equal pattern."""
    narrow, wide, other = re.compile(LATIN_SPLIT).findall, regex.compile(SPLIT).findall, re.compile("[^\x00-\u024f]").search
    return lambda text: wide(text) if other(text) else narrow(text)


class Automaton:
    """The compiled tables and the two directions."""

    def __init__(self, vocabulary: dict):
        size = max([*vocabulary["labels"], *vocabulary["special"].values()]) + 1
        self.labels = [b""] * size
        for i, b in vocabulary["labels"].items():
            self.labels[i] = b
        self.special = vocabulary["special"]
        for s, i in self.special.items():
            self.labels[i] = s.encode()
        self.left, self.right = array("i", [-1]) * size, array("i", [-1]) * size  # the two parts of a token
        self.born = array("i", [-1]) * size  # rank of a token; bytes are there from the start
        self.goal = array("i", [0]) * size  # state after a token
        self.made, self.line = array("i", [-1]), array("i", [-1])  # by state: rank of its gadget, token whose goal it was made for
        self.refused: dict[int, int] = {}  # (token, next token) to the rank of the gadget by which a copy refuses it
        for rank, (a, b, ab) in enumerate(vocabulary["merges"]):
            before, after_b = self.goal[a], self.goal[b]
            if not self._open(before, b):
                continue  # the pair can never stand side by side: a merge without use
            self.made.append(rank)
            self.line.append(a)
            self.refused[a << 20 | b] = rank
            self.goal[a] = len(self.made) - 1
            self.left[ab], self.right[ab], self.born[ab], self.goal[ab] = a, b, rank, after_b
        live = {i for i in vocabulary["labels"] if self.born[i] >= 0 or len(self.labels[i]) == 1}
        self.ids = {self.labels[i]: i for i in live}
        self.lengths: dict[bytes, tuple[int, ...]] = {}  # by the next four bytes: lengths of tokens that may begin here, longest first
        by_four: dict[bytes, set[int]] = {}
        for b in self.ids:
            if len(b) >= 4:
                by_four.setdefault(b[:4], set()).add(len(b))
        for four, found in by_four.items():
            self.lengths[four] = (*sorted(found - {4}, reverse=True), *self._short(four))
        self.arcs: dict[int, bool] = {}
        self.paths = _Paths(self)

    def _short(self, four: bytes) -> tuple[int, ...]:
        return tuple(k for k in range(len(four), 0, -1) if four[:k] in self.ids)

    def _open(self, state: int, token: int) -> bool:
        """Whether a state has an arc for a token: no copy on its line refuses the token, nor, up to when the token was
        born, the left part from which the arc was made."""
        refused, born = self.refused, self.born
        before = 1 << 30
        while True:
            line, until = self.line[state], self.made[state]
            while line >= 0:
                rank = refused.get(line << 20 | token)
                if rank is not None and rank <= until and rank <= before:
                    return False
                until, line = born[line] - 1, self.right[line]
            if self.left[token] < 0:
                return True
            before, token = born[token], self.left[token]

    def path(self, word: bytes) -> list[int]:
        """The accepted path of a word's bytes."""
        if (one := self.ids.get(word)) is not None:
            return [one]  # made by merging just those bytes, so it is their path
        end, at, state, get, arcs, goal = len(word), 0, 0, self.ids.get, self.arcs, self.goal
        tokens: list[int] = []
        back: list[tuple] = []  # what to go back to: place, state and the lengths not yet tried there
        dead: set[int] = set()
        tries = iter(self._lengths_at(word, 0))
        while True:
            for k in tries:
                to = at + k
                if to > end or (token := get(word[at:to])) is None or to in dead:
                    continue
                key = state << 20 | token
                if (ok := arcs.get(key)) is None:
                    ok = arcs[key] = self._open(state, token)
                if ok:
                    tokens.append(token)
                    if to == end:
                        if len(arcs) > CACHE_ARCS:
                            arcs.clear()
                        return tokens
                    back.append((at, state, tries))
                    at, state, tries = to, goal[token], iter(self._lengths_at(word, to))
                    break
            else:
                dead.add(at)
                tokens.pop()  # the automaton accepts every word, so there is one to go back on
                at, state, tries = back.pop()

    def _lengths_at(self, word: bytes, at: int) -> tuple[int, ...]:
        four = word[at : at + 4]
        got = self.lengths.get(four)
        if got is None:
            if len(self.lengths) > CACHE_STARTS:
                return self._short(four)
            got = self.lengths[four] = self._short(four)
        return got

    def encode(self, text: str, split) -> bytes:
        """All ids of a text, packed; ``split`` yields its words."""
        if self.special and any(s in text for s in self.special):
            cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")")
            return b"".join(self.special[p].to_bytes(4, "little") if p in self.special else self.encode_plain(p, split) for p in cut.split(text) if p)
        return self.encode_plain(text, split)

    def encode_plain(self, text: str, split) -> bytes:
        return b"".join(map(self.paths.__getitem__, split(text)))

    def decode(self, packed: bytes) -> bytes:
        """The text of packed ids; bytes that are not UTF-8 become replacement characters."""
        raw = b"".join(map(self.labels.__getitem__, memoryview(packed).cast("I")))
        try:
            raw.decode()
            return raw
        except UnicodeDecodeError:
            return raw.decode(errors="replace").encode()


_LOADED: dict[int, Automaton] = {}


def _worker(vocabulary_broadcast) -> Automaton:
    """One automaton a worker process, compiled from the broadcast vocabulary when first needed."""
    key = vocabulary_broadcast._jbroadcast_id if hasattr(vocabulary_broadcast, "_jbroadcast_id") else id(vocabulary_broadcast)
    if key not in _LOADED:
        _LOADED.clear()
        _LOADED[key] = Automaton(vocabulary_broadcast.value)
    return _LOADED[key]


def encode_decode(df: DataFrame, vocabulary_path: str, text_col: str = "text", extra: tuple[str, ...] = ()) -> DataFrame:
    """``df`` without the text, with ``n_tokens, ids_sha256, decoded_sha256`` and, when named in ``extra``, ``ids`` and ``decoded``."""
    shared = df.sparkSession.sparkContext.broadcast(load_vocabulary(vocabulary_path))  # as large as the vocabulary
    added = ["n_tokens", "ids_sha256", "decoded_sha256", *extra]
    kept = [c for c in df.columns if c not in {text_col, *added}]
    kinds = {"n_tokens": LongType(), "ids": ArrayType(IntegerType())}
    schema = StructType([*df.select(*kept).schema.fields, *(StructField(c, kinds.get(c, StringType())) for c in added)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        auto, split = _worker(shared), splitter()
        for whole in batches:
            for b in slices(whole, len(kept)):
                n, ids, back, packed_all, texts = [], [], [], [], []
                for t in b.column(len(kept)).to_pylist():
                    packed = auto.encode(t, split) if t else b""
                    raw = auto.decode(packed)
                    n.append(len(packed) // 4)
                    ids.append(hashlib.sha256(packed).hexdigest())
                    back.append(hashlib.sha256(raw).hexdigest())
                    if "ids" in extra:
                        packed_all.append(packed)
                    if "decoded" in extra:
                        texts.append(raw.decode())
                cols = [*b.columns[: len(kept)], pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())]
                if "ids" in extra:
                    starts = pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32))
                    lists = pa.ListArray.from_arrays(starts, pa.array(np.frombuffer(b"".join(packed_all), np.int32)))
                cols += [lists if c == "ids" else pa.array(texts, pa.string()) for c in extra]
                yield pa.RecordBatch.from_arrays(cols, [*kept, *added])
            release()

    return df.select(*kept, text_col).mapInArrow(run, schema)


def vocabulary_file() -> str:
    from spark_influence import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op2_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(table(spark, sf_dir, "documents").select("doc_id", "text"), vocabulary_file())


QUERIES = {"op2_bpe": op2_bpe}
ORACLES: dict[str, str] = {}
