"""Byte-pair encoding and decoding through an index of pair occurrences.

The distinct pre-tokens of a partition are laid end to end as linked symbols.
Each pair of neighbours maps to all its positions; the active ranks are taken
in ascending order, a rank merges every position of its pair, and only the
lists of the pairs next to a merge change.  Ranks that a merge uncovers below
the one in hand are taken first, so the result equals merging word by word.

Reads the ``tokenizers`` JSON form: BPE with or without a word-end suffix,
byte-level symbols, the NFC / replace / lower-case normalisers, a removing
pattern split, and special tokens that are matched in the raw text.  Decoding
follows the library's rule without a decoder: tokens joined by a space.

Defined cases: a null text counts as empty and gives no ids; an empty table
gives an empty result; texts of any length are encoded whole.
"""

from __future__ import annotations

import contextlib
import gc
import hashlib
import heapq
import json
import re
import sys
import unicodedata
from array import array
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from . import text as tx

#: Outside Latin, Greek, Cyrillic, general punctuation, kana, Han and Hangul.
UNSETTLED = re.compile("[^\u0000-\u052f\u2000-\u206f\u20a0-\u20bf\u3040-\u3096\u30a1-\u30fa\u4e00-\u9fa5\uac00-\ud7a3]")
if array("I").itemsize != 4 or sys.byteorder != "little":
    raise ImportError("ids are written as little-endian unsigned 32-bit integers")
CACHE_WORDS = 600_000  # of a task; the cache starts anew beyond it


def _byte_symbols() -> list[str]:
    """The byte-level alphabet: printable bytes stand for themselves, others follow from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, nxt = [""] * 256, 256
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b], nxt = chr(nxt), nxt + 1
    return out


class Vocabulary:
    """A tokenizer file, read with plain Python."""

    def __init__(self, body: str):
        spec, self.body, self.library = json.loads(body), body, None
        model = spec["model"]
        if model["type"] != "BPE" or model.get("continuing_subword_prefix") or model.get("byte_fallback") or model.get("ignore_merges"):
            raise ValueError("not a kind of BPE that this reads")
        self.ids: dict[str, int] = dict(model["vocab"])
        self.suffix: str = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens = {v: k for k, v in {**self.ids, **self.special}.items()}
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.pair_of = [(self.ids[a], self.ids[b], self.ids[a + b]) for a, b in pairs]
        self.rank_of: dict[int, int] = {}
        for k, (a, b, _) in enumerate(self.pair_of):
            self.rank_of[a << 32 | b] = k
        self.symbols = _byte_symbols()
        self.inner = [self.ids.get(c, -1) for c in self.symbols]
        self.final = [self.ids.get(c + self.suffix, -1) for c in self.symbols]
        self.steps = self._steps(spec["normalizer"])
        self.pattern = self._pattern(spec["pre_tokenizer"])
        self.cut = regex.compile("|".join(regex.escape(t) for t in sorted(self.special, key=len, reverse=True))) if self.special else None

    @staticmethod
    def _steps(spec: dict | None) -> list[tuple]:
        out = []
        for s in (spec or {}).get("normalizers", [spec] if spec else []):
            if s["type"] == "NFC":
                out.append(("nfc",))
            elif s["type"] == "Lowercase":
                out.append(("lower",))
            elif s["type"] == "Replace":
                # The library's white space is Unicode's; the regex module agrees under \p{White_Space}.
                out.append(("replace", regex.compile(s["pattern"]["Regex"].replace(r"\s", r"\p{White_Space}")), s["content"]))
            else:
                raise ValueError(f"unknown normaliser {s['type']}")
        return out

    @staticmethod
    def _pattern(spec: dict):
        for s in spec.get("pretokenizers", [spec]):
            if s["type"] == "Split":
                return regex.compile(s["pattern"]["Regex"].replace(r"[^\s", r"[^\p{White_Space}"))
        raise ValueError("no pattern in the pre-tokenizer")

    def normalise(self, text: str) -> str:
        for s in self.steps:
            if s[0] == "nfc":
                text = text if text.isascii() else unicodedata.normalize("NFC", text)
            elif s[0] == "lower":
                # Letter by letter, as the library has it: no final form of sigma.
                text = text.replace("Σ", "σ").lower() if "Σ" in text else text.lower()
            else:
                text = s[1].sub(s[2], text)
        return text

    def _plain(self, text: str) -> list[str]:
        """Pre-tokens of a text without special tokens.

        Character classes change between Unicode versions, so a text with
        characters outside long-settled blocks is cut by the library's own
        normaliser and pre-tokenizer; its merges are still made here.
        """
        if text.isascii() or not UNSETTLED.search(text):
            return self.pattern.findall(self.normalise(text))
        if self.library is None:
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_str(self.body)
            self.bytes_of = {c: b for b, c in enumerate(self.symbols)}
        parts = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        return [bytes(self.bytes_of[c] for c in w).decode("utf-8") for w, _ in parts]

    def split(self, text: str) -> Iterable[str]:
        """Pre-tokens; special tokens come out as they are."""
        if not self.cut or "<|" not in text:
            return self._plain(text)
        out, at = [], 0
        for m in self.cut.finditer(text):
            out += self._plain(text[at : m.start()])
            out.append(Special(m[0]))
            at = m.end()
        return out + self._plain(text[at:])

    def first_symbols(self, word: str) -> list[int]:
        raw = word.encode("utf-8")
        if not raw:
            return []
        inner = self.inner
        out = [inner[b] for b in raw]
        out[-1] = self.final[raw[-1]]
        return out if min(out) >= 0 else [x for x in out if x >= 0]


class Special(str):
    """A special token in a text."""

    __slots__ = ()


def encode_words(words: list[str], vocab: Vocabulary) -> list[list[int]]:
    """Ids of each word, all merged together through the pair index.

    A pair is known by its rank: ``where`` maps a rank to the positions of the
    left symbols of its pair.
    """
    rank_of, pair_of, first_symbols = vocab.rank_of, vocab.pair_of, vocab.first_symbols
    sym: list[int] = []
    nxt: list[int] = []
    prev: list[int] = []
    heads: list[int] = []
    where: dict[int, list[int]] = {}
    for w in words:
        ids = first_symbols(w)
        base, n = len(sym), len(ids)
        if not n:
            heads.append(-1)
            continue
        heads.append(base)
        sym += ids
        prev.append(-1)
        prev += range(base, base + n - 1)
        nxt += range(base + 1, base + n)
        nxt.append(-1)
        left = ids[0]
        for k in range(1, n):
            right = ids[k]
            rank = rank_of.get(left << 32 | right)
            if rank is not None:
                if rank in where:
                    where[rank].append(base + k - 1)
                else:
                    where[rank] = [base + k - 1]
            left = right
    active = list(where)
    heapq.heapify(active)
    push, pop = heapq.heappush, heapq.heappop
    while active:
        rank = pop(active)
        spots = where.pop(rank, None)
        if not spots:
            continue
        spots.sort()
        left, right, made = pair_of[rank]
        for k, i in enumerate(spots):
            if sym[i] != left:
                continue
            j = nxt[i]
            if j < 0 or sym[j] != right:
                continue
            after, before = nxt[j], prev[i]
            sym[i], sym[j], nxt[i] = made, -1, after
            sooner = False
            if after >= 0:
                prev[after] = i
                new = rank_of.get(made << 32 | sym[after])
                if new is not None:
                    sooner = new < rank
                    if new in where:
                        where[new].append(i)
                    else:
                        where[new] = [i]
                        push(active, new)
            if before >= 0:
                new = rank_of.get(sym[before] << 32 | made)
                if new is not None:
                    sooner = sooner or new < rank
                    if new in where:
                        where[new].append(before)
                    else:
                        where[new] = [before]
                        push(active, new)
            if sooner and k + 1 < len(spots):
                if rank not in where:
                    where[rank] = []
                    push(active, rank)
                where[rank] += spots[k + 1 :]
                break
    out = []
    for i in heads:
        ids = []
        while i >= 0:
            ids.append(sym[i])
            i = nxt[i]
        out.append(ids)
    return out


class Encoder:
    """Encodes texts a piece at a time, with the words of earlier pieces at hand."""

    def __init__(self, body: str):
        self.vocab = Vocabulary(body)
        self.known: dict[str, tuple[bytes, str]] = {}

    def learn(self, words: set[str]) -> None:
        new = [w for w in words if w not in self.known]
        if len(self.known) + len(new) > CACHE_WORDS:
            self.known = {}
            new = list(words)
        tokens = self.vocab.tokens
        for w, ids in zip(new, encode_words(new, self.vocab)):
            self.known[w] = (array("I", ids).tobytes(), " ".join([tokens[i] for i in ids]))

    def decode(self, ids: Iterable[int]) -> str:
        return " ".join(self.vocab.tokens[i] for i in ids if i in self.vocab.tokens)

    def encode(self, texts: list[str]) -> list[tuple[bytes, str]]:
        """Of each text: its ids as little-endian unsigned 32-bit integers, and what they decode to."""
        split = [self.vocab.split(t) for t in texts]
        distinct = set().union(*split) if split else set()
        self.learn({w for w in distinct if type(w) is str})
        known, special, out = self.known, self.vocab.special, []
        for text, words in zip(texts, split):
            if "<|" in text and any(type(w) is Special for w in words):
                got = [(special[w].to_bytes(4, "little"), str(w)) if type(w) is Special else known[w] for w in words]
            else:
                got = [known[w] for w in words]
            out.append((b"".join([g[0] for g in got]), " ".join([g[1] for g in got if g[1]])))
        return out


@contextlib.contextmanager
def _no_collection() -> Iterator[None]:
    """Encoding makes many small lists and no cycles; the collector would go over the cache again and again."""
    was = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if was:
            gc.enable()


_encoders: dict[str, Encoder] = {}


def _encoder(body: str) -> Encoder:
    """One encoder for each vocabulary and Python worker."""
    key = hashlib.sha256(body.encode()).hexdigest()
    if key not in _encoders:
        _encoders[key] = Encoder(body)
    return _encoders[key]


def read_vocabulary(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        return f.read()


def encode(docs: DataFrame, path: str, text: str = "text", decode: bool = True) -> DataFrame:
    """All columns, with ``token_ids`` (binary, little-endian unsigned 32-bit), ``n_tokens`` and, if asked for, ``decoded``."""
    new = {"token_ids": T.BinaryType(), "n_tokens": T.LongType()} | ({"decoded": T.StringType()} if decode else {})
    kept = [f for f in docs.schema.fields if f.name not in new]
    schema = T.StructType([*kept, *(T.StructField(k, v) for k, v in new.items())])
    body = docs.sparkSession.sparkContext.broadcast(read_vocabulary(path))  # one file, read by the driver alone

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _encoder(body.value)
        for batch in batches:
            for p in tx.pieces(batch.column(text), words=False):
                with _no_collection():
                    got = coder.encode([p.text(r) for r in range(p.rows)])
                columns = {"token_ids": pa.array([g[0] for g in got], pa.binary()), "n_tokens": pa.array([len(g[0]) // 4 for g in got], pa.int64())}
                if decode:
                    columns["decoded"] = pa.array([g[1] for g in got], pa.string())
                yield tx.with_columns(batch.slice(p.first, p.rows), **columns)

    return docs.select(*(f.name for f in kept)).mapInArrow(run, schema)


def decode(tokens: DataFrame, path: str, ids: str = "token_ids", out: str = "decoded") -> DataFrame:
    """All columns, with the text that each row's ids stand for; null ids decode to an empty text."""
    kept = [f for f in tokens.schema.fields if f.name != out]
    schema = T.StructType([*kept, T.StructField(out, T.StringType())])
    body = tokens.sparkSession.sparkContext.broadcast(read_vocabulary(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _encoder(body.value)
        for batch in batches:
            texts = [coder.decode(np.frombuffer(x or b"", "<u4").tolist()) for x in batch.column(ids).to_pylist()]
            yield tx.with_columns(batch, **{out: pa.array(texts, pa.string())})

    return tokens.select(*(f.name for f in kept)).mapInArrow(run, schema)
