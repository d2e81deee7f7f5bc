"""BPE encoding and decoding with a segment tree over adjacent pair ranks.

A word's symbols are leaves of a tree whose nodes hold the smallest (rank, position) of
an adjacent pair below them. The root is therefore the leftmost lowest-rank
merge; applying it changes two or three leaves, each updated along one path, so a
word of n symbols costs O(n log n) however long it is. Words repeat, so each worker keeps a
bounded table of finished words; it changes no result.

Texts are split at special tokens first, then normalised and split into words
as the vocabulary file says. Null and empty texts have no ids and decode to "".
Repeated rows are encoded each. Other columns aren't read.
"""

from __future__ import annotations

import hashlib
import json
import re
import struct
import unicodedata
from functools import lru_cache

import numpy as np
from stopseq import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from . import kernels
from .common import table

WORD_FILE = _tokenizer_assets.path("word_bpe_49k.json")
#: Words of up to MOST_CHARS characters are kept, up to MOST_WORDS of them.
MOST_WORDS, MOST_CHARS = 700_000, 40
_NONE = 1 << 62


class PairTree:
    """Smallest key among the adjacent pairs of a symbol sequence; a key is rank << 32 | position."""

    __slots__ = ("node", "size")

    def __init__(self, keys: list[int]):
        n = len(keys)
        size = self.size = 1 << (n - 1).bit_length() if n else 1
        node = self.node = [_NONE] * size + keys + [_NONE] * (size - n)
        for i in range(size - 1, 0, -1):
            a, b = node[2 * i], node[2 * i + 1]
            node[i] = a if a < b else b

    def set(self, at: int, key: int) -> None:
        node, i = self.node, at + self.size
        node[i] = key
        while i > 1:
            a, i = node[i ^ 1], i >> 1
            if a < key:
                key = a
            if node[i] == key:
                return
            node[i] = key


def merge(ids: list[int], rank_of: dict[int, int], merged_of: list[int]) -> list[int]:
    """Merge pairs until none is left, lowest rank first, leftmost among equals.

    rank_of: {left << 20 | right: rank}; merged_of: rank -> id.
    """
    n = len(ids)
    if n < 2:
        return ids
    rank = rank_of.get
    keys = [_NONE if (r := rank(a << 20 | b)) is None else r << 32 | i for i, (a, b) in enumerate(zip(ids, ids[1:]))]
    if min(keys) == _NONE:
        return ids
    tree = PairTree(keys)
    node, put = tree.node, tree.set
    ids, after, before = list(ids), list(range(1, n + 1)), list(range(-1, n - 1))
    while (low := node[1]) != _NONE:
        i = low & 0xFFFFFFFF
        j = after[i]
        now = ids[i] = merged_of[low >> 32]
        k = after[i] = after[j]
        ids[j] = -1
        if k < n:
            before[k] = i
            put(j, _NONE)
            r = rank(now << 20 | ids[k])
            put(i, _NONE if r is None else r << 32 | i)
        else:
            put(i, _NONE)
        h = before[i]
        if h >= 0:
            r = rank(ids[h] << 20 | now)
            put(h, _NONE if r is None else r << 32 | h)
    return [x for x in ids if x >= 0]


class _Known(dict):
    """word -> something made from its ids; shares its misses with the encoder."""

    def __init__(self, make):
        super().__init__()
        self.make = make

    def __missing__(self, word: str):
        found = self.make(word)
        if len(word) <= MOST_CHARS:
            if len(self) >= MOST_WORDS:
                self.clear()
            self[word] = found
        return found


def byte_letters() -> list[str]:
    """The printable letter for each byte: printable bytes are themselves, the others follow from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(others)) for b in range(256)]


class WordBpe:
    """Encoder and decoder for vocabularies of lower-cased words with an end-of-word suffix."""

    def __init__(self, file: str):
        spec = json.load(open(file, encoding="utf-8"))
        model = spec["model"]
        vocab, suffix = model["vocab"], model["end_of_word_suffix"] or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token = {i: t for t, i in vocab.items()} | {i: t for t, i in self.special.items()}
        self.rank_of = {vocab[a] << 20 | vocab[b]: rank for rank, (a, b) in enumerate(model["merges"])}
        self.merged_of = [vocab[a + b] for a, b in model["merges"]]
        letters = byte_letters()
        self.inner = [vocab[x] for x in letters]
        self.final = [vocab[x + suffix] for x in letters]
        self.split_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")")
        # Fixed value: the vocabulary's word pattern.
        self.words = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
        # Latin text: letters only from the ranges where every \w but digits and _ is a letter.
        self.latin = re.compile(r"[\x00-\x1b\x20-\x7fÀ-ÖØ-öø-ʯ‐-‧€]*")
        self.latin_words = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|[0-9]|(?:[^\s\w]|_)+")
        self.packed = _Known(lambda w: struct.pack(f"<{len(x := self.word(w))}I", *x))
        self.tokens = _Known(lambda w: " ".join(map(self.token.__getitem__, np.frombuffer(self.packed[w], dtype="<u4").tolist())))

    def word(self, word: str) -> list[int]:
        data = word.encode()
        return merge([self.inner[x] for x in data[:-1]] + [self.final[data[-1]]], self.rank_of, self.merged_of)

    def normal(self, text: str) -> str:
        if text.isascii():
            return text.lower()
        # Case is mapped letter by letter, so a final sigma isn't special.
        return unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()

    def encode(self, text: str) -> tuple[bytes, str]:
        """Little-endian ids and the decoded text: the tokens joined by spaces, since the file names no decoder."""
        ids, tokens = [], []
        for part in self.split_special.split(text) if "<|" in text else (text,):
            if part in self.special:
                ids.append(struct.pack("<I", self.special[part]))
                tokens.append(part)
                continue
            part = self.normal(part)
            words = self.latin_words.findall(part) if self.latin.fullmatch(part) else self.words.findall(part)
            if words:
                ids.append(b"".join(map(self.packed.__getitem__, words)))
                tokens.append(" ".join(map(self.tokens.__getitem__, words)))
        return b"".join(ids), " ".join(tokens)

    def decode(self, ids: list[int]) -> str:
        return " ".join(map(self.token.__getitem__, ids))


@lru_cache(maxsize=2)
def codec(file: str) -> WordBpe:
    return WordBpe(file)


def encode_texts(docs: DataFrame, file: str = WORD_FILE) -> DataFrame:
    """(doc_id, ids, decoded) of docs(doc_id, text): the operator's full outputs."""
    def run(batches):
        bpe = codec(file)
        for b in batches:
            rows = [bpe.encode(t or "") for t in b.column("text").to_pylist()]
            ids = [np.frombuffer(x, dtype="<u4").astype(np.int32) for x, _ in rows]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(ids, pa.list_(pa.int32())), pa.array([x for _, x in rows], pa.string())], names=["doc_id", "ids", "decoded"])
    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>, decoded string")


def digests(docs: DataFrame, file: str = WORD_FILE) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): the same, digested in the worker."""
    def run(batches):
        bpe = codec(file)
        for b in batches:
            rows = []
            for (t,) in kernels.rows_of(b, "text"):
                ids, decoded = bpe.encode(t or "")
                rows.append((len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(decoded.encode()).hexdigest()))
            cols = list(zip(*rows)) if rows else [()] * 3
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op6_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
