"""Per-text kernels over UTF-8 bytes, run inside Arrow batches."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash

#: Characters that count as symbols.
SYMBOLS = b"#*$%&|<>"
_SPACE = b" \t\n\x0b\x0c\r"


class _WordHash(dict):
    """word bytes -> 64-bit hash; emptied when large, so memory stays bounded."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 200_000:
            self.clear()
        value = xxhash.xxh3_64_intdigest(word)
        if len(word) <= 64:
            self[word] = value
        return value


_hashes = _WordHash()


#: Rows of a batch that are Python objects at a time.
SLICE = 256


def utf8(column: pa.Array | pa.ChunkedArray):
    """The strings' UTF-8 bytes, without decoding them, a slice at a time."""
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    for at in range(0, len(column), SLICE):
        yield from column.slice(at, SLICE).cast(kind).to_pylist()


def rows_of(batch: pa.RecordBatch, *names: str):
    """Tuples of the named columns, a slice at a time."""
    for at in range(0, batch.num_rows, SLICE):
        yield from zip(*(batch.column(c).slice(at, SLICE).to_pylist() for c in names))


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(_hashes.__getitem__, words), dtype=np.uint64, count=len(words))


def window_hashes(words: np.ndarray, size: int) -> np.ndarray:
    """64-bit hashes of every run of `size` words (order matters), well mixed."""
    n = len(words) - size + 1
    out = np.zeros(max(n, 0), dtype=np.uint64)
    for k in range(size if n > 0 else 0):
        out *= np.uint64(0x9E3779B97F4A7C15)
        out += words[k:k + n]
        out ^= out >> np.uint64(29)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    out ^= out >> np.uint64(32)
    return out


def code_points(data: bytes) -> int:
    if data.isascii():
        return len(data)
    return int(np.count_nonzero((np.frombuffer(data, dtype=np.uint8) & 0xC0) != 0x80))


def text_stats(data: bytes | None) -> tuple[int, int, int, int, int]:
    """(words, code points in words, symbols, repeated lines, words in repeated 3-word windows)."""
    return window_stats(data)[:5]


def window_stats(data: bytes | None, words: list[bytes] | None = None, hashes: np.ndarray | None = None) -> tuple[int, int, int, int, int, int]:
    """`text_stats`, and the number of 3-word windows that are equal to an earlier one; words and their hashes, if known."""
    data = data or b""
    words = data.split() if words is None else words
    chars = code_points(data) - sum(map(data.count, (bytes([c]) for c in _SPACE)))
    symbols = sum(map(data.count, (bytes([c]) for c in SYMBOLS)))
    lines = [x for x in data.split(b"\n") if x and not x.isspace()]
    repeats = again = 0
    if len(words) > 3:
        grams = window_hashes(word_hashes(words) if hashes is None else hashes, 3)
        order = np.argsort(grams)
        same = grams[order[1:]] == grams[order[:-1]]
        if same.any():
            hit = np.zeros(len(words), dtype=bool)
            at = np.union1d(order[1:][same], order[:-1][same])
            for k in range(3):
                hit[at + k] = True
            repeats, again = int(hit.sum()), int(same.sum())
    return len(words), chars, symbols, len(lines) - len(set(lines)), repeats, again


def shingles(data: bytes | None) -> np.ndarray:
    """Sorted distinct hashes of the 5-word windows of a lower-cased text.

    Shorter texts have their whole word sequence as the one shingle; texts without words none.
    """
    words = (data or b"").lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint64)
    hashes = word_hashes(words)
    return np.unique(window_hashes(hashes, 5 if len(words) >= 5 else len(words)) ^ np.uint64(0 if len(words) >= 5 else len(words)))
