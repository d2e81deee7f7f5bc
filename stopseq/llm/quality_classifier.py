"""Quality classifier from weak labels.

Heuristic labellers vote good (1), bad (0) or abstain (-1) on every text. Votes are counted by
pattern over the whole table, at most 3^labellers rows, and expectation-maximisation
on these counts estimates the share of good texts and, for each labeller and class, how often it votes good, votes
bad and abstains; its accuracy follows from these. Labellers that only ever vote one way, or that
abstain more on one class, so count for what they say. The first posterior is the share of good
votes, which fixes which class is the good one. A pattern's posterior is the weak label.

A linear scorer over hashed words, word shapes and shares is then trained on the posteriors of `SAMPLE` texts (those
with the smallest hash of doc_id and text), and scores every whole text.

No true label is used; they serve tests. Null and empty texts have no words, score 0 and
aren't kept. Tables without texts give no row. Repeated rows are scored alike. A null
doc_id is scored as any other. Other columns aren't read.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernels
from .common import table

BUCKETS = 1 << 16
#: Bound on the texts that the scorer is trained on.
SAMPLE = 3000
#: Texts sent to the choice of the sample, as a multiple of it.
MARGIN = 2
EPOCHS = 6
_EXTRA = np.array([xxhash.xxh3_64_intdigest(f"stat{k}".encode()) % BUCKETS for k in range(6)])
KEEP = 0.5
LABELLERS = ("length", "symbols", "repeats", "lines", "capitals", "signs", "word_length", "stops", "others", "plain", "windows")
_LETTERS_AND_SPACE = bytes([*range(65, 91), *range(97, 123), *range(128, 256), *b" \t\n\x0b\x0c\r"])
_IN_PLAIN, _SIGNS = bytes([*range(65, 91), *range(97, 123), *range(128, 256), *b"'-"]), b".,;:!?*$%&#|<>"


@lru_cache(maxsize=100_000)
def _shape(case: str, length: int, signs: bytes) -> int:
    return xxhash.xxh3_64_intdigest(b"%s|%d|%s" % (case.encode(), length, signs)) % BUCKETS


class _Look(dict):
    """word -> bucket of its shape (case, length, signs behind), plus _PLAIN_BIT and _UPPER_BIT; emptied when large."""

    def __missing__(self, w: bytes) -> int:
        if len(self) > 300_000:
            self.clear()
        core, upper = w.rstrip(_SIGNS), w.isupper()
        signs = w[len(core):]
        found = _shape("U" if upper else "T" if w[:1].isupper() else "l", min(len(core), 14), signs[:3])
        # Plain: letters only, with at most one sign behind.
        found |= (_PLAIN_BIT if core and len(signs) < 2 and not core.translate(None, _IN_PLAIN) else 0) | (_UPPER_BIT if upper else 0)
        if len(w) <= 64:
            self[w] = found
        return found


_look = _Look()
_PLAIN_BIT, _UPPER_BIT = 1 << 20, 1 << 21


class Text:
    """A text's words, split and looked up once for votes and features."""

    def __init__(self, data: bytes | None):
        self.data = data or b""
        self.words = self.data.split()
        self.hashes = kernels.word_hashes(self.words)
        self.look = np.fromiter(map(_look.__getitem__, self.words), dtype=np.int64, count=len(self.words))
        self.stats = kernels.window_stats(self.data, self.words, self.hashes)


def votes(t: Text) -> list[int]:
    """One vote per labeller."""
    n, chars, symbols, dup_lines, repeats, again = t.stats
    if not n:
        return [0] + [-1] * (len(LABELLERS) - 1)
    lines = max(1, sum(1 for x in t.data.split(b"\n") if x and not x.isspace()))
    upper, plain = np.count_nonzero(t.look & _UPPER_BIT) / n, np.count_nonzero(t.look & _PLAIN_BIT) / n
    signs = t.data.count(b"!") + t.data.count(b"?")
    mean = chars / n
    stops = t.data.count(b". ") + t.data.count(b".\n") + t.data.endswith(b".")
    other = len(t.data.translate(None, _LETTERS_AND_SPACE))
    fresh = 1 - again / max(n - 2, 1)
    rate = lambda x, bad, good: 0 if x > bad else 1 if x <= good else -1
    return [
        0 if n < 20 else 1 if n >= 100 else -1, rate(symbols / n, 0.1, 0.01), rate(repeats / n, 0.4, 0.1), rate(dup_lines / lines, 0.4, 0.1),
        rate(upper, 0.4, 0.1), rate(signs / n, 0.3, 0.05), 1 if 3.5 <= mean <= 6 else 0 if mean < 2.5 or mean > 7 else -1,
        1 if stops and n / stops < 60 else 0 if n >= 40 and n > 200 * stops else -1, rate(other / max(chars, 1), 0.1, 0.06),
        1 if plain > 0.9 else 0 if plain < 0.7 else -1, -1 if n < 20 else 0 if fresh < 0.75 else 1 if fresh > 0.9 else -1,
    ]


def fit_labellers(patterns: np.ndarray, counts: np.ndarray, rounds: int = 300) -> tuple[float, np.ndarray]:
    """(share of good texts, rates): rates[labeller, vote + 1, class] is how often a labeller casts a vote (-1, 0 or 1) on a text of a class."""
    patterns, counts = np.asarray(patterns), np.asarray(counts, dtype=float)
    cast = np.stack([patterns == v for v in (-1, 0, 1)], axis=2).astype(float)
    p = ((patterns == 1).sum(axis=1) + 1) / ((patterns >= 0).sum(axis=1) + 2)
    for _ in range(rounds):
        weight = np.stack([counts * (1 - p), counts * p], axis=1)
        share = float((weight[:, 1].sum() + 1) / (counts.sum() + 2))
        rates = np.einsum("pkv,pc->kvc", cast, weight) + 1
        rates /= rates.sum(axis=1, keepdims=True)
        before, p = p, posterior(patterns, share, rates)
        if not len(p) or np.abs(p - before).max() < 1e-9:
            break
    return share, rates


def posterior(patterns: np.ndarray, share: float, rates: np.ndarray) -> np.ndarray:
    """P(good | votes) of each pattern."""
    patterns = np.asarray(patterns)
    gain = np.log(rates[:, :, 1] / rates[:, :, 0])
    odds = np.log(share / (1 - share)) + gain[np.arange(patterns.shape[1]), patterns + 1].sum(axis=1)
    return 1 / (1 + np.exp(-odds))


def accuracies(share: float, rates: np.ndarray) -> np.ndarray:
    """P(a labeller is right | it votes)."""
    each = rates[:, 1:, :] * np.array([1 - share, share])
    return (each[:, 0, 0] + each[:, 1, 1]) / each.sum(axis=(1, 2))


def hashed(t: Text) -> tuple[np.ndarray, np.ndarray]:
    """(buckets, values): square roots of the shares of words and of word shapes, and shares of repeats and the like."""
    if not t.words:
        return np.zeros(0, dtype=np.int64), np.zeros(0)
    own = (t.hashes % np.uint64(BUCKETS)).astype(np.int64)
    bucket, count = np.unique(np.concatenate([own, t.look % BUCKETS]), return_counts=True)
    n, _, symbols, lines, repeats, again = t.stats
    more = [symbols / n, repeats / n, again / n, lines / n, min(np.log1p(n) / 10, 1), 1.0]
    return np.concatenate([bucket, _EXTRA]), np.concatenate([np.sqrt(count / n), np.minimum(more, 3)])


def fit_scorer(rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, epochs: int = EPOCHS) -> np.ndarray:
    """Logistic regression on soft labels by adaptive gradient steps."""
    w, g, order = np.zeros(BUCKETS), np.full(BUCKETS, 1e-2), np.random.default_rng(4)
    for _ in range(epochs):
        for k in order.permutation(len(rows)):
            at, v = rows[k]
            if not len(at):
                continue
            d = (labels[k] - 1 / (1 + np.exp(-w[at] @ v))) * v
            np.add.at(g, at, d**2)
            np.add.at(w, at, 0.3 * d / np.sqrt(g[at]))
    return w


def _voted(batches):
    for b in batches:
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([_pattern(Text(x)) for x in kernels.utf8(b.column("text"))], pa.string())], names=["doc_id", "pattern"])


def _pattern(t: Text) -> str:
    return ",".join(map(str, votes(t)))


def _featured(batches):
    for b in batches:
        rows = [(*hashed(t), _pattern(t)) for t in map(Text, kernels.utf8(b.column("text")))]
        cols = list(zip(*rows)) if rows else [()] * 3
        yield pa.RecordBatch.from_arrays([b.column("h"), *(pa.array(c, k) for c, k in zip(cols, (pa.list_(pa.int64()), pa.list_(pa.float64()), pa.string())))], names=["h", "at", "v", "pattern"])


def _sampled(docs: DataFrame, rows: int, sample: int) -> list:
    """The features of the texts with the smallest hashes."""
    docs = docs.where("text is not null").select("text", F.xxhash64("doc_id", "text").alias("h"))
    least = lambda df: df.mapInArrow(_featured, "h long, at array<long>, v array<double>, pattern string").orderBy("h").limit(sample).collect()
    # Hashes are uniform, so the smallest of all lie below this bound; else every task would send `sample` texts to one.
    share_sent = min(1.0, MARGIN * sample / max(rows, 1))
    found = least(docs.where(F.col("h") <= min(int(share_sent * 2**64) - 2**63, 2**63 - 1)))
    # Only where most rows are equal can none lie below it.
    return found or least(docs.dropDuplicates(["h"]))


def classify(docs: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """(doc_id, pattern of votes, weak label, score, kept) for every row of docs(doc_id, text)."""
    docs = docs.select("doc_id", "text")
    counted = docs.mapInArrow(_voted, "doc_id long, pattern string").groupBy("pattern").count().collect()  # at most 3^labellers rows
    patterns = np.array([[int(x) for x in r["pattern"].split(",")] for r in counted], dtype=np.int64).reshape(len(counted), len(LABELLERS))
    share, rates = fit_labellers(patterns, np.array([r["count"] for r in counted]))
    weak = dict(zip((r["pattern"] for r in counted), posterior(patterns, share, rates).tolist()))
    rows = _sampled(docs, sum(r["count"] for r in counted), sample)
    rows.sort(key=lambda r: (r["h"], r["pattern"], r["at"], r["v"]))
    w = fit_scorer([(np.array(r["at"], dtype=np.int64), np.array(r["v"])) for r in rows], np.array([weak[r["pattern"]] for r in rows])).astype(np.float32)

    def scored(batches):
        for b in batches:
            out = []
            for t in map(Text, kernels.utf8(b.column("text"))):
                at, v = hashed(t)
                pattern = _pattern(t)
                out.append((pattern, weak[pattern], float(1 / (1 + np.exp(-w[at] @ v))) if len(at) else 0.0))
            cols = list(zip(*out)) if out else [()] * 3
            score = pa.array(cols[2], pa.float64())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(cols[0], pa.string()), pa.array(cols[1], pa.float64()), score, pa.array([x >= KEEP for x in cols[2]], pa.bool_())], names=["doc_id", "votes", "weak_label", "score", "kept"])

    return docs.mapInArrow(scored, "doc_id long, votes string, weak_label double, score double, kept boolean")


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"))
