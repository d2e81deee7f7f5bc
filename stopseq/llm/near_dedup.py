"""MinHash near-duplicates with sequential Bayesian verification.

A text's set is its distinct 5-word shingles; two texts are linked when
intersection / union reaches `THRESHOLD` (the pipeline's stage: `STAGE_THRESHOLD`). Steps:

1. One pass over whole texts: shingle count, 128-bit key of the set and a
   signature of `BANDS` * `ROWS` minima. Texts with equal sets become one class, so
   copies cost one row each and no pair.
2. Banding puts classes into buckets. A pair at the threshold shares no bucket
   with probability (1 - THRESHOLD^ROWS)^BANDS, about 7e-9 here and 3e-6 at `STAGE_THRESHOLD`.
3. Each class is compared with the centre of each of its buckets, the member whose
   buckets are fullest (an original among its copies): at most
   `BANDS` pairs per class, however large the bucket. The comparison reads
   the signature in batches and stops as soon as the posterior probability (uniform
   prior) that the similarity reaches the threshold falls below `MISS`.
   Each class's best survivor is verified exactly on full sets.
4. Components of these links. Buckets that still hold two components are compared: members outside the bucket's
   largest component visit all of its members, each pair across components once, in the first
   bucket it shares. Hosts and visitors come in blocks of `BLOCK` members or `BLOCK_SHINGLES` shingles, so a bucket of n members with m
   visitors costs m * n / BLOCK rows, not n * n / BLOCK. A first pass over signatures and set sizes names the members with a surviving
   partner, a second brings their texts to the same blocks and verifies
   survivors exactly there. Blocks return links that join components, never
   all pairs. Pairs inside a component can't change it, so leaving them out loses nothing.

Null and empty texts, and texts without words, have no shingle and stay alone.
Repeated rows share a class; each gets its row. Rows that share a doc_id but not
a text share a component, which is linked with all that any of them is linked with. A null doc_id
has a null component unless a copy has an id, and isn't kept. Empty tables give
empty results. Columns other than doc_id and text aren't read.
"""

from __future__ import annotations

from functools import lru_cache
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernels
from .common import DOC_COLUMNS, Scratch, components, fresh_key, table

THRESHOLD = (85, 100)
STAGE_THRESHOLD = (80, 100)
BANDS, ROWS = 32, 5
BATCH = 32
MISS = 1e-6
BLOCK, BLOCK_SHINGLES = 256, 1 << 20
#: Up to so many ids (8 bytes each) are broadcast; more are joined by shuffle.
BROADCAST_IDS = 1_000_000

_random = np.random.default_rng(20240229)
_MULTIPLY = _random.integers(0, 2**64, BANDS * ROWS, dtype=np.uint64) | np.uint64(1)
_ADD = _random.integers(0, 2**64, BANDS * ROWS, dtype=np.uint64)


def signature(hashes: np.ndarray) -> np.ndarray:
    """uint32 minima of BANDS * ROWS permutations, over all shingles in cache-sized steps."""
    low = np.full(BANDS * ROWS, 2**64 - 1, dtype=np.uint64)
    step, room = 256, np.empty((256, BANDS * ROWS), dtype=np.uint64)
    for i in range(0, len(hashes), step):
        part = hashes[i:i + step, None]
        out = room[:len(part)]
        np.multiply(part, _MULTIPLY, out=out)
        np.add(out, _ADD, out=out)
        np.minimum(low, out.min(axis=0), out=low)
    return (low >> np.uint64(32)).astype(np.uint32)


@lru_cache
def least_matches(num: int, den: int, miss: float = MISS) -> tuple[tuple[int, int], ...]:
    """((compared, fewest matches that go on), ...) for each batch.

    With a uniform prior, m matches in n give Beta(m + 1, n - m + 1), whose tail above t is
    the chance of at most m successes in n + 1 trials of probability t.
    """
    t, out = num / den, []
    for n in range(BATCH, BANDS * ROWS + 1, BATCH):
        tail, m = 0.0, -1
        while tail < miss and m < n:
            m += 1
            tail += comb(n + 1, m) * t**m * (1 - t) ** (n + 1 - m)
        out.append((n, m))
    return tuple(out)


def survivors(a: np.ndarray, b: np.ndarray, threshold: tuple[int, int]) -> tuple[np.ndarray, np.ndarray]:
    """Rows of the signature arrays that survive all batches, and their matches."""
    alive, matches, at = np.arange(len(a)), np.zeros(len(a), dtype=np.int64), 0
    for n, least in least_matches(*threshold):
        if not len(alive):
            break
        matches = matches + (a[alive, at:n] == b[alive, at:n]).sum(axis=1)
        go = matches >= least
        alive, matches, at = alive[go], matches[go], n
    return alive, matches


def _signed(batches):
    for b in batches:
        rows = []
        for i, data in zip(b.column("doc_id").to_pylist(), kernels.utf8(b.column("text"))):
            h = kernels.shingles(data)
            if len(h):
                key = kernels.xxhash.xxh3_128_digest(h.tobytes())
                rows.append((i, len(h), key, signature(h).tobytes()))
            else:
                rows.append((i, 0, None, None))
        cols = list(zip(*rows)) if rows else [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.binary()), pa.array(cols[3], pa.binary())], names=["doc_id", "n_shingles", "set_key", "sig"])


def _banded(batches):
    mixer = np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for b in batches:
        sigs = b.column("sig").to_pylist()
        if not sigs:
            continue
        s = np.frombuffer(b"".join(sigs), dtype=np.uint32).reshape(len(sigs), BANDS, ROWS).astype(np.uint64)
        h = np.broadcast_to(mixer, s.shape[:2]).copy()
        for k in range(ROWS):
            h ^= s[:, :, k]
            h *= np.uint64(0xBF58476D1CE4E5B9)
            h ^= h >> np.uint64(31)
        ids = np.repeat(b.column("cls").to_numpy(zero_copy_only=False), BANDS)
        bands = np.tile(np.arange(BANDS, dtype=np.int32), len(sigs))
        yield pa.RecordBatch.from_arrays([pa.array(h.reshape(-1).view(np.int64)), pa.array(bands), pa.array(ids, pa.int64())], names=["bucket", "band", "cls"])


def _compare(threshold):
    def run(batches):
        for b in batches:
            n = b.num_rows
            if not n:
                continue
            a, c = (np.frombuffer(b"".join(b.column(x).to_pylist()), dtype=np.uint32).reshape(n, -1) for x in ("sig_a", "sig_b"))
            alive, matches = survivors(a, c, threshold)
            yield pa.RecordBatch.from_arrays([b.column("a").take(pa.array(alive)), b.column("b").take(pa.array(alive)), pa.array(matches)], names=["a", "b", "matches"])
    return run


class _Memo(dict):
    """text -> shingles within a batch; emptied beyond 4 million hashes."""

    held = 0

    def __missing__(self, text: bytes) -> np.ndarray:
        found = kernels.shingles(text)
        self.held += len(found)
        if self.held > 4_000_000:
            self.clear()
            self.held = len(found)
        self[text] = found
        return found


def reaches(x: np.ndarray, y: np.ndarray, threshold: tuple[int, int]) -> bool:
    """Whether two full sets are similar enough, in integers."""
    num, den = threshold
    small, large = (x, y) if len(x) < len(y) else (y, x)
    if not len(small) or den * len(small) < num * len(large):
        return False
    at = np.minimum(np.searchsorted(large, small), len(large) - 1)
    common = int((large[at] == small).sum())
    return den * common >= num * (len(x) + len(y) - common)


def _verified(threshold):
    def run(batches):
        for b in batches:
            memo = _Memo()
            sets = zip(*(map(memo.__getitem__, kernels.utf8(b.column(c))) for c in ("text_a", "text_b")))
            ok = pa.array([reaches(x, y, threshold) for x, y in sets], pa.bool_())
            yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b")], names=["a", "b"]).filter(ok)
    return run


BLOCK_ROW = "bucket long, band int, host long, visit long, guest boolean, comp long, cls long, size long, sig binary, big long"
_BLOCK_COLUMNS = [x.split()[0] for x in BLOCK_ROW.split(", ")]
_CELL = ["bucket", "host", "visit"]
_KINDS = {"long": pa.int64(), "int": pa.int32(), "boolean": pa.bool_(), "binary": pa.binary()}
_BLOCK_SCHEMA = pa.schema([(n, _KINDS[k]) for n, k in (x.split() for x in BLOCK_ROW.split(", "))])


def _blocks(batches, columns):
    """Rows of each (bucket, host, visit), which arrive sorted by these; blocks without hosts or guests are left out."""
    key, rows = None, []

    def full():
        return any(r[4] for r in rows) and not all(r[4] for r in rows)

    for b in batches:
        for r in kernels.rows_of(b, *columns):
            if (r[0], r[2], r[3]) != key:
                if full():
                    yield rows
                key, rows = (r[0], r[2], r[3]), []
            rows.append(r)
    if full():
        yield rows


def _partners(rows, threshold):
    """(i, the hosts that it must be compared with exactly) for each guest of a block."""
    band = rows[0][1]
    guest, comp, cls, size = (np.array([r[k] for r in rows]) for k in (4, 5, 6, 7))
    sig = np.frombuffer(b"".join(r[8] for r in rows), dtype=np.uint32).reshape(len(rows), BANDS * ROWS)
    head = sig[:, :band * ROWS].reshape(len(rows), band, ROWS)
    hosts = np.flatnonzero(~guest)
    # Two visitors of one bucket meet twice, as guest and as host; the smaller one is the guest.
    big = rows[0][9]
    for i in np.flatnonzero(guest):
        ok = (comp[hosts] != comp[i]) & ((comp[hosts] == big) | (cls[hosts] > cls[i]))
        small, large = np.minimum(size[hosts], size[i]), np.maximum(size[hosts], size[i])
        other = hosts[ok & (threshold[1] * small >= threshold[0] * large)]
        if len(other):
            alive, _ = survivors(np.broadcast_to(sig[i], (len(other), sig.shape[1])), sig[other], threshold)
            other = other[alive]
        if band and len(other):
            other = other[~(head[other] == head[i]).all(axis=2).any(axis=1)]
        if len(other):
            yield i, other


def _involved(threshold):
    def run(batches):
        for rows in _blocks(batches, _BLOCK_COLUMNS):
            found = {int(k) for i, other in _partners(rows, threshold) for k in (i, *other)}
            if found:
                yield pa.RecordBatch.from_pylist([dict(zip(_BLOCK_COLUMNS, rows[k])) for k in sorted(found)], schema=_BLOCK_SCHEMA)
    return run


def _linked(threshold):
    """Pairs of components that a link of a block joins, without those that it has joined already."""
    def run(batches):
        for rows in _blocks(batches, [*_BLOCK_COLUMNS, "text"]):
            sets, root, out = {}, {}, []

            def find(x):
                while root.get(x, x) != x:
                    x = root[x]
                return x

            def shingles(k):
                if k not in sets:
                    sets[k] = kernels.shingles(rows[k][-1].encode())
                return sets[k]

            for i, other in _partners(rows, threshold):
                for j in other:
                    x, y = find(rows[i][5]), find(rows[j][5])
                    if x != y and reaches(shingles(i), shingles(j), threshold):
                        root[max(x, y)] = min(x, y)
                        out.append((rows[i][5], rows[j][5]))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])
    return run


def _dealt(placed: DataFrame, sigs: DataFrame, scratch: Scratch) -> DataFrame:
    """BLOCK_ROW of placed(bucket, band, cls, comp) for the buckets of several components: hosts in each block of visitors, visitors in each block of hosts."""
    mixed = placed.groupBy("bucket").agg(F.min("comp").alias("x"), F.max("comp").alias("y")).where("x <> y").select("bucket", fresh_key("bucket").alias("k"))
    open_ = placed.withColumn("k", fresh_key("bucket")).join(mixed, ["bucket", "k"]).join(sigs.select("cls", "size"), "cls").select("bucket", "band", "cls", "comp", "size")
    open_ = scratch.save(open_, "open")
    per = open_.groupBy("bucket", "comp").agg(F.count("*").alias("n"), F.sum("size").alias("size"))
    blocks = lambda n, size: F.ceil(F.greatest(n / BLOCK, size / BLOCK_SHINGLES, F.lit(1.0)))
    whole = per.groupBy("bucket").agg(F.max(F.struct("n", "comp", "size")).alias("most"), F.sum("n").alias("n"), F.sum("size").alias("size"))
    whole = whole.select("bucket", F.col("most.comp").alias("big"), blocks(F.col("n"), F.col("size")).alias("hosts"), blocks(F.col("n") - F.col("most.n"), F.col("size") - F.col("most.size")).alias("visits"), fresh_key("bucket").alias("k"))
    rows = open_.withColumn("k", fresh_key("bucket")).join(whole, ["bucket", "k"]).drop("k")
    block = lambda n, salt: F.pmod(F.xxhash64("cls", F.lit(salt)), F.col(n))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    cols = ["bucket", "band", "host", "visit", "guest", "comp", "cls", "size", "big"]
    hosts = rows.withColumn("host", block("hosts", 1)).withColumn("visit", every("visits")).withColumn("guest", F.lit(False)).select(cols)
    guests = rows.where("comp <> big").withColumn("visit", block("visits", 2)).withColumn("host", every("hosts")).withColumn("guest", F.lit(True)).select(cols)
    return hosts.unionByName(guests)


def classify(docs: DataFrame, threshold: tuple[int, int] = THRESHOLD) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of docs(doc_id, text)."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "near")
    docs = docs.select("doc_id", "text")
    signed = scratch.save(docs.mapInArrow(_signed, "doc_id long, n_shingles long, set_key binary, sig binary"), "signed")
    # One class per distinct set, named by its smallest doc_id.
    first = signed.where("set_key is not null").groupBy("set_key").agg(F.min("doc_id").alias("cls"))
    sigs = scratch.save(signed.join(first.where("cls is not null").select(F.col("cls").alias("doc_id"), F.col("set_key").alias("of")), "doc_id")
                        .where("set_key = of").select(F.col("doc_id").alias("cls"), F.col("n_shingles").alias("size"), "sig").dropDuplicates(["cls", "sig"]), "sigs")
    buckets = sigs.mapInArrow(_banded, "bucket long, band int, cls long")
    shared = buckets.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1").withColumn("k", fresh_key("bucket"))
    members = scratch.save(buckets.withColumn("k", fresh_key("bucket")).join(shared, ["bucket", "k"]).select("bucket", "band", "cls", "n"), "members")
    crowd = members.groupBy("cls").agg(F.sum("n").alias("crowd"))
    centres = members.join(crowd, "cls").groupBy("bucket").agg(F.max(F.struct("crowd", "cls")).alias("x")).select("bucket", F.col("x.cls").alias("a"), fresh_key("bucket").alias("k"))

    def texts_of(ids: DataFrame, name: str) -> DataFrame:
        """(cls, text) of the classes named; only their texts move."""
        ids = scratch.save(ids.select(F.col("cls").alias("doc_id")).distinct(), f"{name}-ids")
        ids = F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids
        return scratch.save(docs.join(ids, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"]).withColumnRenamed("doc_id", "cls"), f"{name}-texts")

    a, b = (sigs.select(F.col("cls").alias(x), F.col("sig").alias(f"sig_{x}")) for x in "ab")
    star = members.withColumn("k", fresh_key("bucket")).join(centres, ["bucket", "k"]).where("a <> cls").select("a", F.col("cls").alias("b")).distinct()
    compared = star.join(a, "a").join(b, "b").mapInArrow(_compare(threshold), "a long, b long, matches long")
    best = compared.groupBy("b").agg(F.max(F.struct("matches", -F.col("a"))).alias("x")).select((-F.col("x.col2")).alias("a"), "b")
    best = scratch.save(best, "star-pairs")
    texts = texts_of(best.select(F.explode(F.array("a", "b")).alias("cls")), "star")
    a, b = (texts.select(F.col("cls").alias(x), F.col("text").alias(f"text_{x}")) for x in "ab")
    links = scratch.save(best.join(a, "a").join(b, "b").mapInArrow(_verified(threshold), "a long, b long"), "star-links")
    comps = scratch.save(components(links, scratch, "star-cc"), "star-comps")

    placed = members.join(comps.withColumnRenamed("id", "cls"), "cls", "left").select("bucket", "band", "cls", F.coalesce("component", "cls").alias("comp"))
    placed = scratch.save(placed, "placed")

    def by_block(df: DataFrame) -> DataFrame:
        return df.repartition(*_CELL).sortWithinPartitions(*_CELL)

    dealt = _dealt(placed, sigs, scratch).join(sigs.select("cls", "sig"), "cls").select(*_BLOCK_COLUMNS)
    involved = scratch.save(by_block(dealt).mapInArrow(_involved(threshold), BLOCK_ROW), "involved")
    rest = by_block(involved.join(texts_of(involved, "rest"), "cls").select(*_BLOCK_COLUMNS, "text")).mapInArrow(_linked(threshold), "a long, b long")
    # Components are named by their smallest class, so joining them is a smaller graph of the same kind.
    joined = components(scratch.save(rest, "rest-links"), scratch, "all-cc").select(F.col("id").alias("star"), F.col("component").alias("whole"))

    named = first.join(comps.withColumnRenamed("id", "cls"), "cls", "left").select("set_key", F.coalesce("component", "cls").alias("star"))
    named = named.join(joined, "star", "left").select("set_key", F.coalesce("whole", "star").alias("component"), fresh_key("set_key").alias("k"))
    out = signed.select("doc_id", "n_shingles", "set_key", fresh_key("set_key").alias("k")).join(named, ["set_key", "k"], "left")
    component = F.coalesce("component", "doc_id")
    out = scratch.save(out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(False)).alias("kept")), "result")
    scratch.drop("result")
    return out


def op4_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"))


def keep_one(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each component one row, that with the smallest id; rows without an id come last.

    Rows are linked by a key of their own, so that repeated and missing ids leave no copies.
    """
    rows = Scratch(spark, "keep").save(docs.select(*DOC_COLUMNS, F.monotonically_increasing_id().alias("row")), "rows")
    verdict = classify(rows.select(F.col("row").alias("doc_id"), "text"), STAGE_THRESHOLD).select(F.col("doc_id").alias("row"), "component_id")
    order = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "row")
    first = verdict.join(rows.select("doc_id", "row"), "row").groupBy("component_id").agg(F.min(order).alias("x")).select("x.row")
    return rows.join(first, "row", "left_semi").select(*DOC_COLUMNS)
