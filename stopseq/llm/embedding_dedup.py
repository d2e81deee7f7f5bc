"""Near-duplicate vectors by randomised-rotation binary codes.

A unit vector o is rotated at random and replaced by the signs of its coordinates, a
binary code x of norm 1 once scaled by 1/sqrt(D); <o, x> is stored with it. For another
vector q, <q, x> / <o, x> estimates <o, q> without bias, and its error
is within BOUND * sqrt((1 - <o,x>^2) / <o,x>^2 / (D - 1)) but for a tiny share of pairs.
Where q travels it is rounded to a byte per coordinate; the norm of what rounding took, also stored, bounds
its part in the error. Pairs whose upper bound reaches the threshold are computed again in double
precision on the original vectors; no other is, and only that result makes a link.

Candidates come from the codes themselves: several rotations give `tables` keys of a
few bits, and vectors of one label with an equal key meet. Key length follows the
number of vectors, so cells stay small as tables grow; the number of tables follows from
the length so that a pair at the threshold shares no key with probability
`MISS`. A pair counts in the first table it shares only, so counts are exact
without listing pairs. Large cells are dealt out in blocks of `BLOCK` vectors, every block meeting every
other. Codes, rounded vectors and packed keys meet first; vectors are brought only to members that the bounds leave with a
partner. A block returns a count per vector and joins of components, never pairs.

Equal vectors of a label form one class with a weight, so copies cost one row each; a class is named by a number given once and written. Null labels,
and vectors that are null, empty, zero or hold null or non-finite parts, link with nothing, nor do vectors of
different length. Rows that share a vec_id share its component, each keeping its own count; a null vec_id has the component
of its class or null. Empty tables give no row. Other columns aren't read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, components, fresh_key, table

THRESHOLD = 0.98
MISS = 1e-6
BOUND = 4.5
BLOCK = 512


def rotation(size: int, number: int) -> np.ndarray:
    """A random orthogonal matrix, the same on every executor."""
    q, r = np.linalg.qr(np.random.default_rng([size, number, 77]).standard_normal((size, size)))
    return q * np.sign(np.diag(r))


def plan_tables(n: int, threshold: float = THRESHOLD, miss: float = MISS) -> tuple[int, int]:
    """(bits, tables) for the largest label's n classes."""
    bits = min(24, max(6, math.ceil(math.log2(max(n, 2))) + 2))
    same = (1 - math.acos(threshold) / math.pi) ** bits
    return bits, math.ceil(math.log(miss) / math.log1p(-same))


def keys_of(x: np.ndarray, bits: int, tables: int) -> np.ndarray:
    """(n, tables) integers: each the signs of `bits` random projections."""
    out, per = np.zeros((len(x), tables), dtype=np.int64), max(1, x.shape[1] // bits)
    for t in range(0, tables, per):
        signs = (x @ rotation(x.shape[1], 1 + t // per)) > 0
        for k in range(t, min(t + per, tables)):
            part = signs[:, (k - t) * bits:(k - t + 1) * bits]
            if part.shape[1] < bits:  # short vectors: further directions
                more = np.random.default_rng([x.shape[1], k, 78]).standard_normal((x.shape[1], bits - part.shape[1]))
                part = np.hstack([part, (x @ more) > 0])
            out[:, k] = part @ (1 << np.arange(bits, dtype=np.int64))
    return out


def encode(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rotated vectors, codes of +-1/sqrt(D), correction factors <o, x>)."""
    y = x @ rotation(x.shape[1], 0)
    code = np.where(y > 0, 1.0, -1.0) / math.sqrt(x.shape[1])
    return y, code, np.einsum("ij,ij->i", y, code)


def rounded(y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, scales, slacks): vectors as bytes times a scale, and the norm of what rounding took."""
    scale = np.abs(y).max(axis=1) / 127
    q = np.rint(y / scale[:, None]).astype(np.int8)
    return q, scale, np.linalg.norm(y - q * scale[:, None], axis=1) * (1 + 1e-9)


def upper_bounds(query: np.ndarray, slack: np.ndarray | float, code: np.ndarray, factor: np.ndarray) -> np.ndarray:
    """Upper confidence bound of <o, q> for each pair of rows; query is rotated, and off by slack at most."""
    spread = np.sqrt(np.maximum(1 - factor**2, 0)) / factor / math.sqrt(max(query.shape[1] - 1, 1))
    return (np.einsum("ij,ij->i", query, code) + slack) / factor + BOUND * spread


def _matrix(column: pa.Array, size: int) -> np.ndarray:
    """Rows of a list column whose lists have one length and no nulls."""
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), size)


def _bytes(column: pa.Array, kind) -> np.ndarray:
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), dtype=kind).reshape(len(rows), -1)


_KEY = np.dtype("<u4")
ENCODED = "cls long, label long, dim int, code binary, query binary, scale double, slack double, factor double, packed binary, keys array<long>"


def _encoded(bits: int, tables: int):
    def run(batches):
        for b in batches:
            size = b.column("embedding").value_lengths().to_numpy(zero_copy_only=False)
            for d in np.unique(size):
                part = b.take(pa.array(np.flatnonzero(size == d)))
                x = _matrix(part.column("embedding"), d).astype(np.float64)
                x = x / np.abs(x).max(axis=1, keepdims=True)  # no overflow in the norm
                x /= np.linalg.norm(x, axis=1, keepdims=True)
                keys = keys_of(x, bits, tables)
                y, code, factor = encode(x)
                q, scale, slack = rounded(y)
                n, raw = len(x), lambda m: pa.array([r.tobytes() for r in m], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column("cls"), part.column("label"), pa.array(np.full(n, d, dtype=np.int32)), raw(np.packbits(code > 0, axis=1)), raw(q), pa.array(scale), pa.array(slack), pa.array(factor),
                                                  raw(keys.astype(_KEY)), pa.array(list(keys), pa.list_(pa.int64()))], names=[c.split()[0] for c in ENCODED.split(", ")])
    return run


def _pairs(key: np.ndarray):
    """All index pairs (i < j) with equal key, in a sorted array, by distance."""
    at, d = np.arange(len(key)), 1
    while True:
        at = at[at + d < len(key)]
        at = at[key[at] == key[at + d]]
        if not len(at):
            return
        yield at, at + d
        d += 1


ORDER = ["label", "t", "key", "lo", "hi"]
CELL = "label long, t int, key long, lo long, hi long, blk long, cls long, weight long, dim int, code binary, query binary, scale double, slack double, factor double, packed binary"
_CELL = [c.split()[0] for c in CELL.split(", ")]


def _groups(batches):
    """Batches regrouped so that no (label, t, key, lo, hi), which arrive sorted, is cut."""
    rest = None
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b] if rest is None else [*rest.to_batches(), b]).combine_chunks()
        same = np.ones(t.num_rows, dtype=bool)
        for c in ORDER:
            v = t.column(c).to_numpy()
            same &= v == v[-1]
        cut = t.num_rows - int(np.argmin(same[::-1])) if not same.all() else 0
        if cut:
            yield t.slice(0, cut).combine_chunks()
        rest = t.slice(cut)
    if rest is not None and rest.num_rows:
        yield rest.combine_chunks()


def _left(t: pa.Table, threshold: float):
    """(rows a, rows b) that the bounds leave: different classes of a block pair, in the first table that they share."""
    change = np.zeros(t.num_rows, dtype=bool)
    for c in ORDER:
        v = t.column(c).to_numpy()
        change[1:] |= v[1:] != v[:-1]
    group = np.cumsum(change)
    cls, blk, table_no, lo, hi, dim = (t.column(c).to_numpy() for c in ("cls", "blk", "t", "lo", "hi", "dim"))
    scale, slack, factor = (t.column(c).to_numpy() for c in ("scale", "slack", "factor"))
    keys = _bytes(t.column("packed"), _KEY)
    for d in np.unique(dim):
        of = np.flatnonzero(dim == d)
        take = lambda c: t.column(c).combine_chunks().take(pa.array(of))  # noqa: B023, E731
        code = (np.unpackbits(_bytes(take("code"), np.uint8), axis=1, count=int(d)).astype(np.float32) * 2 - 1) / np.float32(math.sqrt(d))
        query = _bytes(take("query"), np.int8).astype(np.float32) * scale[of, None].astype(np.float32)
        for i, j in _pairs(group[of]):
            a, b = of[i], of[j]
            # Within one block each pair once, between two blocks only across.
            ok = ((lo[a] == hi[a]) | (blk[a] != blk[b])) & (cls[a] != cls[b])
            i, j = i[ok], j[ok]
            if not len(i):
                continue
            # 1e-4 covers single precision.
            ok = upper_bounds(query[i], slack[of[i]], code[j], factor[of[j]]) >= threshold - 1e-4
            a, b = of[i[ok]], of[j[ok]]
            if len(a):
                ok = np.argmax(keys[a] == keys[b], axis=1) == table_no[a]
                yield a[ok], b[ok]


def _involved(threshold: float):
    def run(batches):
        for t in _groups(batches):
            hit = np.zeros(t.num_rows, dtype=bool)
            for a, b in _left(t, threshold):
                hit[a] = hit[b] = True
            if hit.any():
                yield from t.filter(pa.array(hit)).to_batches()
    return run


def _links(threshold: float):
    def run(batches):
        for t in _groups(batches):
            cls, weight, dim = (t.column(c).to_numpy() for c in ("cls", "weight", "dim"))
            x, place = {}, np.zeros(t.num_rows, dtype=np.int64)
            for d in np.unique(dim):
                of = np.flatnonzero(dim == d)
                place[of] = np.arange(len(of))
                v = _matrix(t.column("embedding").combine_chunks().take(pa.array(of)), d)
                x[d] = v, np.einsum("ij,ij->i", v, v)
            count = np.zeros(t.num_rows, dtype=np.int64)
            root: dict[int, int] = {}

            def find(v):
                while root.get(v, v) != v:
                    root[v] = root.get(root[v], root[v])
                    v = root[v]
                return v

            for a, b in _left(t, threshold):
                if not len(a):
                    continue
                v, square = x[dim[a[0]]]
                i, j = place[a], place[b]
                ok = np.einsum("ij,ij->i", v[i], v[j]) >= threshold * np.sqrt(square[i] * square[j])
                a, b = a[ok], b[ok]
                np.add.at(count, a, weight[b])
                np.add.at(count, b, weight[a])
                for p, q in zip(cls[a].tolist(), cls[b].tolist()):
                    p, q = find(p), find(q)
                    if p != q:
                        root[max(p, q)] = min(p, q)
            hit = np.flatnonzero(count)
            if len(hit):
                ends = np.array([find(v) for v in cls[hit].tolist()], dtype=np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(cls[hit]), pa.array(count[hit]), pa.array(ends)], names=["cls", "links", "root"])
    return run


def dedup(vectors: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of vectors(vec_id, embedding, label)."""
    spark = vectors.sparkSession
    scratch = Scratch(spark, "vectors")
    rows = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"), F.col("label").cast("long").alias("label"))
    usable = F.expr("label is not null and size(embedding) > 0 and forall(embedding, x -> x is not null and not isnan(x) and abs(x) < double('infinity')) and exists(embedding, x -> x <> 0)")
    rows = rows.withColumn("code", F.when(F.coalesce(usable, F.lit(False)), F.unhex(F.sha2(F.concat_ws(",", F.transform("embedding", lambda x: (x + 0.0).cast("string"))), 256))))
    good = rows.where("code is not null")
    # One class per distinct vector of a label. Its number is unique and, once written, fixed.
    classes = good.groupBy("label", "code").agg(F.count("*").alias("weight"), F.min("vec_id").alias("first"), F.any_value("embedding").alias("embedding"))
    classes = scratch.save(classes.withColumn("cls", F.monotonically_increasing_id()), "classes")
    largest = classes.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    bits, tables = plan_tables(largest, threshold)
    encoded = scratch.save(classes.select("cls", "label", "embedding").mapInArrow(_encoded(bits, tables), ENCODED), "encoded")
    cells = encoded.select("cls", "label", F.posexplode("keys").alias("t", "key"))
    shared = cells.groupBy("label", "t", "key").agg(F.count("*").alias("n")).where("n > 1").withColumn("k", fresh_key("label", "t", "key"))
    member = cells.withColumn("k", fresh_key("label", "t", "key")).join(shared, ["label", "t", "key", "k"])
    dealt = member.withColumn("blocks", F.ceil(F.col("n") / BLOCK)).withColumn("blk", F.pmod(F.xxhash64("cls", "t"), F.col("blocks")))
    dealt = dealt.withColumn("other", F.explode(F.expr("sequence(0L, blocks - 1)"))).select(
        "cls", "label", "t", "key", "blk", F.least("blk", "other").alias("lo"), F.greatest("blk", "other").alias("hi"))
    met = lambda df: df.repartition(*ORDER).sortWithinPartitions(*ORDER)
    full = dealt.join(encoded.drop("keys", "label"), "cls").join(classes.select("cls", "weight"), "cls").select(*_CELL)
    involved = scratch.save(met(full).mapInArrow(_involved(threshold), CELL), "involved")
    met = met(involved.join(classes.select("cls", "embedding"), "cls").select(*_CELL, "embedding")).mapInArrow(_links(threshold), "cls long, links long, root long")
    met = scratch.save(met, "met")
    counts = met.groupBy("cls").agg(F.sum("links").alias("links"))
    comps = components(met.select(F.col("cls").alias("a"), F.col("root").alias("b")), scratch, "cc")
    placed = classes.select("cls", "label", "code", "weight", "first").join(counts, "cls", "left").join(comps.withColumnRenamed("id", "cls"), "cls", "left")
    placed = placed.select("label", "code", "first", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component", "cls").alias("root"))
    names = placed.groupBy("root").agg(F.min("first").alias("component")).withColumn("k", fresh_key("root"))
    placed = placed.withColumn("k", fresh_key("root")).join(names, ["root", "k"]).select("label", "code", "n_links", "component", fresh_key("code").alias("k"))
    out = rows.select("vec_id", "label", "code", fresh_key("code").alias("k")).join(placed, ["label", "code", "k"], "left")
    component = F.coalesce("component", "vec_id")
    out = scratch.save(out.select("vec_id", F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept")), "result")
    scratch.drop("result")
    return out


def op9_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(table(spark, sf_dir, "embeddings"))
