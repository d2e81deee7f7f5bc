"""Packing documents into sequences by bin completion with branch and bound.

Documents are tokenised, ended by one id and, where longer than a sequence, cut into
pieces of full length behind a shorter first piece. Full pieces are sequences; only the
first pieces are packed. Their lengths form a histogram of fewer than
`CAPACITY` numbers, and that is all the driver sees, whatever the corpus. On it the search
works towards a number of bins below the incumbent, which starts as best-fit decreasing, from a lower bound upwards. That number
leaves so much waste in all and no more: the longest piece left opens a bin, the undominated fillings around it are
made one by one, least waste first and long pieces first, and a branch ends where no filling's waste is left to spend. A filling is
dominated if some of its pieces can give way to one longer unused piece that holds them and still fits. It is
applied as often as counts and waste allow, then, if that fails, once. Nothing is left out of the enumeration; `NODES` bounds the
search for each number of bins; these are the lower bound + 0, 1, 3, 7, ... and at last the incumbent's less one, so the driver's work has
a bound that doesn't grow with the corpus. The incumbent is always a full solution.
The plan, at most one row per length and filling, goes to the executors, where each
piece finds its place from its rank among pieces of its length. Ranks come from counts per
(chunk, length), so no length meets in one task.

Null and empty texts are the end id alone. Rows that share a doc_id are packed each.
Empty tables give no row. Columns other than doc_id and text aren't read.
"""

from __future__ import annotations

import json
import zlib
from functools import lru_cache

import numpy as np
from stopseq import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bpe import byte_letters
from .common import Scratch, table

BYTE_FILE = _tokenizer_assets.path("byte_bpe_50k.json")
CAPACITY = 1024
END_ID = 2
#: Steps of the search for each number of bins, besides three for every two lengths.
NODES = 3000
_FULL = 1 << 62


class Encoder:
    """Ids of the vocabulary file as the tokenizers library makes them.

    The merges are run by the other public implementation of the same vocabulary, which
    takes a third of the time; tests hold its ids against the library's.
    """

    def __init__(self, file: str):
        import tiktoken

        spec = json.load(open(file, encoding="utf-8"))
        byte = {x: i for i, x in enumerate(byte_letters())}
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        ranks = {bytes(map(byte.__getitem__, t)): i for t, i in spec["model"]["vocab"].items() if t not in special}
        # Fixed value: the vocabulary's word pattern.
        self.enc = tiktoken.Encoding("file", pat_str=r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+", mergeable_ranks=ranks, special_tokens=special)

    def encode(self, text: str) -> bytes:
        return self.enc.encode_to_numpy(text, allowed_special="all", disallowed_special=()).tobytes()


@lru_cache(maxsize=2)
def encoder(file: str) -> Encoder:
    return Encoder(file)


PIECES = "chunk long, doc_id long, piece int, start long, length long, ids_crc32 long, full long"


def pieces(docs: DataFrame, file: str = BYTE_FILE, capacity: int = CAPACITY) -> DataFrame:
    """One row per piece; chunk and full are unique to the task and, within it, to the full piece."""
    def run(batches):
        from pyspark import TaskContext

        chunk, full, enc = TaskContext.get().partitionId(), 0, encoder(file)
        end = np.array([END_ID], dtype="<u4").tobytes()
        for b in batches:
            rows = []
            ids, texts = b.column("doc_id").to_pylist(), b.column("text")
            for at in range(0, len(ids), 500):
                for i, data in zip(ids[at:at + 500], (enc.encode(t or "") for t in texts[at:at + 500].to_pylist())):
                    data += end
                    n = len(data) // 4
                    cut = [0, *range(n % capacity or capacity, n, capacity), n]
                    for k, (x, y) in enumerate(zip(cut, cut[1:])):
                        whole = y - x == capacity
                        rows.append((chunk, i, k, x, y - x, zlib.crc32(data[4 * x:4 * y]), full if whole else None))
                        full += whole
            cols = list(zip(*rows)) if rows else [()] * 7
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=[x.split()[0] for x in PIECES.split(", ")])
    return docs.select("doc_id", "text").mapInArrow(run, PIECES)


Filling = tuple[tuple[int, int], ...]  # (length, how many), longest first


def best_fit(counts: dict[int, int], capacity: int) -> list[tuple[Filling, int]]:
    """Best-fit decreasing on a histogram: each longest piece takes the next longest ones that fit, as often as counts allow."""
    left, plan = dict(counts), []
    sizes = sorted(left, reverse=True)
    for top in sizes:
        while left[top]:
            room, parts = capacity, []
            for s in sizes:
                if s <= room and left[s]:
                    n = min(left[s], room // s)
                    parts.append((s, n))
                    room -= n * s
            times = min(left[s] // n for s, n in parts)
            for s, n in parts:
                left[s] -= n * times
            plan.append((tuple(parts), times))
    return plan


def dominated(parts: Filling, waste: int, left: dict[int, int], sizes: list[int]) -> bool:
    """Whether one unused piece can take the place of one shorter piece, or of several that it holds, and still fits. Sums are bits of a number."""
    used = dict(parts)
    whole, several = 1, 0
    for s, n in parts:
        for _ in range(n):
            several |= (whole & ~1) << s | several
            whole |= whole << s
    for t in sizes:
        if left[t] <= used.get(t, 0):
            continue
        if t <= waste or any(s < t <= s + waste for s, _ in parts):
            return True
        low = max(t - waste, 1)
        if several >> low & ((1 << (t - low + 1)) - 1):
            return True
    return False


def fillings(left: dict[int, int], sizes: list[int], room: int, spare: int):
    """(waste, parts) of the undominated sets of pieces for a room that waste at most `spare`: least waste first, then long pieces first, made one by one; parts are None for a dominated set."""
    sizes = [s for s in sizes if s <= room and left[s]]
    full = (1 << (room + 1)) - 1
    # reach[k] has bit n set where pieces of sizes[k:] can fill exactly n.
    reach = [1] * (len(sizes) + 1)
    for k in range(len(sizes) - 1, -1, -1):
        s, bits, more, step = sizes[k], reach[k + 1], min(left[sizes[k]], room // sizes[k]), 1
        while more:
            take = min(step, more)
            bits |= bits << take * s & full
            more, step = more - take, 2 * step
        reach[k] = bits

    def exact(k: int, need: int):
        if not need:
            yield ()
            return
        while reach[k] >> need & 1:
            s = sizes[k]
            k += 1
            for n in range(min(left[s], need // s), 0, -1):
                if reach[k] >> need - n * s & 1:
                    for rest in exact(k, need - n * s):
                        yield ((s, n), *rest)

    for waste in range(min(spare, room) + 1):
        if reach[0] >> room - waste & 1:
            for parts in exact(0, room - waste):
                yield waste, None if dominated(parts, waste, left, sizes) else parts


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Bins that any packing needs: pieces over half a bin each open one, and the rest fills what these leave, whatever small pieces are left out."""
    best = -(-sum(s * n for s, n in counts.items()) // capacity)
    for k in {0, *(s for s in counts if 2 * s <= capacity)}:
        alone = sum(n for s, n in counts.items() if s > capacity - k)
        big = {s: n for s, n in counts.items() if capacity - k >= s and 2 * s > capacity}
        rest = sum(s * n for s, n in counts.items() if k <= s and 2 * s <= capacity) - sum((capacity - s) * n for s, n in big.items())
        best = max(best, alone + sum(big.values()) + max(0, -(-rest // capacity)))
    return best


def _search(counts: dict[int, int], capacity: int, bins: int, nodes: int) -> list[tuple[Filling, int]] | None:
    """A plan of at most `bins` bins, None if there is none or the nodes end."""
    left, spare, rest = dict(counts), bins * capacity - sum(s * n for s, n in counts.items()), sum(counts.values())
    order = sorted(left, reverse=True)
    plan: list[tuple[Filling, int, int]] = []  # filling, how often, its waste

    def choices(first: int):
        """(place of the longest piece left, filling around it, how often, waste); None for a dominated set, so that it counts as a step."""
        top = next(k for k in range(first, len(order)) if left[order[k]])
        size = order[top]
        left[size] -= 1
        made = fillings(left, order[top:], capacity - size, spare)
        left[size] += 1
        while True:
            left[size] -= 1
            waste, parts = next(made, (None, None))
            left[size] += 1
            if waste is None:
                return
            if parts is None:
                yield None
                continue
            need = dict(parts)
            need[size] = need.get(size, 0) + 1
            filling = tuple(sorted(need.items(), reverse=True))
            times = min(left[s] // n for s, n in filling)
            times = min(times, spare // waste) if waste else times
            for t in dict.fromkeys((times, 1)):
                yield top, filling, t, waste

    stack = [choices(0)]
    for _ in range(nodes + 3 * len(counts) // 2):
        found = next(stack[-1], ())
        if found is None:
            continue
        if not found:
            stack.pop()
            if not stack:
                return None
            filling, t, waste = plan.pop()
            for s, n in filling:
                left[s] += n * t
            rest, spare = rest + t * sum(n for _, n in filling), spare + t * waste
            continue
        top, filling, t, waste = found
        for s, n in filling:
            left[s] -= n * t
        rest, spare = rest - t * sum(n for _, n in filling), spare - t * waste
        plan.append((filling, t, waste))
        if not rest:
            return [(f, n) for f, n, _ in plan]
        stack.append(choices(top))
    return None


def complete(counts: dict[int, int], capacity: int = CAPACITY, nodes: int = NODES) -> list[tuple[Filling, int]]:
    """Fewest bins found for a histogram {length: count}: [(filling, how often)]."""
    counts = {s: n for s, n in counts.items() if n}
    best = best_fit(counts, capacity)
    fewest, least = sum(n for _, n in best), lower_bound(counts, capacity)
    bins, step = least, 1
    while bins < fewest:
        plan = _search(counts, capacity, bins, nodes)
        if plan is not None:
            return plan
        bins, step = min(bins + step, max(bins + 1, fewest - 1)), 2 * step
    return best


def layout(plan: list[tuple[Filling, int]]) -> dict[int, list[tuple[int, int, int, int, int]]]:
    """{length: [(first rank, how often, per bin, first bin, offset in bin)]}: ranks to places."""
    taken: dict[int, int] = {}
    out: dict[int, list] = {}
    base = 0
    for filling, times in plan:
        offset = 0
        for s, n in filling:
            first = taken.get(s, 0)
            out.setdefault(s, []).append((first, times, n, base, offset))
            taken[s] = first + times * n
            offset += s * n
        base += times
    return out


def pack(docs: DataFrame, file: str = BYTE_FILE, capacity: int = CAPACITY) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) for every piece of docs(doc_id, text)."""
    scratch = Scratch(docs.sparkSession, "pack")
    cut = scratch.save(pieces(docs, file, capacity), "pieces")
    short = cut.where(F.col("length") < capacity)
    per_chunk = short.groupBy("length", "chunk").agg(F.count("*").alias("n"))
    # At most capacity - 1 rows.
    counts = {r["length"]: r["n"] for r in per_chunk.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    places = {s: np.array(v, dtype=np.int64) for s, v in layout(complete(counts, capacity)).items()}
    before = per_chunk.withColumn("before", F.sum("n").over(Window.partitionBy("length").orderBy("chunk")) - F.col("n"))
    ranked = short.withColumn("rank", F.row_number().over(Window.partitionBy("chunk", "length").orderBy("doc_id", "ids_crc32")) - 1)
    ranked = ranked.join(before.select("length", "chunk", "before"), ["length", "chunk"]).withColumn("rank", F.col("rank") + F.col("before"))

    def place(batches):
        for b in batches:
            length, rank = b.column("length").to_numpy(), b.column("rank").to_numpy()
            seq, off = np.zeros(len(length), dtype=np.int64), np.zeros(len(length), dtype=np.int64)
            for s in np.unique(length):
                at, runs = np.flatnonzero(length == s), places[int(s)]
                run = runs[np.searchsorted(runs[:, 0], rank[at], side="right") - 1]
                own = rank[at] - run[:, 0]
                seq[at] = run[:, 3] + own // run[:, 2]
                off[at] = run[:, 4] + own % run[:, 2] * s
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")), pa.array(seq), pa.array(off)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    placed = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "rank").mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
    full = cut.where(F.col("length") == capacity).select(
        "doc_id", "piece", "start", "length", "ids_crc32", (F.lit(_FULL) + F.shiftleft("chunk", 36) + F.col("full")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return placed.unionByName(full)


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))


def pack_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage, the last."""
    return pack(docs)
