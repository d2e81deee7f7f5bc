"""The level-wise miner: populate, prune by automaton, prune by the table of items, then verify.

A candidate is a list of ids with its live set, the automaton's states (and bindings) that
it leads to, or, where words grow on the left, from which it leads to a final state. So each level
steps every candidate by one item only. The table's lists grow with the candidates: the lists of a level are
those of the level before, with one more item, that are candidates still, so
the table shrinks from level to level and is never sorted. Levels are written to the shared folder,
which bounds lineage; the driver sees one row of counts per level.

Any number of items may share a position: a list takes one of them from each.
Items of unknown ids are in no list and part those around them.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stopseq.storage import Scratch

from . import support
from .compile import FULL, Bound, EvalPolicy, accepts, begin, classes, items, step

VARIANTS = {
    "legal_early": ("legal", EvalPolicy(cat_var="early"), "self_join"), "legal_postponed": ("legal", EvalPolicy(cat_var="late"), "self_join"),
    "wrt_early": ("wrt", EvalPolicy(cat_var="early"), "extend"), "wrt_postponed": ("wrt", EvalPolicy(cat_var="late"), "extend"),
    "valid": ("valid", EvalPolicy(cat_var="early"), "extend"), "naive": ("naive", EvalPolicy(cat_var="late_all"), "self_join"),
    "legal_extended": ("legal", EvalPolicy(cat_var="early"), "extend"),
    "all_late": ("legal", EvalPolicy("late", "late_all", "late"), "self_join"), "temporal_early": ("legal", FULL, "self_join"),
}


#: Ids up to which a category table is broadcast to extend candidates; also candidates up to which they are broadcast to the lists.
MOST_IDS = 100_000


@dataclass
class MineResult:
    found: DataFrame  # ids, with oids that support them
    support: tuple[int, int]  # objects with any, all objects
    levels: list[tuple[int, int, int, int, float]] = field(default_factory=list)  # k, populated, after automaton, after table, seconds
    contributors: DataFrame | None = None

    def patterns(self, percent: float = 0) -> DataFrame:
        """All patterns, if the expression's support reaches the threshold, else none."""
        ok = self.support[0] * 1_000_000 >= self.support[1] * round(percent * 10_000)
        return self.found if ok else self.found.where(F.lit(False))


def populate_first(cat: DataFrame) -> DataFrame:
    return cat.select(F.array(F.struct("id", "mask", "vals")).alias("seq"))


def populate_join(prev: DataFrame, k: int) -> DataFrame:
    """Pairs of candidates that overlap in all but their ends; keeps the left one's live set. At k = 2 nothing overlaps: all pairs of the ids left."""
    right = prev.select(F.slice("seq", 1, k - 2).getField("id").alias("middle"), F.element_at("seq", -1).alias("more"))
    left = prev.select("seq", "live", F.slice("seq", 2, k - 2).getField("id").alias("middle"))
    if k == 2:
        return left.drop("middle").crossJoin(F.broadcast(right.select("more"))).select(F.concat("seq", F.array("more")).alias("seq"), "live", "more")
    return left.join(right, "middle").select(F.concat("seq", F.array("more")).alias("seq"), "live", "more")


def populate_extend(prev: DataFrame, cat: DataFrame, left: bool) -> DataFrame:
    """Every candidate with every id before (or after) it; the ids are broadcast behind a check of their number by the caller."""
    more = cat.select(F.struct("id", "mask", "vals").alias("more"))
    seq = F.concat(F.array("more"), "seq") if left else F.concat("seq", F.array("more"))
    return prev.crossJoin(F.broadcast(more)).select(seq.alias("seq"), "live", "more")


def part_prune(cands: DataFrame, prev: DataFrame, bound: Bound, auto, policy: EvalPolicy, left: bool) -> DataFrame:
    """Candidates without those whose other part of length k - 1, the one that they weren't grown from, satisfies the relaxed constraint and yet is in no object."""
    part = F.slice("seq", 1, F.size("seq") - 1) if left else F.slice("seq", 2, F.size("seq") - 1)
    cands = cands.withColumn("part", F.transform(part, lambda x: x["id"])).withColumn("holds", accepts(bound, auto, part, policy, category_only=True))
    known = prev.select(F.transform("seq", lambda x: x["id"]).alias("part"), F.lit(True).alias("known"))
    return cands.join(known, "part", "left").where("not holds or known").drop("part", "holds", "known")


def _longer(lists: DataFrame, rows: DataFrame, left: bool) -> DataFrame:
    """(oid, first, last, ids, names, seq): lists with one more item, at the position before or after them."""
    more = rows.select(F.col("oid").alias("_oid"), F.col("pos").alias("_pos"), F.col("id").alias("_id"), F.col("name").alias("_name"), F.struct("id", "mask", "tmask", "vals").alias("_item"))
    near = F.col("_pos") == (F.col("first") - 1 if left else F.col("last") + 1)
    grown = lists.join(more, (F.col("oid") == F.col("_oid")) & near)
    both = lambda one, many: F.concat(F.array(one), many) if left else F.concat(many, F.array(one))
    return grown.select("oid", F.col("_pos").alias("first") if left else "first", "last" if left else F.col("_pos").alias("last"), both("_id", "ids").alias("ids"), both("_name", "names").alias("names"), both("_item", "seq").alias("seq"))


def _among(lists: DataFrame, cands: DataFrame, n: int) -> DataFrame:
    """Lists whose ids are a candidate's; few candidates are broadcast, since a few lists may be most of the table."""
    ids = cands.select("ids")
    return lists.join(F.broadcast(ids) if n <= MOST_IDS else ids, "ids", "left_semi")


def mine(toi: DataFrame, cat: DataFrame, bound: Bound, variant: str = "legal_postponed", percent: float = 0, support_stop: bool = False, shrink: bool = False, prune_parts: bool = False) -> MineResult:
    """Mine toi. variant names a relaxation, a policy and a generator.

    support_stop ends as soon as the answer must be none: an accepted list is known already, or is longer
    than this level and so holds a list of it, in any object that supports the expression.
    shrink mines ids that no condition tells apart as one. prune_parts also drops candidates
    by the part that they weren't grown from.
    """
    how, policy, generator = VARIANTS[variant]
    scratch = Scratch(toi.sparkSession, "mine")
    side = classes(cat, bound)
    if shrink:
        same = side.groupBy("mask", "vals").agg(F.min("id").alias("id"), F.collect_list("id").alias("members"))
        side, member = same.select("id", "mask", "vals"), same.select(F.explode("members").alias("_member"), F.col("id").alias("_class"))
    side = scratch.save(side, "side")
    if generator == "extend" and side.count() > MOST_IDS:
        raise ValueError("extension by ids is for small category tables; use a legal variant that joins")
    rows = items(toi, cat, bound).withColumn("name", F.col("id"))
    if shrink:
        rows = rows.join(member, rows["id"] == member["_member"], "left").withColumn("id", F.col("_class")).drop("_member", "_class")
    rows = scratch.save(rows.select("oid", "pos", "id", "name", "mask", "tmask", "vals").distinct(), "items")
    auto = bound.automaton.relax(how)
    backward = how == "wrt"
    begins, ends = (auto.finals, auto.starts) if backward else (auto.starts, auto.finals)
    n = rows.agg(F.count_distinct("oid")).first()[0]
    longest = bound.automaton.lengths()[1]
    whole = "legal" if how == "naive" else "prefix" if how == "valid" else how
    reached = lambda lists: lists.where(accepts(bound, bound.automaton, F.col("seq"))).select("oid", F.col("names").alias("ids")).distinct()
    levels, hits, held, prev, lists = [], None, None, None, None
    k = 1
    while True:
        began = time.time()
        if k == 1:
            cands = populate_first(side).withColumn("live", begin(bound, begins)).withColumn("more", F.element_at("seq", 1))
        elif generator == "self_join":
            if k == 2 and left > MOST_IDS:
                raise ValueError(f"over {MOST_IDS} ids go on, and their pairs are too many to list: use a single-pass engine")
            cands = populate_join(prev, k)
        else:
            cands = populate_extend(prev, side, backward)
        stepped = scratch.save(cands.withColumn("live", step(bound, auto, F.col("live"), F.col("more"), policy, backward, True)).drop("more"), f"a{k}")
        alive = stepped.where(F.size("live") > 0)
        if prune_parts and k > 1:
            alive = part_prune(alive, prev, bound, bound.automaton.relax(whole) if how == "naive" else auto, policy, backward)
            alive = scratch.save(alive, f"b{k}")
        alive = alive.withColumn("ids", F.transform("seq", lambda x: x["id"]))
        # Valid goes on from prefixes and counts those that end in a final state.
        ended = F.exists("live", lambda e: e["state"].isin(*sorted(ends))) if how == "valid" else F.size("live") > 0
        after, many = alive.agg(F.count_if(ended), F.count("*")).first()
        populated = stepped.count()
        if k == 1:
            lists = rows.select("oid", F.col("pos").alias("first"), F.col("pos").alias("last"), F.array("id").alias("ids"), F.array("name").alias("names"), F.array(F.struct("id", "mask", "tmask", "vals")).alias("seq"))
        else:
            lists = _longer(lists, rows, backward)
        lists = _among(lists, alive, many)
        if policy.temporal == "early":
            lists = lists.where(accepts(bound, bound.automaton.relax(whole), F.col("seq"), policy))
        lists = scratch.save(lists, f"l{k}")
        # Candidates that some object has as a contiguous list.
        kept = scratch.save(alive.join(lists.select("ids").distinct(), "ids", "left_semi"), f"t{k}")
        found, left = kept.agg(F.count_if(ended), F.count("*")).first()
        # Strict acceptance, first on candidates alone, then with all conditions on their lists.
        strict = kept.where(accepts(bound, bound.automaton, F.col("seq"), FULL, category_only=True))
        mine_ = scratch.save(reached(_among(lists, strict, many)), f"h{k}")
        hits = mine_ if hits is None else hits.unionByName(mine_)
        levels.append((k, populated, after, found, time.time() - began))
        prev = kept.select("seq", "live")
        scratch.drop("side", "items", f"l{k}", f"t{k}", *(f"h{j}" for j in range(1, k + 1)))
        if not left or longest is not None and how in ("valid", "naive") and k >= longest:
            break
        if support_stop and percent:
            held = mine_.select("oid") if held is None else held.unionByName(mine_.select("oid"))
            most = held.unionByName(lists.select("oid")).agg(F.count_distinct("oid")).first()[0]
            if most * 1_000_000 < n * round(percent * 10_000):
                break
        k += 1
    oids = scratch.save(hits.distinct(), "contributors")
    found = scratch.save(support.per_pattern(oids), "found")
    supported = oids.agg(F.count_distinct("oid")).first()[0]
    scratch.drop("found", "contributors")
    who = oids.groupBy("ids").agg(F.count_distinct("oid").alias("oids"), F.slice(F.sort_array(F.collect_set(F.col("oid"))), 1, 5).alias("sample"))
    return MineResult(found, (supported, n), levels, who)
