"""What the miner is compared with: frequent sequences by id support, id expressions, filters afterwards."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stopseq.lang.ast import Alt, Atom, Cat, Const, Eq, Fn, show
from stopseq.lang.parser import parse
from stopseq.operators.prep import contiguous_lists
from stopseq.storage import Scratch

from . import support
from .compile import Bound, Catalog, bind, classes
from .scan import scan


def frequent_sequences(toi: DataFrame, percent: float, max_k: int | None = None, contiguous: bool = True) -> DataFrame:
    """(ids, oids) of all sequences of ids that reach the support by themselves, of up to max_k ids where it is given.

    A level keeps lists whose parts were frequent (anti-monotone), so each scan of the table only
    counts lists over ids that can still matter. Levels go on until one is empty. With gaps, a list is kept by its
    first end in each object, from which every longer list can go on.
    """
    if not contiguous:
        return _grow(toi, percent, support.objects(toi), max_k, gapped=True)
    scratch = Scratch(toi.sparkSession, "frequent")
    n = support.objects(toi)
    out, prev, k = None, None, 1
    while max_k is None or k <= max_k:
        lists = contiguous_lists(toi, k).select("oid", "ids")
        if prev is not None:
            lists = _parts_in(lists, prev, k)
        prev = scratch.save(_frequent(lists, n, percent), str(k))
        out = prev if out is None else out.unionByName(prev)
        if prev.isEmpty():
            break
        k += 1
    return out


def _frequent(lists: DataFrame, n: DataFrame, percent: float) -> DataFrame:
    return support.per_pattern(lists).crossJoin(F.broadcast(n)).where(support.reached("oids", "n", percent)).drop("n")


def _parts_in(lists: DataFrame, prev: DataFrame, k: int) -> DataFrame:
    """Lists of k ids whose first and last k - 1 are in prev."""
    for part in (F.slice("ids", 1, k - 1), F.slice("ids", 2, k - 1)):
        lists = lists.withColumn("part", part).join(prev.select(F.col("ids").alias("part")), "part", "left_semi").drop("part")
    return lists


def _grow(rows: DataFrame, percent: float, n: DataFrame, max_k: int | None = None, gapped: bool = False) -> DataFrame:
    """(ids, oids) of frequent sequences, for any number of items per position: frequent lists joined to later items, or to those at the next position.

    With gaps, a list meets each frequent id of its object once, with all positions of it, and goes on from the first one behind its end.
    """
    scratch = Scratch(rows.sparkSession, "grow")
    ends, out, k = rows.select("oid", "pos", F.array("id").alias("ids")), None, 1
    if gapped:
        ends = ends.groupBy("oid", "ids").agg(F.min("pos").alias("pos"))
    while True:
        ends = scratch.save(ends.select("oid", "pos", "ids"), f"lists{k}")
        prev = scratch.save(_frequent(ends, n, percent), str(k))
        out = prev if out is None else out.unionByName(prev)
        if k == max_k or prev.isEmpty():
            return out
        if k == 1:
            later = rows.join(prev.select(F.col("ids")[0].alias("id")), "id", "left_semi")
            later = later.groupBy("oid", "id").agg(F.collect_list("pos").alias("at")) if gapped else later.select("oid", F.col("pos").alias("p2"), "id")
            # Lists are dealt by object, never sent to the driver: their files are much smaller than their rows, so Spark would broadcast them.
            later = scratch.save(later, "later").hint("merge")
        k += 1
        ends = ends.join(prev.select("ids"), "ids", "left_semi").join(later, "oid")
        ends = ends.withColumn("p2", F.array_min(F.filter("at", lambda p: p > F.col("pos")))).where("p2 is not null") if gapped else ends.where("p2 = pos + 1")
        ends = _parts_in(ends.select("oid", F.col("p2").alias("pos"), F.concat("ids", F.array("id")).alias("ids")), prev, k)


def with_taxonomy(toi: DataFrame, closure: DataFrame) -> DataFrame:
    """Items joined by their ancestors at the same position."""
    up = toi.join(closure, toi["id"] == closure["member"]).select(*(c for c in toi.columns if c != "id"), F.col("ancestor").alias("id"))
    return toi.unionByName(up).distinct()


def frequent_taxonomy_pairs(toi: DataFrame, closure: DataFrame, percent: float) -> DataFrame:
    """(ids, oids): adjacent pairs over items and ancestors, each by its own support."""
    wide = with_taxonomy(toi, closure).select("oid", "pos", "id")
    nxt = wide.select("oid", (F.col("pos") - 1).alias("pos"), F.col("id").alias("id2"))
    pairs = wide.join(nxt, ["oid", "pos"]).select("oid", F.array("id", "id2").alias("ids"))
    return support.per_pattern(pairs).crossJoin(F.broadcast(support.objects(toi))).where(support.reached("oids", "n", percent)).drop("n")


def frequent_taxonomy(toi: DataFrame, closure: DataFrame, percent: float) -> DataFrame:
    """(ids, oids): adjacent sequences of any length over items and ancestors, each by its own support."""
    return _grow(with_taxonomy(toi, closure).select("oid", "pos", "id"), percent, support.objects(toi))


def post_filter(toi: DataFrame, cat: DataFrame, bound: Bound, percent: float, max_k: int) -> DataFrame:
    """Mine all frequent sequences first, then keep those that the expression accepts (no temporal conditions)."""
    from .compile import accepts

    side = classes(cat, bound)
    found = frequent_sequences(toi, percent, max_k)
    items = found.select("ids", "oids", F.posexplode("ids").alias("at", "id")).join(side, "id", "left").withColumn("mask", F.coalesce("mask", F.lit(0).cast("long")))
    seqs = items.groupBy("ids", "oids").agg(F.array_sort(F.collect_list(F.struct("at", "id", "mask", "vals"))).alias("seq"))
    return seqs.where(accepts(bound, bound.automaton, F.col("seq"), category_only=True)).select("ids", "oids")


def expand_to_ids(text: str, cat: DataFrame, catalog: Catalog, most: int = 1000) -> str:
    """The expression with every atom spelt out as a choice of ids, as id-only languages need; no variables or temporal parts."""
    bound = bind(text, catalog)
    if bound.variables or any(k == "temporal" for _, k in bound.kinds()):
        raise ValueError("only constants over categories can be spelt out")
    rows = classes(cat, bound).select("id", "mask").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"over {most} ids to spell out")
    ids = {a: sorted(r["id"] for r in rows if r["mask"] >> k & 1) for k, a in enumerate(bound.automaton.atoms)}

    def spell(e):
        if isinstance(e, Atom):
            return Alt(tuple(Atom((Eq(Fn("id"), Const(i)),)) for i in ids[e])) if len(ids[e]) > 1 else Atom((Eq(Fn("id"), Const((ids[e] or ["-"])[0])),))
        if isinstance(e, Cat):
            return Cat(tuple(map(spell, e.parts)))
        if isinstance(e, Alt):
            return Alt(tuple(map(spell, e.parts)))
        return type(e)(spell(e.body))

    return show(spell(parse(text)))


def id_regex_mine(toi: DataFrame, cat: DataFrame, text: str, percent: float, relax: str = "legal") -> tuple[DataFrame, DataFrame]:
    """(found, kept): (ids, oids) by an id expression whose levels keep only lists that reach the support by themselves, and all lists kept on the way.

    legal, wrt and naive drop a list if a part of it that satisfies the relaxed expression was dropped; valid keeps
    words of the expression only, so its levels may be empty in between. Levels go on until no object has a list that may still grow.
    """
    bound = bind(text, Catalog(()))
    auto, longest = bound.automaton.relax(relax), bound.automaton.lengths()[1]
    scratch = Scratch(toi.sparkSession, "idregex")
    from .compile import FULL, accepts

    side = classes(cat.select("id"), bound)
    rows = toi.join(side, "id", "left").select("oid", "pos", "id", F.struct("id", F.coalesce("mask", F.lit(0).cast("long")).alias("mask"), "vals").alias("it"))
    n = support.objects(toi)
    grows = bound.automaton.relax("prefix") if relax == "valid" else auto
    out, prev, k = None, None, 1
    while True:
        lists = contiguous_lists(rows, k, "it")
        if prev is not None and relax != "valid":
            part = F.slice("ids", 2, k - 1) if relax == "wrt" else F.slice("ids", 1, k - 1)
            lists = lists.withColumn("part", part).join(prev.select(F.col("ids").alias("part")), "part", "left_semi").drop("part")
        lists = lists.where(accepts(bound, grows, F.col("it_list"), FULL, category_only=True))
        if relax == "valid":
            lists = scratch.save(lists, f"lists{k}")
        words = lists.where(accepts(bound, auto, F.col("it_list"), FULL, category_only=True)) if relax == "valid" else lists
        level = support.per_pattern(words.select("oid", "ids")).crossJoin(F.broadcast(n)).where(support.reached("oids", "n", percent)).drop("n")
        prev = scratch.save(level, str(k))
        out = prev if out is None else out.unionByName(prev)
        # Naive lists of any length pass the automaton; words longer than the longest can't be accepted.
        if (lists if relax == "valid" else prev).isEmpty() or k == longest:
            break
        k += 1
    hits = scan(toi.select("oid", "pos", "ts", "tf", "id"), cat.select("id"), bind(text, Catalog(())))
    return out.join(hits.select("ids").distinct(), "ids", "left_semi"), out


def prefix_growth(toi: DataFrame, percent: float, max_k: int | None = None) -> DataFrame:
    """(pattern, oids) by the library's prefix-growth miner: gaps allowed, one item per element, of up to max_k items where it is given."""
    from pyspark.ml.fpm import PrefixSpan

    seqs = toi.groupBy("oid").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "id"))), lambda x: F.array(x["id"])).alias("sequence"))
    found = PrefixSpan(minSupport=percent / 100, maxPatternLength=max_k or 2**31 - 1).findFrequentSequentialPatterns(seqs)
    return found.select(F.array_join(F.flatten("sequence"), ">").alias("pattern"), F.col("freq").alias("oids"))
