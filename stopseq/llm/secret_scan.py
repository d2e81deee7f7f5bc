"""Secret scan over a trigram inverted index; DataFrame functions only.

Every rule's regular expression is parsed once on the driver into a Boolean query over
trigrams of the lower-cased text: clauses that must all hold, each with alternatives,
each a set of trigrams that must all occur. Postings (trigram, doc_id) are made for
the trigrams that some query names, since no other is ever looked up.
Intersecting them gives a bit mask per document, hence the rules that can match it,
and only these are run on its text. Rules with a clause-free query (hexadecimal runs)
scan every text. The index only skips work: verification by the rule itself
decides.

Spans are code-point offsets, end exclusive. A rule matches leftmost and without
overlap; matches whose tested group is too short are dropped afterwards. Base rules come
first in `RULES`; the others add spans. Null and empty texts have no
spans. Rows that share a doc_id share index entries, which can only add candidates; each row is
verified on its own text. Rows without a doc_id are told apart by their text. Masks that are counted to be
few are broadcast, so texts stay where they are read. Empty tables give no row. Other columns pass through; `found` replaces a column of that name.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import DOC_COLUMNS, Scratch, if_few, row_name, table

try:
    from re import _constants as _c
    from re import _parser as _p
except ImportError:  # Python before 3.11
    import sre_constants as _c
    import sre_parse as _p


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    any_case: bool = False
    base: bool = False
    needs: str = ""  # a longer pattern that every accepted match contains, for rules that accept few of their matches

    @property
    def java(self) -> str:
        return ("(?i)" if self.any_case else "") + (self.needs or self.pattern)


#: The base rules' patterns and least lengths.
RULES = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6, True, True),
    # A run of these characters is one match, so asking for the least length at once gives the same matches.
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20, base=True, needs=r"AKIA[A-Z0-9]{16,}"),
    Rule("hex", r"[0-9a-f]+", 0, 24, base=True, needs=r"[0-9a-f]{24,}"),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}"),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}"),
)

Query = tuple[tuple[frozenset[str], ...], ...]


def trigram_query(pattern: str, most: int = 64) -> Query:
    """Clauses (all) of alternatives (any) of trigram sets (all); () if nothing is mandatory.

    Runs of the pattern with few spellings are spelt out; anything else ends a run.
    """
    clauses: list[tuple[frozenset[str], ...]] = []
    held = {""}

    def flush() -> None:
        nonlocal held
        if all(len(x) >= 3 for x in held):
            clauses.append(tuple(dict.fromkeys(frozenset(x[i:i + 3] for i in range(len(x) - 2)) for x in sorted(held))))
        held = {""}

    def spell(nodes) -> set[str] | None:
        """All spellings of a sequence, None if too many."""
        out = {""}
        for op, arg in nodes:
            one = spell_one(op, arg)
            if one is None or len(out) * len(one) > most:
                return None
            out = {a + b for a, b in product(out, one)}
        return out

    def spell_one(op, arg) -> set[str] | None:
        if op is _c.LITERAL:
            return {chr(arg).lower()}
        if op is _c.SUBPATTERN:
            return spell(arg[3])
        if op is _c.BRANCH:
            parts = [spell(x) for x in arg[1]]
            return None if any(x is None for x in parts) else set().union(*parts)
        if op is _c.MAX_REPEAT and arg[1] is not _c.MAXREPEAT and arg[1] <= 4:
            one = spell(arg[2])
            return None if one is None else {"".join(x) for n in range(arg[0], arg[1] + 1) for x in product(one, repeat=n)}
        if op is _c.IN and all(k is _c.LITERAL for k, _ in arg) and len(arg) <= 8:
            return {chr(x).lower() for _, x in arg}
        return None

    def walk(nodes) -> None:
        nonlocal held
        for op, arg in nodes:
            one = spell_one(op, arg)
            if one is not None and len(held) * len(one) <= most:
                held = {a + b for a, b in product(held, one)}
                continue
            flush()
            if op is _c.SUBPATTERN:
                walk(arg[3])
                flush()
            elif op is _c.MAX_REPEAT and arg[0] >= 1:
                walk(arg[2])
                flush()

    walk(_p.parse(pattern))
    flush()
    return tuple(clauses)


def vocabulary(rules: tuple[Rule, ...]) -> list[str]:
    found = {t for r in rules for clause in trigram_query(r.needs or r.pattern) for alt in clause for t in alt}
    if len(found) > 62:
        raise ValueError("a rule set may name 62 trigrams; split it into several scans")
    return sorted(found)


def postings(docs: DataFrame, words: list[str]) -> DataFrame:
    """The inverted index's rows (trigram, doc_id, name), one for each text that holds the trigram; name as in `row_name`."""
    held = F.array_compact(F.array(*(F.when(F.contains("low", F.lit(w)), F.lit(w)) for w in words)))
    return docs.select("doc_id", row_name().alias("name"), F.lower("text").alias("low")).select("doc_id", "name", F.explode(held).alias("trigram"))


def candidates(docs: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    """(doc_id, name, can): bit k of can is set where rule k's query holds. Documents without a bit are absent."""
    words = vocabulary(rules)
    bit = {w: 1 << k for k, w in enumerate(words)}
    number = F.create_map(*(x for w in words for x in (F.lit(w), F.lit(bit[w]).cast("long"))))
    held = postings(docs, words).groupBy("doc_id", "name").agg(F.bit_or(number[F.col("trigram")]).alias("held"))
    can = F.lit(0).cast("long")
    for k, r in enumerate(rules):
        query = trigram_query(r.needs or r.pattern)
        if query:
            holds = F.lit(True)
            for clause in query:
                either = F.lit(False)
                for alt in clause:
                    mask = sum(bit[t] for t in alt)
                    either = either | (F.col("held").bitwiseAND(F.lit(mask).cast("long")) == F.lit(mask).cast("long"))
                holds = holds & either
            can = can.bitwiseOR(F.when(holds, F.lit(1 << k).cast("long")).otherwise(F.lit(0).cast("long")))
    return held.select("doc_id", "name", can.alias("can")).where("can <> 0")


def spans_of(rule: Rule, order: int, text: Column) -> Column:
    """Sorted array of (start, order, kind, end): the gaps between matches give the offsets."""
    pattern = F.lit(rule.java)
    gaps = F.transform(F.split(text, rule.java, -1), lambda x: F.length(x))
    whole = F.transform(F.regexp_extract_all(text, pattern, F.lit(0)), lambda x: F.length(x))
    tested = whole if rule.needs or not rule.group else F.transform(F.regexp_extract_all(text, pattern, F.lit(rule.group)), lambda x: F.length(x))
    start = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<struct<start:int,order:int,kind:string,end:int>>)").alias("out"))

    def step(acc, row):
        begin = acc["at"] + row["gap"]
        end = begin + row["whole"]
        one = F.array(F.struct(begin.alias("start"), F.lit(order).alias("order"), F.lit(rule.kind).alias("kind"), end.alias("end")))
        return F.struct(end.alias("at"), F.when(row["tested"] >= (1 if rule.needs else rule.least), F.concat(acc["out"], one)).otherwise(acc["out"]).alias("out"))

    rows = F.filter(F.arrays_zip(gaps.alias("gap"), whole.alias("whole"), tested.alias("tested")), lambda r: r["whole"].isNotNull())
    return F.aggregate(rows, start, step, lambda acc: acc["out"])


def scan(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """docs(doc_id, text, ...) with `found`, the array of all spans by start, then rule."""
    can = Scratch(docs.sparkSession, "secrets").save(candidates(docs.select("doc_id", "text"), rules), "candidates")
    can = if_few(can.select(F.col("doc_id").alias("_of"), F.col("name").alias("_name"), F.col("can").alias("_can")))
    out = docs.drop("found").withColumn("_key", row_name())
    out = out.join(can, out["doc_id"].eqNullSafe(can["_of"]) & (out["_key"] == can["_name"]), "left")
    none = F.expr("cast(array() as array<struct<start:int,order:int,kind:string,end:int>>)")
    found = []
    for k, r in enumerate(rules):
        may = F.col("text").rlike(r.java)
        if trigram_query(r.needs or r.pattern):
            may = (F.coalesce("_can", F.lit(0).cast("long")).bitwiseAND(F.lit(1 << k).cast("long")) != 0) & may
        found.append(F.when(F.coalesce(may, F.lit(False)), spans_of(r, k, F.col("text"))).otherwise(none))
    return out.withColumn("_all", F.array_sort(F.concat(*found))).drop("_of", "_name", "_key", "_can").withColumnRenamed("_all", "found")


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda kind: F.size(F.filter("found", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    base = F.filter("found", lambda s: s["order"] < sum(r.base for r in RULES))
    return rows.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("found")).alias("spans"))


def redact(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """The same rows with every span replaced by `mark`; overlapping and touching spans become one."""
    rows = scan(docs.select(*DOC_COLUMNS))
    merged = F.aggregate(
        "found", F.expr("cast(array() as array<struct<start:int,end:int>>)"),
        lambda acc, s: F.when((F.size(acc) > 0) & (F.element_at(acc, -1)["end"] >= s["start"]),
                              F.concat(F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(0))), F.array(F.struct(
                                  F.element_at(acc, -1)["start"].alias("start"), F.greatest(F.element_at(acc, -1)["end"], s["end"]).alias("end")))))
        .otherwise(F.concat(acc, F.array(F.struct(s["start"].alias("start"), s["end"].alias("end"))))))
    pieces = F.aggregate(
        "merged", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda acc, s: F.struct(s["end"].alias("at"), F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark)).alias("out")),
        lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.length("text"))))
    text = F.when(F.size("found") > 0, pieces).otherwise(F.col("text"))
    return rows.withColumn("merged", merged).select("doc_id", text.alias("text"), "lang", "source", F.when(F.size("found") > 0, F.length(text).cast("long")).otherwise(F.col("n_chars")).alias("n_chars"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage."""
    return redact(docs)
