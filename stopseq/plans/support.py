"""Support of matches: per pattern, per binding and for the whole expression."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def objects(toi: DataFrame) -> DataFrame:
    """One row: n, the number of objects."""
    return toi.agg(F.count_distinct("oid").alias("n"))


def per_pattern(matches: DataFrame) -> DataFrame:
    """(ids, oids). Matches are already dealt by object, so only the count by pattern shuffles."""
    return matches.dropDuplicates(["oid", "ids"]).groupBy("ids").agg(F.count("*").alias("oids"))


def expression(matches: DataFrame, toi: DataFrame) -> DataFrame:
    """One row (oids, n): objects with any match, and all objects."""
    return matches.agg(F.count_distinct("oid").alias("oids")).crossJoin(F.broadcast(objects(toi)))


def reached(oids: str, n: str, percent: float) -> Column:
    """oids / n >= percent %, in integers."""
    return F.col(oids) * 1_000_000 >= F.col(n) * F.lit(round(percent * 10_000))


def answer(matches: DataFrame, toi: DataFrame, percent: float = 0, scope: str = "expression") -> DataFrame:
    """(pattern, len, oids): all patterns or none for scope expression; each by its own support for scope sequence."""
    pats = per_pattern(matches)
    out = pats.select(F.array_join("ids", ">").alias("pattern"), F.size("ids").alias("len"), "oids")
    if scope == "sequence":
        return out.crossJoin(F.broadcast(objects(toi))).where(reached("oids", "n", percent)).drop("n")
    if not percent:
        return out
    total = expression(matches, toi).withColumnRenamed("oids", "any_oids")
    return out.crossJoin(F.broadcast(total)).where(reached("any_oids", "n", percent)).drop("n", "any_oids")


def per_binding(found: DataFrame, variable: int = 0) -> DataFrame:
    """(binding, oids) of runs with their bindings: objects by the value of one variable, so that runs of different ids and one value count together."""
    return found.select("oid", F.col("bindings")[variable].alias("binding")).distinct().groupBy("binding").agg(F.count("*").alias("oids"))


def approximate(matches: DataFrame, toi: DataFrame, rsd: float = 0.02) -> DataFrame:
    """`expression` by mergeable sketches."""
    a = matches.agg(F.approx_count_distinct("oid", rsd).alias("oids"))
    return a.crossJoin(F.broadcast(toi.agg(F.approx_count_distinct("oid", rsd).alias("n"))))


def sampled(toi: DataFrame, percent: int) -> DataFrame:
    """The items of a hash sample of objects, whole objects only."""
    return toi.where(F.pmod(F.xxhash64("oid"), F.lit(100)) < percent)


def subsumes(sequence: Column, pattern: Column) -> Column:
    """Whether a sequence of itemsets subsumes a pattern of equal length, set by set."""
    fits = F.zip_with(sequence, pattern, lambda a, b: F.forall(b, lambda x: F.array_contains(a, x)))
    return (F.size(sequence) == F.size(pattern)) & F.forall(fits, lambda x: F.coalesce(x, F.lit(False)))
