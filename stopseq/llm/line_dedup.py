"""Cross-site boilerplate lines by distinct-site spread; DataFrame functions only.

A line's identity is its text without the white space (U+0020, U+0009 to U+000D) around it, as a 64-bit hash; its site is the document's source. One
grouped aggregation keeps per line a HyperLogLog sketch of its sites, which merges
map-side, so a line found everywhere costs one small row per task. Lines
whose estimate is clear of `MIN_SITES` are decided by it; those within
`NEAR` of it get an exact distinct count. Only hashes, written once, and flagged line
occurrences (doc_id, hash), never texts, are joined; flagged occurrences that are counted to be few are broadcast to the texts.

A flagged line stays in the document with the smallest doc_id that holds it, so that no
content leaves the corpus, and goes from all others. Lines of white space alone stay. Lines of a
null source count for no site; a null text stays null and an empty one empty; a null doc_id never
holds the kept instance unless all are null, and then all stay. Rows that share a doc_id are
judged together, rows without one by their text. Empty tables give no row. Other columns pass
through, whatever their names; an input column n_removed is replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import DOC_COLUMNS, Scratch, fresh_key, row_name, table

MIN_SITES = 10
#: Share of MIN_SITES on either side that is counted exactly: over 5 standard errors of a sketch of 2^10 registers.
NEAR = 0.2
LOG_K = 10
#: Hashes (8 bytes each) of flagged occurrences up to which they are broadcast.
MOST_BROADCAST = 4_000_000


#: Fixed value: white space.
_SPACE = " \t\n\x0b\x0c\r"


def _bare(line):
    return F.btrim(line, F.lit(_SPACE))


def lines_of(docs: DataFrame) -> DataFrame:
    """(doc_id, name, source, line): hashes of the lines that aren't blank, once per text; name as in `row_name`."""
    lines = F.filter(F.transform(F.split("text", "\n", -1), _bare), lambda x: x != "")
    return docs.select("doc_id", row_name().alias("name"), "source", F.explode(F.array_distinct(F.transform(lines, lambda x: F.xxhash64(x)))).alias("line"))


def spread(lines: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """(line, sites, first_doc) of the lines found on at least min_sites sites."""
    # A line on one site only can't reach the threshold; it needs no sketch.
    several = lines.groupBy("line").agg(F.min("source").alias("x"), F.max("source").alias("y"), F.min("doc_id").alias("first_doc"), F.count("*").alias("n"))
    several = several.where("x <> y").where(F.col("n") >= min_sites) if min_sites > 1 else several
    several = several.select("line", "first_doc", fresh_key("line").alias("k"))
    again = lines.withColumn("k", fresh_key("line")).join(several, ["line", "k"])
    sketched = again.groupBy("line", "first_doc").agg(F.hll_sketch_agg("source", LOG_K).alias("sketch"))
    est = sketched.select("line", "first_doc", F.hll_sketch_estimate("sketch").alias("est"))
    low, high = int(min_sites * (1 - NEAR)), min_sites * (1 + NEAR)
    sure = est.where(F.col("est") > high).select("line", F.col("est").alias("sites"), "first_doc")
    close = est.where((F.col("est") >= low) & (F.col("est") <= high)).select("line", "first_doc", fresh_key("line").alias("k"))
    exact = lines.select("line", "source").distinct().withColumn("k", fresh_key("line")).join(close, ["line", "k"]).groupBy("line", "first_doc").agg(F.count("source").alias("sites"))
    return sure.unionByName(exact.where(F.col("sites") >= min_sites).select("line", "sites", "first_doc"))


def dedup(docs: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """docs(doc_id, text, source, ...) with text less its boilerplate lines, and n_removed."""
    scratch = Scratch(docs.sparkSession, "lines")
    lines = scratch.save(lines_of(docs.select("doc_id", "text", "source")), "all")
    flagged = spread(lines, min_sites).withColumn("k", fresh_key("line"))
    hits = lines.withColumn("k", fresh_key("line")).join(flagged, ["line", "k"]).where("first_doc is not null and not (doc_id <=> first_doc)")
    gone = scratch.save(hits.groupBy("doc_id", "name").agg(F.collect_set("line").alias("gone")), "gone")
    gone = gone.select(F.col("doc_id").alias("_of"), F.col("name").alias("_name"), "gone")
    few = gone.agg(F.coalesce(F.sum(F.size("gone") + 2), F.lit(0))).first()[0] <= MOST_BROADCAST
    scratch.drop("gone")
    # The input's columns travel in one struct, so that none can clash.
    out = docs.select(F.struct(*(c for c in docs.columns if c != "n_removed")).alias("row")).withColumn("_key", F.when(F.col("row.doc_id").isNull(), F.coalesce(F.xxhash64("row.text"), F.lit(0))).otherwise(F.lit(0)))
    out = out.join(F.broadcast(gone) if few else gone, F.col("row.doc_id").eqNullSafe(F.col("_of")) & (F.col("_key") == F.col("_name")), "left")
    parts = F.split("row.text", "\n", -1)
    kept = F.filter(parts, lambda x: ~F.array_contains("gone", F.xxhash64(_bare(x))) | (_bare(x) == ""))
    text = F.when(F.col("gone").isNull(), F.col("row.text")).otherwise(F.array_join(kept, "\n"))
    removed = F.when(F.col("gone").isNull(), F.lit(0)).otherwise(F.size(parts) - F.size(kept)).cast("long")
    out = out.select("row", text.alias("kept"), removed.alias("removed"))
    return out.select(*(F.col("kept" if c == "text" else f"row.`{c}`").alias(c) for c in docs.columns if c != "n_removed"), F.col("removed").alias("n_removed"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(table(spark, sf_dir, "documents").select("doc_id", "text", "source")).select("doc_id", "text", "n_removed")


def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents without their boilerplate lines; those that had no other line go, since each of their lines stays in an earlier document."""
    out = dedup(docs.select(*DOC_COLUMNS)).where((F.col("n_removed") == 0) | (_bare(F.col("text")) != ""))
    return out.withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*DOC_COLUMNS)
