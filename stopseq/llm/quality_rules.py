"""Quality rules with thresholds that adapt to each language and source.

Each text is measured once. Every measure becomes an integer, goes into a
log-linear histogram per (lang, source), and the histogram is the quantile
sketch: a bin keeps a value's leading `PRECISION` bits, so bins are at most
2^-(PRECISION-1) wide relative to the value, there are under a thousand of them at
most, and two sketches merge by adding counts. Counts don't depend on the order
in which partitions arrive, so a rerun after a lost executor gives the same
thresholds. From the merged sketch come the quartiles and an upper fence
q3 + SPREAD * (q3 - q1) per group, which is joined back. No measure has a limit of its own.

Sketches hold the texts that pass the base rule. A measure that is mostly zero has no spread, so only
values above zero are sketched: what a text that repeats lines, say, usually repeats sets what is too much.
Groups with under `MIN_GROUP` such values take the fence of their language, and those
below that the fence of all texts; null lang or source is a group of its own.
Null and empty texts have no words and fail the base rule. An empty table gives an
empty result. Repeated rows are judged alike, each gets its own row. Other columns
of the input aren't read, so their names can't clash.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from . import kernels
from .common import DOC_COLUMNS, Scratch, table

PRECISION = 7
SPREAD = 6
MIN_GROUP = 50
#: Measures per text, as integers.
MEASURES = {
    "other_rate": "1000 * n_other div greatest(word_chars, 1)",
    "word_length": "100 * word_chars div greatest(n_words, 1)",
    "end_rate": "1000 * n_ends div greatest(n_words, 1)",
    "line_repeat": "1000 * n_dup_lines div greatest(n_lines, 1)",
    "word_repeat": "1000 * n_repeat_words div greatest(n_words, 1)",
    "capital_rate": "1000 * n_capital_words div greatest(n_words, 1)",
}
#: n_other: ASCII characters in words that are no letters. n_ends: full stops, question and exclamation marks.
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_capital_words", "n_other", "n_ends")
BASE_FAILED = "n_words < 50 or 100 * n_repeat_words > 50 * n_words"
_LETTERS_AND_SPACE = bytes([*range(65, 91), *range(97, 123), *range(128, 256), *b" \t\n\x0b\x0c\r"])


def _measured(names: list[str]):
    def run(batches):
        for b in batches:
            rows = []
            for data in kernels.utf8(b.column("text")):
                data = data or b""
                words = data.split()
                lines = sum(1 for x in data.split(b"\n") if x and not x.isspace())
                other, ends = len(data.translate(None, _LETTERS_AND_SPACE)), sum(map(data.count, (b".", b"!", b"?")))
                rows.append((*kernels.text_stats(data), lines, sum(1 for w in words if w.isupper()), other, ends))
            cols = list(zip(*rows)) if rows else [()] * len(COUNTS)
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), *(pa.array(c, pa.int64()) for c in cols)], names=[*names, *COUNTS])
    return run


def measure(docs: DataFrame, names: tuple[str, ...] = ("doc_id", "lang", "source")) -> DataFrame:
    """The named columns and a text's counts; whole texts, nothing else of the table is read."""
    docs = docs.select("text", *(c for c in names if c != "text"))
    fields = [f for c in names for f in docs.schema.fields if f.name == c]
    return docs.mapInArrow(_measured(list(names)), StructType([*fields, *(StructField(c, LongType()) for c in COUNTS)]))


def sketch(values: DataFrame, group: list[str], value: str) -> DataFrame:
    """Mergeable quantile sketch: (group..., bin, n). Merge two by adding n per bin."""
    low_bits = f"greatest(length(bin({value})) - {PRECISION}, 0)"
    return values.groupBy(*group, F.expr(f"shiftleft(shiftright({value}, {low_bits}), {low_bits})").alias("bin")).agg(F.count("*").alias("n"))


def quartiles(sk: DataFrame, group: list[str]) -> DataFrame:
    """(group..., total, q1, q3) from a sketch; each is the lower end of its bin."""
    rows = Window.partitionBy(*group).orderBy("bin")
    run = sk.withColumn("upto", F.sum("n").over(rows)).withColumn("total", F.sum("n").over(Window.partitionBy(*group)))
    return run.groupBy(*group).agg(
        F.max("total").alias("total"),
        F.min(F.when(F.expr("4 * upto >= total"), F.col("bin"))).alias("q1"),
        F.min(F.when(F.expr("4 * upto >= 3 * total"), F.col("bin"))).alias("q3"))


def fences(stats: DataFrame) -> DataFrame:
    """(lang, source, fence of each measure): bounded by the number of groups."""
    long = stats.where(f"not ({BASE_FAILED})").select("lang", "source", F.expr(
        "stack({}, {}) as (measure, value)".format(len(MEASURES), ", ".join(f"'{k}', {e}" for k, e in MEASURES.items())))).where("value > 0")
    by_source = sketch(long, ["lang", "source", "measure"], "value")
    by_lang = by_source.groupBy("lang", "measure", "bin").agg(F.sum("n").alias("n"))
    overall = by_lang.groupBy("measure", "bin").agg(F.sum("n").alias("n"))
    fence = F.col("q3") + SPREAD * (F.col("q3") - F.col("q1"))
    s = quartiles(by_source, ["lang", "source", "measure"]).select("lang", "source", "measure", F.when(F.col("total") >= MIN_GROUP, fence).alias("by_source"))
    g = quartiles(by_lang, ["lang", "measure"]).select("lang", "measure", F.when(F.col("total") >= MIN_GROUP, fence).alias("by_lang"))
    a = quartiles(overall, ["measure"]).select("measure", fence.alias("by_all"))
    found = s.alias("s").join(g.alias("g"), F.expr("s.lang <=> g.lang and s.measure = g.measure"), "left").join(a.alias("a"), F.expr("s.measure = a.measure"))
    picked = found.select("s.lang", "s.source", "s.measure", F.coalesce("by_source", "by_lang", "by_all").alias("fence"))
    return picked.groupBy("lang", "source").agg(*(F.max(F.when(F.col("measure") == k, F.col("fence"))).alias(f"{k}_fence") for k in MEASURES))


def _verdict(rows: DataFrame, limits: DataFrame) -> DataFrame:
    """rows with base_failed, kept and their fences; one row of limits per group, so the join adds none."""
    joined = rows.alias("d").join(limits.alias("f"), F.expr("d.lang <=> f.lang and d.source <=> f.source"), "left")
    failed = F.expr(BASE_FAILED)
    odd = F.lit(False)
    for k, e in MEASURES.items():
        odd = odd | F.coalesce(F.expr(e) > F.col(f"{k}_fence"), F.lit(False))
    return joined.select("d.*", failed.alias("base_failed"), (~failed & ~odd).alias("kept"), *(f"{k}_fence" for k in MEASURES))


def judge(docs: DataFrame) -> DataFrame:
    """(doc_id, counts, base_failed, kept, each measure's fence) for every row of docs(doc_id, text, lang, source)."""
    stats = Scratch(docs.sparkSession, "quality").save(measure(docs), "stats")
    return _verdict(stats, fences(stats)).select("doc_id", *COUNTS[:5], "base_failed", "kept", *(f"{k}_fence" for k in MEASURES))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "documents"))


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the rows whose verdict is kept. Texts are measured again beside their columns rather than moved to join a verdict."""
    stats = Scratch(spark, "quality").save(measure(docs), "stats")
    return _verdict(measure(docs, DOC_COLUMNS), fences(stats)).where("kept").select(*DOC_COLUMNS)
