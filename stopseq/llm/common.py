"""Helpers shared by the operators: tables, packaging, graph components."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stopseq.storage import Scratch

__all__ = ["DOC_COLUMNS", "Scratch", "components", "fresh_key", "if_few", "row_name", "ship", "table"]

DOC_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def ship(spark: SparkSession) -> None:
    """Send this package to the executors, once per application."""
    package = Path(__file__).resolve().parents[1]
    context = spark.sparkContext
    if getattr(context, "_sent_package", None) != str(package):
        archive = Path(tempfile.mkdtemp()) / f"{package.name}.zip"
        with zipfile.ZipFile(archive, "w") as z:
            for p in sorted(package.rglob("*.py")):
                z.write(p, p.relative_to(package.parent))
        context.addPyFile(str(archive))
        atexit.register(shutil.rmtree, archive.parent, ignore_errors=True)
        context._sent_package = str(package)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh_key(*cols: str):
    """A second join key that follows from the first.

    Both sides of a join on (key, fresh_key(key)) get an exchange of their own, even
    where one side is already grouped by the key. Adaptive execution can then
    split a hot key's partition, which it cannot do behind an aggregate.
    """
    return F.pmod(F.xxhash64(*cols), F.lit(1009))


#: Up to so many rows of ids and masks (at most 32 bytes each) are broadcast; more are joined by shuffle.
BROADCAST_ROWS = 1_000_000


def if_few(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """A saved table, marked for broadcast where it is counted to have at most `most` rows."""
    return F.broadcast(df) if df.count() <= most else df


def row_name(doc_id: str = "doc_id", text: str = "text"):
    """Tells rows without an id apart by their text, so that these don't meet in one group; 0 for all others."""
    return F.when(F.col(doc_id).isNull(), F.coalesce(F.xxhash64(text), F.lit(0))).otherwise(F.lit(0))


def _min_neighbours(edges: DataFrame) -> DataFrame:
    """Directed edges (u, v) with the smallest of u and its neighbours beside each."""
    low = edges.groupBy("u").agg(F.min("v").alias("low")).select(
        "u", F.least("u", "low").alias("low"), fresh_key("u").alias("k"))
    return edges.withColumn("k", fresh_key("u")).join(low, ["u", "k"]).select("u", "v", "low")


def components(links: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(id, component) for every id in links(a, b); component is the smallest id reachable.

    Alternates two star contractions: each node hands its larger neighbours, then
    its smaller ones, to the smallest id it knows. Every round is a grouped minimum and
    a join on the node, so no component meets in one task. The edges never
    outgrow the input. Rounds are written to the shared folder. Self links and
    repeated links are harmless; no links give no rows.
    """
    both = lambda e: e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
    edges = links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    edges = scratch.save(edges, f"{name}-0")
    state = lambda e: e.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % 1000003), F.sum(F.xxhash64("v", "u") % 998244353)).first()
    before = state(edges)
    turn = 0
    while before[0]:
        turn += 1
        large = (_min_neighbours(both(edges)).where("v > u").select(F.col("v").alias("u"), F.col("low").alias("v"))
                 .where("u <> v").distinct())
        small = _min_neighbours(large)
        edges = scratch.save(
            small.select("u", F.col("low").alias("v")).unionByName(small.select(F.col("v").alias("u"), F.col("low").alias("v")))
            .where("u <> v").distinct(), f"{name}-{turn}")
        now = state(edges)
        if before == now:
            break
        before = now
    return edges.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(
        edges.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
