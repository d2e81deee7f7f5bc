"""Cleaning a corpus in five stages: documents in, packed sequences out.

Each stage works on all that the one before kept. Every stage but the last returns the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from stopseq.llm import line_dedup, near_dedup, packing, quality_rules, secret_scan
from stopseq.llm.common import Scratch, ship


def _stage(f):
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        ship(spark)
        return f(spark, docs, sf_dir)
    return run


STAGES = [
    ("quality rules", _stage(quality_rules.keep_good)),
    ("line dedup", _stage(line_dedup.drop_boilerplate)),
    ("near-duplicates", _stage(near_dedup.keep_one)),
    ("secret scan", _stage(secret_scan.redact_secrets)),
    ("packing", _stage(packing.pack_documents)),
]

#: Signatures and branch-and-bound packing have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = scratch.save(stage(spark, docs, sf_dir), str(k))
        scratch.drop(str(k))
    return docs
