"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from . import bpe, embedding_dedup, html_extract, line_dedup, near_dedup, packing, quality_classifier, quality_rules, secret_scan, warc
from .common import ship
from .oracles import SQL

_ALL = (
    html_extract.op1_html_extract, quality_rules.op2_quality_rules, warc.op3_warc, near_dedup.op4_near_dedup, secret_scan.op5_secret_scan,
    bpe.op6_bpe, quality_classifier.op7_quality_classifier, packing.op8_packing, embedding_dedup.op9_embedding_dedup, line_dedup.op10_line_dedup,
)


def _shipped(f):
    def query(spark, sf_dir):
        ship(spark)
        return f(spark, sf_dir)
    return query


def queries():
    import corpus_pipeline

    return {f.__name__: _shipped(f) for f in _ALL} | {"pipeline": _shipped(corpus_pipeline.run)}


def oracle_sql():
    import corpus_pipeline

    return SQL | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
