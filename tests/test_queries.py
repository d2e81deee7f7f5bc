"""Every query with SQL, held against DuckDB on the smallest tables."""

import duckdb
import pandas as pd
import pytest

from stopseq.workloads import mining, relational

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SQL = mining.oracle_sql() | relational.oracle_sql()
QUERIES = mining.queries() | relational.queries()
# Of the variants, each relaxation with a loop, early and late, and each other form once; all are registered with their SQL.
FEW = {"variant_legal_postponed_re2", "variant_wrt_early_re2", "variant_wrt_postponed_re7", "variant_legal_early_re5", "variant_valid_re7", "variant_naive_re4", "variant_temporal_early_re6", "variant_all_late_re4",
       "variant_shrunk_re4", "variant_part_pruned_re2", "variant_stopped_re3", "variant_stopped_re4"}


def rows(df):
    plain = lambda v: None if v is None or v is pd.NA or v is pd.NaT or isinstance(v, float) and v != v else round(float(v), 6) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v)
    df = df[sorted(df.columns)].astype(object)
    return list(df.columns), sorted(repr([plain(v) for v in r]) for r in df.itertuples(index=False))


@pytest.mark.parametrize("name", sorted(k for k in SQL if not k.startswith("sweep_") and (not k.startswith("variant_") or k in FEW)))
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    assert rows(QUERIES[name](spark, SF).toPandas()) == rows(con.sql(SQL[name]).df())
