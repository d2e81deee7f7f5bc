"""User-defined forms, for logic that columns can't express."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def longest_run(toi: DataFrame) -> DataFrame:
    """(oid, longest): the longest run of places of one letter, by a grouped aggregate over one object's items."""
    def run(t: pd.DataFrame) -> pd.DataFrame:
        kind = t.sort_values("pos")["id"].str[0]
        runs = (kind != kind.shift()).cumsum()
        return pd.DataFrame({"oid": [t["oid"].iloc[0]], "longest": [int(runs.value_counts().max())]})

    return toi.select("oid", "pos", "id").groupBy("oid").applyInPandas(run, "oid long, longest long")


def match_runs(spark: SparkSession, seqs: DataFrame, head: str, tails: tuple[str, ...]) -> DataFrame:
    """(oid, start, len) of one or more `head` followed by one of `tails`, by a table function over each object's ids."""
    class Match:
        def eval(self, ids: list, head: str, tails: str):
            ends = set(tails.split(","))
            for i in range(len(ids)):
                j = i
                while j < len(ids) and ids[j] == head:
                    j += 1
                if i < j < len(ids) and ids[j] in ends:
                    yield i + 1, j - i + 1

    spark.udtf.register("match_runs", F.udtf(Match, returnType="start int, len int"))
    return spark.sql("select s.oid, m.start, m.len from {seqs} s, lateral match_runs(s.ids, :head, :tails) m", args={"head": head, "tails": ",".join(tails)}, seqs=seqs)


def _letter_code(ids: pa.Array) -> pa.Array:
    return pc.binary_join_element_wise(pc.utf8_slice_codeunits(ids, 0, 1), pc.cast(pc.utf8_length(ids), pa.string()), "")


def letter_code(ids: Column) -> Column:
    """First letter and length of an id: an example of an external function on Arrow arrays, as `Functions.register` takes them."""
    return F.arrow_udf(_letter_code, "string")(ids)
