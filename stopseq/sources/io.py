"""Sources and sinks: formats, partitioned and bucketed tables, the XML category store, a synthetic source."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from stopseq.storage import shared_dir


def _path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def roundtrip(df: DataFrame, fmt: str) -> DataFrame:
    """Written in a format and read with the same schema."""
    path = _path(df.sparkSession, fmt)
    df.write.format(fmt).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).load(path)


def category_to_xml(cat: DataFrame) -> str:
    path = _path(cat.sparkSession, "xml")
    cat.write.format("xml").option("rootTag", "categories").option("rowTag", "occurrence").save(path)
    return path


def category_from_xml(spark: SparkSession, path: str, schema: StructType | str = "id string, categoryName string, family string, tier string, topic string, grade int") -> DataFrame:
    return spark.read.format("xml").option("rowTag", "occurrence").schema(schema).load(path)


def partitioned_by_date(toi: DataFrame) -> DataFrame:
    """Written in folders by date; a filter on ts_date reads its folders only. Dynamic overwrite replaces just the dates written."""
    path = _path(toi.sparkSession, "dated")
    toi.withColumn("ts_date", F.to_date("ts")).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("ts_date").parquet(path)
    return toi.sparkSession.read.parquet(path)


def bucketed(toi: DataFrame, name: str, buckets: int) -> DataFrame:
    """A table dealt by object and sorted by time: windows and joins by object need no exchange."""
    toi.write.mode("overwrite").bucketBy(buckets, "oid").sortBy("oid", "pos").saveAsTable(name)
    return toi.sparkSession.table(name)


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class Trajectories(DataSource):
    """Synthetic objects that walk over places: options objects, items, places, partitions."""

    @classmethod
    def name(cls) -> str:
        return "trajectories"

    def schema(self) -> str:
        return "oid long, pos int, id string"

    def reader(self, schema):
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n, self.items, self.places, self.parts = (int(options.get(k, v)) for k, v in (("objects", 100), ("items", 20), ("places", 17), ("partitions", 4)))

    def partitions(self):
        return [_Part(self.n * k // self.parts, self.n * (k + 1) // self.parts) for k in range(self.parts)]

    def read(self, part):
        import random

        for oid in range(part.first, part.last):
            r = random.Random(oid)
            for pos in range(1, self.items + 1):
                yield oid, pos, f"p{r.randrange(self.places)}"
