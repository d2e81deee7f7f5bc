"""Tables written to the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own_dir: str | None = None


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (`spark.checkpoint.dir`).

    Only where the cluster names none (local tests) a temporary folder of this
    process is used; it is deleted at exit.
    """
    global _own_dir
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if _own_dir is None:
        _own_dir = tempfile.mkdtemp(prefix="stopseq-")
        atexit.register(shutil.rmtree, _own_dir, ignore_errors=True)
    return f"file://{_own_dir}"


_roots: dict[str, SparkSession] = {}


def _delete(spark: SparkSession, path: str) -> None:
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    path = jvm.org.apache.hadoop.fs.Path(path)
    path.getFileSystem(conf).delete(path, True)


def clean() -> None:
    """Remove all tables that this process has saved; results that read them can't be read again. Also runs at exit, where the session still lives."""
    while _roots:
        root, spark = _roots.popitem()
        if spark.sparkContext._jsc is not None:
            _delete(spark, root)


atexit.register(clean)


class Scratch:
    """Tables written to the shared folder, so that lost executors cost no recomputation.

    `save` cuts the lineage; `drop` removes every saved table except those named; what a result still reads
    stays until `clean`.
    """

    def __init__(self, spark: SparkSession, tag: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
        self.names: set[str] = set()
        _roots[self.root] = spark

    def save(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").parquet(path)
        self.names.add(name)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *keep: str) -> None:
        for name in self.names - set(keep):
            _delete(self.spark, f"{self.root}/{name}")
        self.names &= set(keep)
