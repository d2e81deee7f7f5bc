"""Loaders, and the tables of items that the workloads mine.

place17: 17 places visited by the users of events. orders: orders of customers.
parts: line items, many per order date. dialog: turns of conversations.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stopseq.functions.dims import Functions
from stopseq.plans.compile import Catalog


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def place17_categories(spark: SparkSession) -> DataFrame:
    rows = [(f"V{i}", "venue", "service", "cheap" if i < 7 else "expensive", ("north", "south", "east")[i % 3], None) for i in range(10)]
    rows += [(f"C{i}", "camp", "service", None, None, i + 1) for i in range(5)]
    rows += [("P0", "park", "attraction", "cheap", None, None), ("S0", "spire", "attraction", None, None, None)]
    return spark.createDataFrame(rows, "id string, categoryName string, family string, tier string, topic string, grade int")


def place17_catalog() -> Catalog:
    f = Functions()
    f.mapping("place", "family", {"venue": "service", "camp": "service", "park": "attraction", "spire": "attraction"})
    return Catalog(("categoryName", "family", "tier", "topic", "grade"), (), f)


def place17(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(oid, ts, tf, id, pos); errors are movement outside any place and leave before positions are given."""
    k = F.get_json_object("props", "$.k").cast("int")
    place = (F.when(F.col("event_type") == "view", F.concat(F.lit("V"), k % 10)).when(F.col("event_type") == "click", F.concat(F.lit("C"), k % 5))
             .when(F.col("event_type") == "purchase", "P0").when(F.col("event_type") == "signup", "S0"))
    e = table(spark, sf_dir, "events", "user_id", "ts", "event_type", "props").where("event_type <> 'error'")
    pos = F.row_number().over(Window.partitionBy("oid").orderBy("ts"))
    return e.select(F.col("user_id").alias("oid"), "ts", F.col("ts").alias("tf"), place.alias("id")).withColumn("pos", pos)


def orders(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, Catalog]:
    o = table(spark, sf_dir, "orders", "o_custkey", "o_orderdate", "o_orderstatus", "o_orderpriority")
    prio = F.substring("o_orderpriority", 1, 1)
    toi = o.select(F.col("o_custkey").alias("oid"), F.col("o_orderdate").alias("ts"), F.col("o_orderdate").alias("tf"), F.concat("o_orderstatus", prio).alias("id"))
    toi = toi.withColumn("pos", F.dense_rank().over(Window.partitionBy("oid").orderBy("ts")))
    cat = spark.createDataFrame([(f"{s}{p}", s, p) for s in "FOP" for p in range(1, 6)], "id string, status string, prio int")
    return toi, cat, Catalog(("status", "prio"), itemsets=True)


def parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, Catalog]:
    """Itemsets: the parts a customer ordered on one date. The supplier's region belongs to the line."""
    o = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    nations = table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey").join(table(spark, sf_dir, "region", "r_regionkey", "r_name"), F.expr("n_regionkey = r_regionkey"))
    s = table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey").join(nations, F.expr("s_nationkey = n_nationkey")).select("s_suppkey", F.col("r_name").alias("region"))
    toi = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey").join(o, F.expr("l_orderkey = o_orderkey")).join(s, F.expr("l_suppkey = s_suppkey"))
    toi = toi.select(F.col("o_custkey").alias("oid"), F.col("o_orderdate").alias("ts"), F.col("o_orderdate").alias("tf"), F.col("l_partkey").cast("string").alias("id"), "region")
    toi = toi.withColumn("pos", F.dense_rank().over(Window.partitionBy("oid").orderBy("ts")))
    p = table(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type", "p_size")
    band = F.when(F.col("p_size") <= 10, "S").when(F.col("p_size") <= 30, "M").otherwise("L")
    cat = p.select(F.col("p_partkey").cast("string").alias("id"), F.col("p_brand").alias("brand"), F.col("p_type").alias("type"), band.alias("band"))
    return toi, cat, Catalog(("brand", "type", "band"), ("region",), itemsets=True)


def dialog(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, Catalog]:
    c = table(spark, sf_dir, "conversations", "conv_id", "turn", "role")
    none = F.lit(None).cast("timestamp_ntz")
    toi = c.select(F.col("conv_id").alias("oid"), none.alias("ts"), none.alias("tf"), F.col("role").alias("id"), (F.col("turn") + 1).cast("int").alias("pos"))
    cat = spark.createDataFrame([("user", "yes"), ("assistant", "no"), ("system", None)], "id string, human string")
    return toi, cat, Catalog(("human",))


def samples(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events", "user_id", "ts", "value", "props")
    return e.select(F.col("user_id").alias("oid"), F.col("ts").alias("t"), F.col("value").alias("x"), F.get_json_object("props", "$.k").cast("double").alias("y"))


#: Half-open, disjoint rectangles; a null bound is open.
RECTANGLES = (("A", None, 30.0, None, 25.0), ("B", None, 60.0, 25.0, 60.0), ("C", None, 45.0, 60.0, None), ("D", 90.0, None, None, None))


def rectangles(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(RECTANGLES, "place string, x0 double, x1 double, y0 double, y1 double")
