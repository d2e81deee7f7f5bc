"""Sources, layouts and preparation that no query shows."""

from pyspark.sql import functions as F

from stopseq.operators import prep
from stopseq.query import Sequences
from stopseq.sources import io
from stopseq.sources.tables import place17, place17_catalog, place17_categories

SF = "/root/testdata/sf0.001"


def test_bucketed_table_needs_no_exchange(spark):
    t = io.bucketed(place17(spark, SF), "stops_by_object", 4)
    try:
        grouped = t.groupBy("oid").agg(F.max("pos").alias("n"))
        assert "Exchange" not in grouped._jdf.queryExecution().executedPlan().toString()
        assert sorted(map(tuple, grouped.collect())) == sorted(map(tuple, place17(spark, SF).groupBy("oid").agg(F.max("pos")).collect()))
    finally:
        spark.sql("drop table stops_by_object")


def test_synthetic_trajectories(spark):
    spark.dataSource.register(io.Trajectories)
    t = spark.read.format("trajectories").options(objects=30, items=7, places=5, partitions=3).load()
    rows = sorted(map(tuple, t.collect()))
    assert len(rows) == 210 and {r[1] for r in rows} == set(range(1, 8)) and {r[2] for r in rows} <= {f"p{k}" for k in range(5)}
    again = spark.read.format("trajectories").options(objects=30, items=7, places=5, partitions=1).load()
    assert rows == sorted(map(tuple, again.collect()))


def test_places_by_grid(spark):
    """Places met by grid cells are those met by comparison."""
    s = spark.range(600).selectExpr("id as oid", "id as t", "cast((id * 37) % 100 as double) / 3 as x", "cast((id * 61) % 97 as double) / 2 as y")
    places = spark.createDataFrame([("A", 0.0, 10.0, 0.0, 10.0), ("B", 10.0, 33.0, 5.0, 40.0), ("C", 0.0, 9.5, 10.0, 20.25)], "place string, x0 double, x1 double, y0 double, y1 double")
    rows = lambda df: sorted(map(repr, df.collect()))
    assert rows(prep.assign_places(s, places)) == rows(prep.assign_places(s, places, cell=4.0)) and prep.assign_places(s, places).where("place is not null").count() > 50


def test_lists_of_itemsets(spark):
    toi = spark.createDataFrame([(1, 1, "A"), (1, 1, "B"), (1, 2, "C"), (1, 4, "D"), (2, 1, "A")], "oid long, pos int, id string")
    assert {tuple(r["ids"]) for r in prep.contiguous_itemset_lists(toi, 2).collect()} == {("A", "C"), ("B", "C")}
    assert {(r["oid"], tuple(r["ids"])) for r in prep.contiguous_itemset_lists(toi, 1).collect()} == {(1, ("A",)), (1, ("B",)), (1, ("C",)), (1, ("D",)), (2, ("A",))}


def test_contributors_and_binding(spark):
    q = Sequences(place17(spark, SF), place17_categories(spark), place17_catalog()).matching("[tier=@x].([id='P0']|[id='S0']).[topic='north' & tier=@x]")
    who = {tuple(r["ids"]): r for r in q.mined("wrt_early").contributors.collect()}
    per = {}
    for r in q.matches().collect():
        per.setdefault(tuple(r["ids"]), set()).add(r["oid"])
    assert {k: v["oids"] for k, v in who.items()} == {k: len(v) for k, v in per.items()}
    assert all(sorted(v["sample"]) == sorted(per[k])[:5] for k, v in who.items())
    assert {r["binding"] for r in q.bindings().collect()} <= {"cheap", "expensive"}
