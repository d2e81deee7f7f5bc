"""Streams over the same files give what batches give."""

import pytest
from pyspark.sql import functions as F

from stopseq.plans.compile import bind
from stopseq.sources.tables import place17, place17_catalog, place17_categories
from stopseq.streaming import stream
from stopseq.workloads import mining

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Four files in time order, then one of far later items that moves the watermark past all."""
    path = str(tmp_path_factory.mktemp("items"))
    toi = place17(spark, SF).select("oid", F.col("ts").cast("timestamp").alias("ts"), "id", F.xxhash64("oid", "ts").alias("event_id")).cache()
    for k in range(4):
        toi.where(f"(day(ts) - 1) div 8 = {k}").coalesce(1).write.mode("append").parquet(path)
    for year in (2030, 2031):
        toi.limit(1).withColumn("oid", F.lit(-1).cast("long")).withColumn("ts", F.lit(f"{year}-01-01").cast("timestamp")).withColumn("event_id", F.lit(year).cast("long")).coalesce(1).write.mode("append").parquet(path)
    return path


def collect(df, name):
    q = df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None
    return df.sparkSession.table(name)


def test_windows(spark, folder):
    got = collect(stream.visits(stream.bounded(stream.source(spark, folder, 100))), "w").where("year(start) = 2024")
    want = stream.visits(spark.read.schema(stream.ITEMS).parquet(folder)).where("year(start) = 2024")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_matches(spark, folder):
    bound = bind(mining.EXPRESSIONS["re3"][1], place17_catalog())
    found = stream.matches(stream.source(spark, folder, 100), place17_categories(spark), bound)
    got = {tuple(r) for r in collect(found, "m").collect()}
    want, _ = mining.matches(spark, SF, "re3")
    assert got == {(r["oid"], ">".join(r["ids"])) for r in want.distinct().collect()}


def test_matches_by_processor(spark, folder):
    try:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
        bound = bind(mining.EXPRESSIONS["re3"][1], place17_catalog())
        found = stream.matches_by_processor(stream.source(spark, folder, 100), place17_categories(spark), bound)
        got = {tuple(r) for r in collect(found, "p").collect()}
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    want, _ = mining.matches(spark, SF, "re3")
    assert got == {(r["oid"], ">".join(r["ids"])) for r in want.distinct().collect()}


def test_unknown_ids_end_matches(spark, tmp_path):
    """An item of no category, and one without an id, part the items around them; late order within the watermark doesn't matter."""
    rows = [(1, 3, "P0"), (1, 1, "V0"), (1, 2, "U"), (2, 1, "V0"), (2, 3, "V1"), (2, 2, "P0"), (3, 1, "V0"), (3, 2, None), (3, 3, "P0"), (3, 4, "V0")] + [(-1, 10**6, "V0")]
    full = spark.createDataFrame(rows, "oid long, h int, id string").selectExpr("oid", "timestamp'2024-01-01 00:00:00' + make_interval(0,0,0,0,h) as ts", "id", "xxhash64(oid, h) as event_id")
    full.where("oid > 0").coalesce(1).write.parquet(str(tmp_path / "i"))
    full.where("oid < 0").coalesce(1).write.mode("append").parquet(str(tmp_path / "i"))
    bound = bind("[tier=@x].[tier=@x]", place17_catalog())
    got = collect(stream.matches(stream.source(spark, str(tmp_path / "i"), 1), place17_categories(spark), bound), "u")
    assert sorted(map(tuple, got.collect())) == [(2, "P0>V1"), (2, "V0>P0"), (3, "P0>V0")]


def test_other_stream_forms(spark, folder):
    """Sliding windows, sessions, static and interval joins and observed counts give what batches give."""
    batch = spark.read.schema(stream.ITEMS).parquet(folder)
    items = lambda: stream.bounded(stream.source(spark, folder, 100))
    same = lambda got, want: sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))
    assert same(collect(stream.visits(items(), "2 days", "1 day"), "slide").where("year(start) = 2024"), stream.visits(batch, "2 days", "1 day").where("year(start) = 2024"))
    assert same(collect(stream.sessions(items(), "12 hours"), "sess").where("year(ts) = 2024"), stream.sessions(batch, "12 hours").where("year(ts) = 2024"))
    cat = place17_categories(spark)
    assert same(collect(stream.with_categories(items(), cat).select("oid", "id", "tier"), "stat"), stream.with_categories(batch, cat).select("oid", "id", "tier"))
    both = lambda x, y: stream.meetings(x.where("id = 'P0'"), y.where("id = 'S0'"), "6 hours")
    assert same(collect(both(items(), items()), "meet"), both(batch, batch))
    q = stream.counted(items(), "seen").select("oid").writeStream.format("noop").trigger(availableNow=True).start()
    q.awaitTermination(120)
    seen = [p.observedMetrics["seen"]["rows"] for p in q.recentProgress if "seen" in (p.observedMetrics or {})]
    assert sum(seen) == batch.count()


def test_late_rows_are_left_out(spark, tmp_path):
    """Rows behind the watermark open no window again."""
    path = str(tmp_path / "late")
    for h, oid in ((0, 1), (24 * 60, 2), (24 * 61, 5), (1, 3), (24 * 120, 4), (24 * 121, 6)):
        spark.createDataFrame([(oid, h)], "oid long, h int").selectExpr("oid", "timestamp'2024-01-01 00:00:00' + make_interval(0,0,0,0,h) as ts", "'P0' as id", "oid as event_id").coalesce(1).write.mode("append").parquet(path)
        __import__("time").sleep(1.1)
    q = collect(stream.visits(stream.bounded(stream.source(spark, path, 1))), "late")
    assert [r["n"] for r in q.collect() if r["start"].year == 2024 and r["start"].month < 3] == [1]


def test_running_support(spark, folder, tmp_path):
    first = stream.deduplicated(stream.bounded(stream.source(spark, folder, 100))).where("id = 'P0' and oid >= 0").select("oid", F.col("id").alias("ids"))
    q = stream.running_support(first, str(tmp_path / "s"), str(tmp_path / "c"))
    q.awaitTermination(120)
    n = place17(spark, SF).where("id = 'P0'").select("oid").distinct().count()
    assert [tuple(r) for r in stream.read_support(spark, str(tmp_path / "s"), n, 100).collect()] == [("P0", n)]
    assert stream.read_support(spark, str(tmp_path / "s"), n + 1, 100).count() == 0
