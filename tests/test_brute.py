"""Engines and miner against plain matching, on random tables with unknown and missing ids, gaps and ties."""

import random

import pytest
from brute import matches
from pyspark.sql import functions as F

from stopseq.plans import miner
from stopseq.plans.compile import Catalog, bind
from stopseq.plans.scan import CHUNK, scan, scan_fixed, scan_many
from stopseq.plans.compile import items

CATS = {"A": {"tier": "x", "kind": "k"}, "B": {"tier": "y", "kind": "k"}, "C": {"tier": "x", "kind": None}, "D": {"tier": None, "kind": "m"}, "E": {"tier": "z", "kind": "m"}}
CATALOG = Catalog(("tier", "kind"))
TEXTS = ["[tier=@x].[tier=@x]", "[tier=@x].([id='D']|[kind='k'])*.[tier=@x]", "[tier=@x].[].[tier=@x & kind=@y].[kind=@y]?", "[kind='m']+", "([tier=@a]|[kind='m']).[tier=@a]", "[]", "[id='U'].[]"]


def table(spark, seed, ties):
    r, rows = random.Random(seed), []
    for oid in range(9):
        pos = 0
        for _ in range(r.randint(1, 7)):
            pos += 1 + (r.random() < 0.1)
            for i in r.sample([*CATS, *CATS, "U", None], r.choice((1, 1, 2)) if ties else 1):
                rows.append((oid, pos, i))
    objects = {}
    for oid, pos, i in rows:
        objects.setdefault(oid, {}).setdefault(pos, []).append(i)
    toi = spark.createDataFrame(rows, "oid long, pos int, id string").withColumn("ts", F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_interval(0,0,0,pos)")).withColumn("tf", F.col("ts"))
    cat = spark.createDataFrame([(i, c["tier"], c["kind"]) for i, c in CATS.items()], "id string, tier string, kind string")
    return toi.cache(), cat, objects


def got(df):
    return {(r["oid"], tuple(r["ids"])) for r in df.collect()}


@pytest.mark.parametrize("engine", ["fixed", "fold", "frontier", "sql", "arrow"])
def test_engines(spark, engine):
    toi, cat, objects = table(spark, 1, False)
    for text in TEXTS:
        b = bind(text, CATALOG)
        if engine != "fixed" or b.automaton.lengths()[1] is not None:
            assert got(scan(toi, cat, b, engine)) == matches(text, objects, CATS), text


@pytest.mark.parametrize("engine", ["frontier", "sql"])
def test_ties(spark, engine):
    toi, cat, objects = table(spark, 2, True)
    for text in TEXTS[1:3]:
        assert got(scan(toi, cat, bind(text, CATALOG), engine)) == matches(text, objects, CATS), text


def test_recursive_query_beyond_the_row_limit(spark):
    """More partial matches than Spark's limit on the rows of a recursive query, which is as before afterwards."""
    toi, cat, objects = table(spark, 8, False)
    key = "spark.sql.cteRecursionRowLimit"
    spark.conf.set(key, 5)
    try:
        assert got(scan(toi, cat, bind(TEXTS[0], CATALOG), "sql")) == matches(TEXTS[0], objects, CATS) and spark.conf.get(key) == "5"
    finally:
        spark.conf.unset(key)


def test_ties_are_routed_or_refused(spark):
    toi = spark.createDataFrame([(1, 1, "A"), (1, 1, "B"), (1, 2, "A")], "oid long, pos int, id string").selectExpr("*", "timestamp_ntz'2024-01-01 00:00:00' ts", "timestamp_ntz'2024-01-01 00:00:00' tf")
    cat = spark.createDataFrame([(i, c["tier"], c["kind"]) for i, c in CATS.items()], "id string, tier string, kind string")
    text = "[id='A'].[id='B']"
    assert got(scan(toi, cat, bind(text, Catalog(("tier", "kind"), itemsets=True)))) == set()
    for engine in ("auto", "fixed", "fold", "arrow"):
        with pytest.raises(Exception, match="frontier|position"):
            scan(toi, cat, bind(text, CATALOG), engine).collect()


def test_unknown_ids_part_items(spark):
    toi = spark.createDataFrame([(1, k, i) for k, i in enumerate(("A", "U", "A", None, "A"), 1)], "oid long, pos int, id string").selectExpr("*", "timestamp_ntz'2024-01-01 00:00:00' ts", "timestamp_ntz'2024-01-01 00:00:00' tf")
    cat = spark.createDataFrame([("A", "x", "k")], "id string, tier string, kind string")
    b = bind("[tier=@x].[tier=@x]", CATALOG)
    for engine in ("fixed", "fold", "frontier", "sql", "arrow"):
        assert got(scan(toi, cat, b, engine)) == set()
    assert miner.mine(toi, cat, b, "legal_early").support == (0, 1)


@pytest.mark.parametrize("variant", sorted(miner.VARIANTS))
def test_miner(spark, variant):
    for ties in (False, True):
        toi, cat, objects = table(spark, 3 + ties, ties)
        for text in TEXTS[:1] if ties else TEXTS[1:3]:
            if variant == "naive" and "*" in text:
                continue  # goes on to the longest object
            r = miner.mine(toi, cat, bind(text, CATALOG), variant)
            want = matches(text, objects, CATS)
            per = {}
            for o, ids in want:
                per.setdefault(ids, set()).add(o)
            assert {tuple(x["ids"]): x["oids"] for x in r.found.collect()} == {i: len(o) for i, o in per.items()}, text
            assert r.support == (len({o for o, _ in want}), len(objects))


def test_long_objects_in_parts(spark):
    toi, cat, objects = table(spark, 5, False)
    b = bind("[tier=@x].[].[tier=@x]?", CATALOG)
    assert got(scan_fixed(items(toi, cat, b), b, 3)) == got(scan_fixed(items(toi, cat, b), b, CHUNK)) == matches(b.text, objects, CATS)


def test_many_expressions_at_once(spark):
    toi, cat, objects = table(spark, 6, False)
    bounds = {f"e{k}": bind(t, CATALOG) for k, t in enumerate(TEXTS)}
    rows = {(r["query"], r["oid"], tuple(r["ids"])) for r in scan_many(toi, cat, bounds).collect()}
    assert rows == {(f"e{k}", o, i) for k, t in enumerate(TEXTS) for o, i in matches(t, objects, CATS)}


def test_shrunk_alphabet_and_part_prune(spark):
    toi, cat, objects = table(spark, 7, False)
    cat = cat.unionByName(spark.createDataFrame([("F", "x", "k"), ("G", "x", "k")], "id string, tier string, kind string"))
    more = {**CATS, "F": CATS["A"], "G": CATS["A"]}
    toi = toi.withColumn("id", F.expr("case when id = 'A' and (oid + pos) % 3 = 0 then 'F' when id = 'A' and (oid + pos) % 3 = 1 then 'G' else id end"))
    objects = {o: {p: [("F" if (o + p) % 3 == 0 else "G" if (o + p) % 3 == 1 else "A") if i == "A" else i for i in ids] for p, ids in ps.items()} for o, ps in objects.items()}
    b, want = bind(TEXTS[1], CATALOG), {i for _, i in matches(TEXTS[1], objects, more)}
    loose, small, pruned = miner.mine(toi, cat, b, "legal_extended"), miner.mine(toi, cat, b, "legal_extended", shrink=True), miner.mine(toi, cat, b, "legal_extended", prune_parts=True)
    for r in (loose, small, pruned):
        assert {tuple(x["ids"]) for x in r.found.collect()} == want
    assert small.levels[0][1] < loose.levels[0][1] and sum(x[1] for x in small.levels) < sum(x[1] for x in loose.levels)
    assert sum(x[2] for x in pruned.levels) < sum(x[2] for x in loose.levels)


def test_support_stop(spark):
    """The miner ends once too few objects can support the expression, also after the first level."""
    words = ["ABAB", "CCCC", "CCAB", "DDDD", "EEEE"]
    rows = [(o, p, i) for o, w in enumerate(words) for p, i in enumerate(w, 1)]
    toi = spark.createDataFrame(rows, "oid long, pos int, id string").selectExpr("*", "timestamp_ntz'2024-01-01 00:00:00' ts", "timestamp_ntz'2024-01-01 00:00:00' tf")
    cat = spark.createDataFrame([(i, c["tier"], c["kind"]) for i, c in CATS.items()], "id string, tier string, kind string")
    b = bind("[id='C'].[id='C'].([id='C']|[id='A']).[id='C']", CATALOG)
    full, stopped = miner.mine(toi, cat, b, "legal_early", 50), miner.mine(toi, cat, b, "legal_early", 50, support_stop=True)
    assert full.patterns(50).count() == stopped.patterns(50).count() == 0 and len(stopped.levels) < len(full.levels)
    assert len(miner.mine(toi, cat, b, "legal_early", 20, support_stop=True).levels) == len(full.levels)
    assert miner.mine(toi, cat, b, "legal_early", 20, support_stop=True).patterns(20).count() == 1
