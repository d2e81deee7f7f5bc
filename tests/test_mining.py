"""Worked example: seven places, two objects, six and four stops."""

from itertools import combinations, product

import pytest
from pyspark.sql import functions as F

from stopseq.plans import baselines, miner, support
from stopseq.plans.compile import Catalog, bind, signature_classes
from stopseq.plans.scan import scan
from stopseq.workloads import mining

SF = "/root/testdata/sf0.001"
PRICE = "[price=@x].([id='Z']|[id='E']).[food='French' & price=@x]"
CATALOG = Catalog(("categoryName", "star", "food", "price"))
STOPS = {1: ["R2 04 14:05", "E 04 15:10", "R3 04 17:30", "R1 08 06:22", "E 08 10:00", "R1 08 17:10"], 2: ["Z 03 11:00", "Z 08 18:30", "R1 19 09:00", "R2 19 17:00"]}


@pytest.fixture(scope="module")
def city(spark):
    cat = spark.createDataFrame([("H1", "hotel", 3, None, None), ("H2", "hotel", 5, None, None), ("R1", "restaurant", None, "French", "cheap"), ("R2", "restaurant", None, "French", "expensive"),
                                 ("R3", "restaurant", None, "Italian", "cheap"), ("E", "tower", None, None, None), ("Z", "zoo", None, None, "cheap")], "id string, categoryName string, star int, food string, price string")
    rows = [(o, k + 1, *s.split()) for o, ss in STOPS.items() for k, s in enumerate(ss)]
    toi = spark.createDataFrame(rows, "oid long, pos int, id string, d string, t string")
    return toi.select("oid", "pos", "id", F.expr("to_timestamp_ntz(concat('2008-08-', d, ' ', t), 'yyyy-MM-dd HH:mm')").alias("ts")).withColumn("tf", F.col("ts")).cache(), cat


def found(df):
    return {">".join(r["ids"]) for r in df.select("ids").distinct().collect()}


def test_levels(city):
    r = miner.mine(*city, bind(PRICE, CATALOG), "legal_postponed")
    assert [x[1:4] for x in r.levels[:3]] == [(7, 5, 5), (25, 12, 5), (6, 3, 2)]
    assert found(r.found) == {"R1>E>R1", "Z>Z>R1"} and r.support == (2, 2) and r.patterns(100).count() == 2
    early = miner.mine(*city, bind(PRICE, CATALOG), "legal_early")
    assert early.levels[2][1:4] == (6, 2, 2) and found(early.found) == found(r.found)


@pytest.mark.parametrize("variant", list(miner.VARIANTS))
def test_variants_agree(city, variant):
    assert found(miner.mine(*city, bind(PRICE, CATALOG), variant).found) == {"R1>E>R1", "Z>Z>R1"}


@pytest.mark.parametrize("engine", ["fixed", "fold", "frontier", "sql", "arrow"])
def test_engines_agree(city, engine):
    assert found(scan(*city, bind(PRICE, CATALOG), engine)) == {"R1>E>R1", "Z>Z>R1"}
    assert found(scan(*city, bind("([star=@c]|[price='expensive']).[price=@c]?", CATALOG), engine)) == {"R2"}


def test_expressions(city):
    one = lambda t: found(scan(*city, bind(t, CATALOG)))
    assert one("[price=@z]") == {"R1", "R2", "R3", "Z"} and one("[price='cheap']") == {"Z", "R1", "R3"}
    assert one("[price=@x]+") == {"R1", "R2", "R3", "Z", "Z>Z", "Z>R1", "Z>Z>R1", "R3>R1"}
    assert one("[ts=@x].[tf=@x]") == set() and one("[ts_date=@x].[tf_date=@x]") >= {"R2>E", "E>R3"}
    assert one("[]") == {"R1", "R2", "R3", "E", "Z"}
    assert one("[ts_date='2008-08-19' & price='cheap']") == {"R1"} and one("[rollup(ts_date,'quarter','Time')='Q3' & food='Italian']") == {"R3"}


def test_support_is_all_or_nothing(city):
    hits = scan(*city, bind("[id='R3']", CATALOG))
    assert support.answer(hits, city[0], 50).count() == 1 and support.answer(hits, city[0], 51).count() == 0


def test_empty_table(city):
    toi, cat = city
    assert scan(toi.where(F.lit(False)), cat, bind(PRICE, CATALOG)).count() == 0
    r = miner.mine(toi.where("oid = 9"), cat, bind(PRICE, CATALOG), "legal_early")
    assert r.found.count() == 0 and r.support == (0, 0)


def test_support_by_id_loses_what_support_by_meaning_finds(city):
    """At 100 % an id expression keeps R1 and R2 only, and so finds nothing, where two sequences share their meaning."""
    toi, cat = city
    choice = lambda *ids: "(" + "|".join(f"[id='{i}']" for i in ids) + ")"
    text = ".".join((choice("Z", "R1", "R2", "R3"), choice("Z", "E"), choice("R1", "R2")))
    out, kept = baselines.id_regex_mine(toi, cat, text, 100)
    assert out.count() == 0 and {tuple(r["ids"]) for r in kept.collect()} == {("R1",), ("R2",)}
    assert found(baselines.id_regex_mine(toi, cat, text, 50)[0]) >= {"R1>E>R1", "Z>Z>R1"}
    assert miner.mine(toi, cat, bind(PRICE, CATALOG), "legal_early").patterns(100).count() == 2


def test_id_baseline_with_a_loop(spark):
    """Lists of over twenty ids are found, whatever the relaxation; valid goes on past empty levels."""
    rows = [(o, k, i) for o in (1, 2) for k, i in enumerate("A" + "B" * 24 + "C", 1)]
    toi = spark.createDataFrame(rows, "oid long, pos int, id string").selectExpr("*", "timestamp_ntz'2024-01-01 00:00:00' ts", "timestamp_ntz'2024-01-01 00:00:00' tf")
    cat = spark.createDataFrame([("A",), ("B",), ("C",)], "id string")
    want = {">".join("A" + "B" * 24 + "C")}
    for relax in ("wrt", "valid"):
        assert found(baselines.id_regex_mine(toi, cat, "[id='A'].[id='B']*.[id='C']", 100, relax)[0]) == want


def test_paths_by_enumeration():
    for key in mining.RES:
        auto = bind(mining.EXPRESSIONS[key][1], mining.tables.place17_catalog()).automaton.relax("wrt")
        for k in (1, 2, 3):
            words = [p for p in product(auto.edges, repeat=k) if p[0][0] in auto.starts and p[-1][2] in auto.finals and all(x[2] == y[0] for x, y in zip(p, p[1:]))]
            assert auto.paths(k) == len(words) <= len(auto.states) ** (k + 1) * len(auto.atoms) ** k


def test_approximate_and_sampled_support(spark):
    """Sketches are within three of their standard errors of the exact counts; a sample of whole objects counts exactly in it."""
    toi = spark.range(20_000).selectExpr("id as oid", "1 as pos", "cast(id % 7 as string) as id")
    hits = toi.where("id = '3'")
    exact, near = support.expression(hits, toi).first(), support.approximate(hits, toi, 0.02).first()
    assert all(abs(near[c] - exact[c]) <= 0.06 * exact[c] for c in ("oids", "n"))
    part = support.expression(support.sampled(hits, 50), support.sampled(toi, 50)).first()
    assert abs(part["oids"] / part["n"] - exact["oids"] / exact["n"]) < 3 * (1 / 7 * 6 / 7 / part["n"]) ** 0.5 and part["oids"] == hits.where("pmod(xxhash64(oid), 100) < 50").count()


def test_classes(city):
    assert signature_classes(city[1], bind(PRICE, CATALOG)).count() == 6  # the two hotels can't be told apart


def test_frequent_sequences_of_every_length(spark):
    """Brute force over two objects that share A>B>C>D in a row, and A>B>C>D>E with gaps."""
    words = {1: "ABCDXE", 2: "YABCDE", 3: "ZZ"}
    toi = spark.createDataFrame([(o, k, c) for o, w in words.items() for k, c in enumerate(w)], "oid long, pos int, id string")
    closure = spark.createDataFrame([(c, "vowel" if c in "AE" else "other") for c in "ABCDEXYZ"], "member string, ancestor string")

    def frequent(pick, up=lambda c: (c,)):
        per = [{s for n in range(1, 7) for at in combinations(range(len(w)), n) if pick(at) for s in product(*(up(w[k]) for k in at))} for w in words.values()]
        return {">".join(s): sum(s in p for p in per) for s in set().union(*per) if sum(s in p for p in per) >= 2}

    got = lambda df: {">".join(r["ids"]): r["oids"] for r in df.collect()}
    row = lambda at: at[-1] - at[0] == len(at) - 1
    assert got(baselines.frequent_sequences(toi, 60)) == frequent(row) and "A>B>C>D" in frequent(row)
    gaps = frequent(lambda at: True)
    assert got(baselines.frequent_sequences(toi, 60, contiguous=False)) == gaps and "A>B>C>D>E" in gaps
    assert {r["pattern"]: r["oids"] for r in baselines.prefix_growth(toi, 60).collect()} == gaps
    assert got(baselines.frequent_taxonomy(toi, closure, 60)) == frequent(row, lambda c: (c, "vowel" if c in "AE" else "other"))


def test_lists_are_not_broadcast(spark, monkeypatch):
    """A level's files are much smaller than its rows: it meets the later items without passing the driver, however small it looks."""
    plans, save = {}, baselines.Scratch.save
    monkeypatch.setattr(baselines.Scratch, "save", lambda self, df, name: plans.update({name: df._jdf.queryExecution().executedPlan().toString()}) or save(self, df, name))
    toi = spark.createDataFrame([(o, k, c) for o in (1, 2) for k, c in enumerate("ABC")], "oid long, pos int, id string")
    assert baselines.frequent_sequences(toi, 60, contiguous=False).count() == 7
    assert all("SortMergeJoin [oid" in plans[f"lists{k}"] and "BroadcastHashJoin [oid" not in plans[f"lists{k}"] for k in (2, 3))


def test_place17_counts(spark):
    expect = {"re1": (32, 15), "re2": (112, 15), "re3": (34, 15), "re4": (8, 6), "re5": (0, 0), "re6": (2, 3), "re7": (11, 8)}
    for key, want in expect.items():
        hits, _ = mining.matches(spark, SF, key)
        assert (hits.select("ids").distinct().count(), hits.select("oid").distinct().count()) == want, key


def test_level_anchor(spark):
    """First two levels under suffix-closed pruning with early variables: 17-11-11 and 187-73."""
    rows = {r["k"]: r for r in mining.levels(spark, SF, "re1").collect()}
    assert tuple(rows[1])[1:] == (17, 11, 11) and tuple(rows[2])[1:3] == (187, 73)


def test_selfjoin_covers_every_level(spark, monkeypatch):
    """The rows go on to the level that the miner leaves empty."""
    runs, mine = [], miner.mine
    monkeypatch.setattr(miner, "mine", lambda *a, **b: runs.append(mine(*a, **b)) or runs[-1])
    rows = [tuple(r) for r in mining.cost_selfjoin(spark, SF).orderBy("k").collect()]
    levels = runs[0].levels
    assert levels[-1][3] == 0 and [r[0] for r in rows] == list(range(2, levels[-1][0] + 1)) and len(rows) > 3
    assert all(populated <= square for _, populated, square in rows)
