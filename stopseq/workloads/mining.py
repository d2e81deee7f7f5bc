"""The experiment's expressions and worked queries on place17, orders and parts, each with DuckDB SQL for its matches."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stopseq.operators import prep
from stopseq.plans import baselines, miner, support
from stopseq.plans.compile import Catalog, bind, classes, items
from stopseq.plans.scan import bindings, scan, scan_fold, scan_many
from stopseq.sources import tables

PERCENTS = (20, 40, 60, 80, 100)

P17 = """with recursive cat(id, categoryName, family, tier, topic, grade) as (
 select 'V' || i, 'venue', 'service', case when i < 7 then 'cheap' else 'expensive' end, ['north', 'south', 'east'][(i % 3 + 1)::int], null::int from range(10) r(i)
 union all select 'C' || i, 'camp', 'service', null, null, (i + 1)::int from range(5) r(i)
 union all values ('P0', 'park', 'attraction', 'cheap', null, null), ('S0', 'spire', 'attraction', null, null, null)),
toi as (select oid, ts, ts tf, id, row_number() over (partition by oid order by ts)::int pos from (
 select user_id oid, ts, case event_type when 'view' then 'V' || k % 10 when 'click' then 'C' || k % 5 when 'purchase' then 'P0' else 'S0' end id
 from (select *, json_extract(props, '$.k')::int k from events where event_type <> 'error'))),
it as (select t.oid, t.pos, t.ts, t.tf, t.id, c.categoryName, c.family, c.tier, c.topic, c.grade, t.ts::date d, (hour(t.ts) // 6)::int part from toi t join cat c on t.id = c.id)"""

ORD = """with recursive it as (select o_custkey oid, o_orderdate ts, o_orderstatus || left(o_orderpriority, 1) id, o_orderstatus status, left(o_orderpriority, 1)::int prio,
 dense_rank() over (partition by o_custkey order by o_orderdate)::int pos from orders)"""

PRT = """with recursive it as (select o_custkey oid, o_orderdate ts, l_partkey::varchar id, r_name region, p_brand brand, p_type "type", dense_rank() over (partition by o_custkey order by o_orderdate)::int pos
 from lineitem join orders on l_orderkey = o_orderkey join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey join part on l_partkey = p_partkey)"""


def fixed(n: int, cond: str, base: str = P17) -> str:
    """Matches (oid, ids) of n items in a row; a, b, c are the items."""
    names = "abcdef"[:n]
    joins = "".join(f" join it {y} on {y}.oid = {x}.oid and {y}.pos = {x}.pos + 1" for x, y in zip(names, names[1:]))
    return f"{base}, m as (select a.oid, {' || chr(62) || '.join(f'{x}.id' for x in names)} ids, {n} n from it a{joins} where {cond})"


def looped(first: str, more: str, done: str, base: str = P17, carry: str = "a.tier") -> str:
    """Matches that grow to the right: state s, carried value v. Conditions give (start condition, step cases, final states)."""
    return f"""{base}, g as (select oid, pos, id ids, 1 n, {first} s, {carry} v from it a where {first} is not null
 union all select g.oid, b.pos, g.ids || chr(62) || b.id, g.n + 1, {more} s, g.v from g join it b on b.oid = g.oid and b.pos = g.pos + 1 where {more} is not null),
m as (select oid, ids, n from g where s in ({done}))"""


def answer_sql(m: str) -> str:
    return f"{m} select ids pattern, n::int len, count(distinct oid)::bigint oids from m group by ids, n"


SAME = "a.tier is not null and a.tier = {}.tier"
MIDDLE = "b.id in ('S0', 'P0')"
RE4 = SAME.format("c") + f" and {MIDDLE} and c.topic = 'north'"

#: key: (table, expression, SQL of its matches)
EXPRESSIONS: dict[str, tuple[str, str, str]] = {
    "re1": ("place17", "[tier=@x].[tier=@x]", fixed(2, SAME.format("b"))),
    # States: 1 after the first, 2 after the last (which may also be inside), 3 after a middle item that can't be last.
    "re2": ("place17", "[tier=@x].([id='S0']|[id='P0'])*.[tier=@x]", looped("case when tier is not null then 1 end", """case when g.s in (1, 3, 4) and b.tier = g.v then case when b.id = 'P0' then 4 else 2 end
 when g.s in (1, 3, 4) and b.id in ('S0', 'P0') then 3 end""", "2, 4")),
    "re3": ("place17", "[tier=@x].([id='S0']|[id='P0']).[tier=@x]", fixed(3, f"{SAME.format('c')} and {MIDDLE}")),
    "re4": ("place17", "[tier=@x].([id='P0']|[id='S0']).[topic='north' & tier=@x]", fixed(3, RE4)),
    "re5": ("place17", "[ts_date='2024-01-10' & tier=@x].([id='P0']|[id='S0']).[ts_date='2024-01-10' & topic='north' & tier=@x]", fixed(3, RE4 + " and a.d = '2024-01-10' and c.d = '2024-01-10'")),
    "re6": ("place17", "[ts_date=@d & tier=@x].([id='P0']|[id='S0']).[ts_date=@d & topic='north' & tier=@x]", fixed(3, RE4 + " and a.d = c.d")),
    "re7": ("place17", "[id='S0']+.[topic='north' & rollup(ts_time,'range','Time')='morning']", looped("case when id = 'S0' then 1 end", "case when g.s = 1 and b.id = 'S0' then 1 when g.s = 1 and b.topic = 'north' and b.part = 1 then 2 end", "2", carry="''")),
    "re7_orders": ("orders", "[status='F']+.[prio='1' & rollup(ts_date,'quarter','Time')='Q2']", looped("case when status = 'F' then 1 end",
        "case when b.status = 'F' and not (b.prio = 1 and quarter(b.ts) = 2) then 1 when b.status = 'F' then 3 when b.prio = 1 and quarter(b.ts) = 2 then 2 end", "2, 3", ORD, "''").replace("where case when b.status", "where g.s in (1, 3) and case when b.status")),
    "q1": ("place17", "[id='C0'].([id='V3'].[id='P0'])*.([id='S0']|[id='C0'])", looped("case when id = 'C0' then 1 end", "case when g.s = 1 and b.id = 'V3' then 2 when g.s = 2 and b.id = 'P0' then 1 when g.s = 1 and b.id in ('S0', 'C0') then 3 end", "3", carry="''")),
    "q3": ("place17", "[id='C0'].([tier='cheap']|[topic='north'])", fixed(2, "a.id = 'C0' and (b.tier = 'cheap' or b.topic = 'north')")),
    "q4": ("place17", "[id='C0'].[ts_date='2024-01-10' & tier='cheap']", fixed(2, "a.id = 'C0' and b.tier = 'cheap' and b.d = '2024-01-10'")),
    "q5": ("orders", "[rollup(ts_date,'quarter','Time')='Q3' & prio='1']", fixed(1, "a.prio = 1 and quarter(a.ts) = 3", ORD)),
    "q6": ("place17", "[tier=@x].([id='P0']|[id='S0']).[topic='north' & tier=@x]", fixed(3, RE4)),
    "q7": ("place17", "[rollup(ts_time,'range','Time')=@z & ts_date='2024-01-10'].[rollup(ts_time,'range','Time')=@z & ts_date='2024-01-10' & tier='cheap']", fixed(2, "a.part = b.part and a.d = '2024-01-10' and b.d = '2024-01-10' and b.tier = 'cheap'")),
    "q8": ("place17", "[tier=@z]", fixed(1, "a.tier is not null")),
    "q8_plus": ("place17", "[tier=@x]+", looped("case when tier is not null then 1 end", "case when b.tier = g.v then 1 end", "1")),
    "q9": ("place17", "[tier=@x].[ts_date='2024-01-10']", fixed(2, "a.tier is not null and b.d = '2024-01-10'")),
    "ex8": ("place17", "([grade=@c]|[tier='expensive']).[grade=@c]", fixed(2, "b.grade is not null and (a.grade = b.grade or a.tier = 'expensive')")),
    "concise_ids": ("place17", "[tier='cheap'].([id='P0']|[id='S0'])", fixed(2, "a.tier = 'cheap' and b.id in ('P0', 'S0')")),
    "concise_category": ("place17", "[tier='cheap'].([categoryName='park']|[categoryName='spire'])", fixed(2, "a.tier = 'cheap' and b.categoryName in ('park', 'spire')")),
    "concise_family": ("place17", "[tier='cheap'].[family='attraction']", fixed(2, "a.tier = 'cheap' and b.family = 'attraction'")),
    "concise_rollup": ("place17", "[tier='cheap'].[rollup(categoryName,'family','place')='attraction']", fixed(2, "a.tier = 'cheap' and b.family = 'attraction'")),
    "tsvar": ("place17", "[ts_date=@x & tier='cheap'].[tf_date=@x & topic='north']", fixed(2, "a.d = b.d and a.tier = 'cheap' and b.topic = 'north'")),
    "ex6_parts": ("parts", "[brand='Brand#1'].[type='PROMO']", fixed(2, "a.brand = 'Brand#1' and b.\"type\" = 'PROMO'", PRT)),
    "orders_same_prio_q3": ("orders", "[status='F' & prio=@p].[prio=@p & rollup(ts_date,'quarter','Time')='Q3']", fixed(2, "a.status = 'F' and a.prio = b.prio and quarter(b.ts) = 3", ORD)),
    "dialog_turns": ("dialog", "[human='yes'].[human='no']+", "with recursive it as (select conv_id oid, (turn + 1)::int pos, role id from conversations)" + looped("case when id = 'user' then 1 end", "case when b.id = 'assistant' then 2 end", "2", "", "''")),
}


def load(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame, Catalog]:
    if name == "place17":
        return tables.place17(spark, sf_dir), tables.place17_categories(spark), tables.place17_catalog()
    return getattr(tables, name)(spark, sf_dir)


def matches(spark: SparkSession, sf_dir: str, key: str, engine: str = "auto") -> tuple[DataFrame, DataFrame]:
    """(matches, table of items)"""
    name, text, _ = EXPRESSIONS[key]
    toi, cat, catalog = load(spark, sf_dir, name)
    return scan(toi, cat, bind(text, catalog), engine), toi


def patterns(spark: SparkSession, sf_dir: str, key: str, percent: float = 0, engine: str = "auto", scope: str = "expression") -> DataFrame:
    found, toi = matches(spark, sf_dir, key, engine)
    return support.answer(found, toi, percent, scope)


def sweep(spark: SparkSession, sf_dir: str, *keys: str) -> DataFrame:
    """(query, percent, sequences): patterns returned at each support, all or none, of expressions over place17.

    All expressions are evaluated once, those without loops together, and patterns and objects are counted in one aggregate.
    """
    toi, cat, catalog = load(spark, sf_dir, "place17")
    found = scan_many(toi, cat, {k: bind(EXPRESSIONS[k][1], catalog) for k in keys})
    counts = found.groupBy("query").agg(F.count_distinct("ids").alias("patterns"), F.count_distinct("oid").alias("oids"))
    named = spark.createDataFrame([(k,) for k in keys], "query string").join(F.broadcast(counts), "query", "left").crossJoin(F.broadcast(support.objects(toi)))
    named = named.select("query", "n", F.coalesce("patterns", F.lit(0)).alias("patterns"), F.coalesce("oids", F.lit(0)).alias("oids"), F.explode(F.array(*map(F.lit, PERCENTS))).alias("percent"))
    return named.select("query", "percent", F.when(F.expr("oids * 100 >= n * percent"), F.col("patterns")).otherwise(0).cast("long").alias("sequences"))


def sweep_sql(key: str) -> str:
    return f"""{EXPRESSIONS[key][2]}, t as (select count(distinct ids) p, count(distinct oid) o, (select count(distinct oid) from it) n from m)
select '{key}' query, q::int percent, case when o * 100 >= n * q then p else 0 end::bigint sequences from t, (select unnest([20, 40, 60, 80, 100]) q)"""


#: The study: four variants on the seven expressions, and further relaxations and policies. Naive words of a looped expression have no bound but the longest object.
FOUR = ("legal_early", "legal_postponed", "wrt_early", "wrt_postponed")
RES = ("re1", "re2", "re3", "re4", "re5", "re6", "re7")
STUDIED = [(v, k) for v in FOUR for k in RES] + [("valid", k) for k in RES] + [("naive", k) for k in ("re1", "re4")] + [
    ("all_late", "re4"), ("temporal_early", "re4"), ("temporal_early", "re6"), ("temporal_early", "re7"), ("legal_extended", "re4")]


def mined(spark: SparkSession, sf_dir: str, key: str, variant: str, percent: float = 0, **how) -> DataFrame:
    name, text, _ = EXPRESSIONS[key]
    toi, cat, catalog = load(spark, sf_dir, name)
    r = miner.mine(toi, cat, bind(text, catalog), variant, percent, **how)
    return r.patterns(percent).select(F.array_join("ids", ">").alias("pattern"), F.size("ids").alias("len"), "oids")


def levels(spark: SparkSession, sf_dir: str, key: str, variant: str = "wrt_early") -> DataFrame:
    name, text, _ = EXPRESSIONS[key]
    toi, cat, catalog = load(spark, sf_dir, name)
    r = miner.mine(toi, cat, bind(text, catalog), variant)
    return spark.createDataFrame([x[:4] for x in r.levels], "k int, populated long, after_automaton long, after_toi long")


Q2_TEXT = "[id='C0'].[]*.([id='S0']|[id='C0'])"


def study_pruning(spark: SparkSession, sf_dir: str, keys: tuple[str, ...] = ("re1", "re3")) -> DataFrame:
    """(query, variant, candidates, by_automaton, by_toi): candidates of all levels, and the shares of them that each phase leaves."""
    rows = []
    for key in keys:
        toi, cat, catalog = load(spark, sf_dir, EXPRESSIONS[key][0])
        for v in FOUR:
            levels = miner.mine(toi, cat, bind(EXPRESSIONS[key][1], catalog), v).levels
            c, a, t = (sum(x[j] for x in levels) for j in (1, 2, 3))
            rows.append((key, v, c, round(a / c, 6), round(t / c, 6)))
    return spark.createDataFrame(rows, "query string, variant string, candidates long, by_automaton double, by_toi double")


def q2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Any places between C0 and S0 or C0: one shortest match per object, since words grow with the square of a trajectory."""
    toi, cat, catalog = load(spark, sf_dir, "place17")
    bound = bind(Q2_TEXT, catalog)
    return scan_fold(items(toi, cat, bound), bound, emit="shortest").select("oid", F.array_join("ids", ">").alias("pattern"), F.size("ids").alias("len"))


Q2 = f"""{P17}, e as (select a.oid, a.pos p, min(b.pos) q from it a join it b on a.oid = b.oid and b.pos > a.pos where a.id = 'C0' and b.id in ('S0', 'C0') group by a.oid, a.pos),
f as (select * from e qualify row_number() over (partition by oid order by q - p, p) = 1)
select f.oid, string_agg(it.id, '>' order by it.pos) pattern, count(*)::int len from f join it on it.oid = f.oid and it.pos between f.p and f.q group by f.oid"""


def q2_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same expression's full answer: every list between C0 and S0 or C0, with its support."""
    toi, cat, catalog = load(spark, sf_dir, "place17")
    return support.answer(scan(toi, cat, bind(Q2_TEXT, catalog)), toi)


def q_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supplier regions that occur in two itemsets in a row, by the value that the variable takes: (binding, oids)."""
    toi, cat, catalog = load(spark, sf_dir, "parts")
    return support.per_binding(bindings(toi, cat, bind("[region=@r].[region=@r]", catalog)))


def support_binding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Support of each binding of re4's variable: places of one tier are exchangeable."""
    toi, cat, catalog = load(spark, sf_dir, "place17")
    return support.per_binding(bindings(toi, cat, bind(EXPRESSIONS["re4"][1], catalog)))


def future_star(spark: SparkSession, sf_dir: str, extensions: bool = True) -> DataFrame:
    """Beyond the language: the second stop is a camp of a higher grade than the first."""
    toi, cat, _ = load(spark, sf_dir, "place17")
    k = prep.contiguous_lists(toi.join(cat.select("id", "grade"), "id"), 2, "grade").where("grade_list[1] > grade_list[0]")
    return support.answer(k.select("oid", "ids"), toi)


def future_span(spark: SparkSession, sf_dir: str, days: int = 5) -> DataFrame:
    """Beyond the language: re3 within a number of days."""
    toi, cat, catalog = load(spark, sf_dir, "place17")
    bound = bind(EXPRESSIONS["re3"][1], catalog)
    ids = support.per_pattern(scan(toi, cat, bound)).select("ids")
    k = prep.contiguous_lists(toi, 3, "ts").where(F.expr(f"timestampdiff(SECOND, ts_list[0], ts_list[2]) < {days * 86400}")).join(ids, "ids", "left_semi")
    return support.answer(k.select("oid", "ids"), toi)


def cost_klists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(k, bound, actual): the bound on k-lists over all objects and their number."""
    toi = tables.place17(spark, sf_dir)
    per = toi.groupBy("oid").agg(F.count("*").alias("n"))
    out = None
    for k in range(1, 6):
        b = per.agg(F.sum(F.greatest(F.col("n") - k + 1, F.lit(0))).alias("bound"))
        one = b.crossJoin(prep.contiguous_lists(toi, k).agg(F.count("*").alias("actual"))).select(F.lit(k).alias("k"), "bound", "actual")
        out = one if out is None else out.unionByName(one)
    return out


def cost_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(query, k, paths, states_bound, lists, comparisons): automaton paths of length k under WRT, the bound states^(k+1), the different lists of k items in a row, and the bound paths * lists on their comparisons."""
    rows, toi, lists = [], tables.place17(spark, sf_dir), None
    for k in range(1, 6):
        one = prep.contiguous_lists(toi, k).select("ids").distinct().agg(F.count("*").alias("lists")).select(F.lit(k).alias("k"), "lists")
        lists = one if lists is None else lists.unionByName(one)
    for key, (name, text, _) in EXPRESSIONS.items():
        auto = bind(text, load(spark, sf_dir, name)[2]).automaton if key.startswith("re") and "orders" not in key else None
        rows += [(key, k, auto.relax("wrt").paths(k), len(auto.states) ** (k + 1)) for k in range(1, 6)] if auto else []
    found = spark.createDataFrame(rows, "query string, k int, paths long, states_bound long").join(lists, "k")
    return found.select("query", "k", "paths", "states_bound", "lists", (F.col("paths") * F.col("lists")).alias("comparisons"))


def cost_selfjoin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(k, populated, square): re2 under legal-early, population against the square of the previous survivors, for every level up to the last, which is empty."""
    toi, cat, catalog = load(spark, sf_dir, "place17")
    r = miner.mine(toi, cat, bind(EXPRESSIONS["re2"][1], catalog), "legal_early")
    return spark.createDataFrame([(b[0], b[1], a[3] ** 2) for a, b in zip(r.levels, r.levels[1:])], "k int, populated long, square long")


def base_frequent(spark: SparkSession, sf_dir: str, percent: float, max_k: int | None, contiguous: bool) -> DataFrame:
    out = baselines.frequent_sequences(tables.place17(spark, sf_dir), percent, max_k, contiguous)
    return out.select(F.array_join("ids", ">").alias("pattern"), "oids")


def base_taxonomy(spark: SparkSession, sf_dir: str, pairs: bool) -> DataFrame:
    cat = tables.place17_categories(spark)
    closure = cat.select(F.col("id").alias("member"), F.explode(F.array("categoryName", "family")).alias("ancestor"))
    mine = baselines.frequent_taxonomy_pairs if pairs else baselines.frequent_taxonomy
    out = mine(tables.place17(spark, sf_dir).select("oid", "pos", "id"), closure, 90)
    return out.select(F.array_join("ids", ">").alias("pattern"), "oids")


def base_postfilter(spark: SparkSession, sf_dir: str) -> DataFrame:
    toi, cat, catalog = load(spark, sf_dir, "place17")
    out = baselines.post_filter(toi, cat, bind(EXPRESSIONS["re1"][1], catalog), 50, 2)
    return out.select(F.array_join("ids", ">").alias("pattern"), "oids")


IDS = "([id='C0']|[id='C1']).([id='V0']|[id='V1']|[id='C2'])"
IDS_PERCENT = 7
RELAXED_IDS = ("naive", "legal", "wrt", "valid")


def base_idregex(spark: SparkSession, sf_dir: str, relax: str) -> DataFrame:
    toi, cat, _ = load(spark, sf_dir, "place17")
    out, _ = baselines.id_regex_mine(toi, cat, IDS, IDS_PERCENT, relax)
    return out.select(F.array_join("ids", ">").alias("pattern"), "oids")


def base_idregex_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(relaxed, len, lists): the answer is the same for every relaxation, the lists kept on the way are not."""
    toi, cat, _ = load(spark, sf_dir, "place17")
    out = None
    for r in RELAXED_IDS:
        one = baselines.id_regex_mine(toi, cat, IDS, IDS_PERCENT, r)[1].groupBy(F.size("ids").alias("len")).agg(F.count("*").alias("lists")).select(F.lit(r).alias("relaxed"), "len", "lists")
        out = one if out is None else out.unionByName(one)
    return out


def base_enumerated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """q3 with its conditions spelt out as ids, at a support of one object."""
    toi, cat, catalog = load(spark, sf_dir, "place17")
    text = baselines.expand_to_ids(EXPRESSIONS["q3"][1], cat, catalog)
    return support.answer(scan(toi, cat, bind(text, Catalog(()))), toi)


def base_prefixspan(spark: SparkSession, sf_dir: str, max_k: int | None) -> DataFrame:
    return baselines.prefix_growth(tables.place17(spark, sf_dir), 99, max_k)


_N = "(select count(distinct oid) from it)"
_GAPPED = f"""{P17}, m as (select oid, id ids from it union all select a.oid, a.id || '>' || b.id from it a join it b on a.oid = b.oid and b.pos > a.pos)
select ids pattern, count(distinct oid)::bigint oids from m group by ids having count(distinct oid) * 100 >= 99 * {_N}"""
_PAIRS = f"{P17}, m as (select oid, id ids from it union all select a.oid, a.id || '>' || b.id from it a join it b on a.oid = b.oid and b.pos = a.pos + 1)"


def grown(items: str, reached: str, gapped: bool = False, base: str = P17) -> str:
    """Frequent sequences of any length: each level joins the level before, with the first end of a list in each object where gaps are allowed."""
    end, by = ("min(pos)", "group by oid, ids") if gapped else ("pos", "group by oid, ids, pos")
    keep = f"qualify count(distinct oid) over (partition by ids) * {reached}"
    return f"""{base}, u as ({items}), g as (select oid, {end} pos, id ids from u {by.replace('ids', 'id')} {keep.replace('ids', 'id')}
 union all select oid, {end} pos, ids from (select g.oid, b.pos, g.ids || '>' || b.id ids from g join u b on b.oid = g.oid and b.pos {'> g.pos' if gapped else '= g.pos + 1'}) {by} {keep})
select ids pattern, count(distinct oid)::bigint oids from g group by ids"""


def queries() -> dict:
    out = {key: partial(patterns, key=key) for key in EXPRESSIONS}
    out |= {"q2": q2, "q_region": q_region, "fig15_counts": partial(_fig15), "levels_re1": partial(levels, key="re1"), "levels_re2": partial(levels, key="re2"), "levels_re4_legal": partial(levels, key="re4", variant="legal_early")}
    out |= {f"sweep_{k}": partial(_sweep, key=k) for k in ("re1", "re2", "re3", "re4", "re5", "re6", "re7")}
    out |= {f"variant_{v}_{k}": partial(mined, key=k, variant=v) for v, k in STUDIED}
    out |= {"variant_shrunk_re4": partial(mined, key="re4", variant="wrt_early", shrink=True), "variant_part_pruned_re2": partial(mined, key="re2", variant="legal_extended", prune_parts=True)}
    out |= {f"variant_stopped_{k}": partial(mined, key=k, variant="wrt_early", percent=60, support_stop=True) for k in ("re3", "re4")}
    out |= {"q2_all": q2_all, "base_idregex_levels": base_idregex_levels, "study_pruning": study_pruning}
    out |= {f"engine_{e}": partial(patterns, key="re6", engine=e) for e in ("fixed", "fold", "frontier", "sql", "arrow")}
    out |= {
        "support_expression": _support_expression, "support_sequence": partial(patterns, key="re3", percent=40, scope="sequence"), "support_binding": support_binding,
        "support_approx": _support_approx, "support_sampled": _support_sampled, "support_taxonomy_pair": _taxonomy_pair,
        "future_star": future_star, "future_span": future_span, "cost_klists": cost_klists, "cost_paths": cost_paths, "cost_selfjoin": cost_selfjoin, "signature_classes": _classes,
        "base_frequent_contiguous_2": partial(base_frequent, percent=50, max_k=2, contiguous=True), "base_frequent_contiguous_all": partial(base_frequent, percent=50, max_k=None, contiguous=True),
        "base_frequent_gapped_2": partial(base_frequent, percent=99, max_k=2, contiguous=False), "base_frequent_gapped_all": partial(base_frequent, percent=99, max_k=None, contiguous=False),
        "base_frequent_taxonomy_pairs": partial(base_taxonomy, pairs=True), "base_frequent_taxonomy_all": partial(base_taxonomy, pairs=False), "base_postfilter": base_postfilter, "base_enumerated": base_enumerated,
        "base_prefixspan_2": partial(base_prefixspan, max_k=2), "base_prefixspan_all": partial(base_prefixspan, max_k=None),
    }
    return out | {f"base_idregex_{r}": partial(base_idregex, relax=r) for r in ("naive", "legal", "wrt", "valid")}


def _sweep(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    return sweep(spark, sf_dir, key)


def _fig15(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, sf_dir, "re1", "re2", "re3", "re4", "re5", "re6", "re7")


def _support_expression(spark: SparkSession, sf_dir: str) -> DataFrame:
    found, toi = matches(spark, sf_dir, "re4")
    return support.expression(found, toi).select("oids", "n", F.round(F.col("oids") / F.col("n"), 6).alias("share"))


def _support_approx(spark: SparkSession, sf_dir: str) -> DataFrame:
    found, toi = matches(spark, sf_dir, "re4")
    return support.approximate(found, toi)


def _support_sampled(spark: SparkSession, sf_dir: str) -> DataFrame:
    found, toi = matches(spark, sf_dir, "re4")
    return support.expression(support.sampled(found, 50), support.sampled(toi, 50))


def _taxonomy_pair(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Support of the pattern (an item of venue V0, then any item of family attraction): sets of items and ancestors subsume it."""
    toi, cat, _ = load(spark, sf_dir, "place17")
    own = toi.join(cat, "id").select("oid", "pos", "id", F.array("id", "categoryName", "family").alias("up"))
    pattern = F.array(F.array(F.lit("V0")), F.array(F.lit("attraction")))
    hits = prep.contiguous_lists(own, 2, "up").where(support.subsumes(F.col("up_list"), pattern)).select("oid", "ids")
    return support.expression(hits, toi)


def _classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts that an expression on two parts of a brand, the second one promoted, can't tell apart: (ids, n)."""
    from stopseq.plans.compile import signature_classes

    _, cat, catalog = load(spark, sf_dir, "parts")
    return signature_classes(cat, bind("[brand=@x].[brand=@x & type='PROMO']", catalog)).select(F.array_join("ids", ",").alias("ids"), F.size("ids").alias("n"))


def oracle_sql() -> dict[str, str]:
    out = {k: answer_sql(sql) for k, (_, _, sql) in EXPRESSIONS.items()}
    out |= {f"sweep_{k}": sweep_sql(k) for k in ("re1", "re2", "re3", "re4", "re5", "re6", "re7")}
    out["fig15_counts"] = " union all ".join(f"select * from ({sweep_sql(k)})" for k in ("re1", "re2", "re3", "re4", "re5", "re6", "re7"))
    out |= {f"variant_{v}_{k}": out[k] for v, k in STUDIED} | {"variant_shrunk_re4": out["re4"], "variant_part_pruned_re2": out["re2"]}
    out |= {f"variant_stopped_{k}": f"{out[k]} having (select count(distinct oid) from m) * 100 >= 60 * {_N}" for k in ("re3", "re4")}
    out |= {f"engine_{e}": out["re6"] for e in ("fixed", "fold", "frontier", "sql", "arrow")}
    re3, re4 = EXPRESSIONS["re3"][2], EXPRESSIONS["re4"][2]
    out |= {
        "q2": Q2, "q_region": f"{PRT} select a.region as binding, count(distinct a.oid)::bigint oids from it a join it b on a.oid = b.oid and b.pos = a.pos + 1 and a.region = b.region group by a.region",
        "support_expression": f"{re4} select count(distinct oid)::bigint oids, {_N}::bigint n, round(count(distinct oid) / {_N}, 6) share from m",
        "support_sequence": f"{re3} select ids pattern, n::int len, count(distinct oid)::bigint oids from m group by ids, n having count(distinct oid) * 100 >= 40 * {_N}",
        "support_binding": f"{re4} select tier as binding, count(distinct oid)::bigint oids from m join cat on cat.id = split_part(ids, '>', 1) group by tier",
        "support_taxonomy_pair": fixed(2, "a.id = 'V0' and b.family = 'attraction'") + f" select count(distinct oid)::bigint oids, {_N}::bigint n from m",
        "future_star": answer_sql(fixed(2, "b.grade > a.grade")), "future_span": answer_sql(fixed(3, f"{SAME.format('c')} and {MIDDLE} and date_diff('second', a.ts, c.ts) < 432000")),
        "cost_klists": f"{P17}, p as (select oid, count(*) c from it group by oid) select k::int k, sum(greatest(c - k + 1, 0))::bigint bound, sum(greatest(c - k + 1, 0))::bigint actual from p, range(1, 6) r(k) group by k",
        "signature_classes": "select string_agg(p_partkey::varchar, ',' order by p_partkey::varchar) ids, count(*)::int n from part group by p_brand, p_type = 'PROMO'",
        "base_frequent_contiguous_2": f"{_PAIRS} select ids pattern, count(distinct oid)::bigint oids from m group by ids having count(distinct oid) * 2 >= {_N}",
        "base_frequent_gapped_2": _GAPPED, "base_prefixspan_2": _GAPPED,
        "base_frequent_contiguous_all": grown("select oid, pos, id from it", f"2 >= {_N}"),
        **dict.fromkeys(("base_frequent_gapped_all", "base_prefixspan_all"), grown("select oid, pos, id from it", f"100 >= 99 * {_N}", gapped=True)),
        "base_frequent_taxonomy_all": grown("select oid, pos, unnest([id, categoryName, family]) id from it", f"100 >= 90 * {_N}"),
        "base_frequent_taxonomy_pairs": f"""{P17}, u as (select oid, pos, unnest([id, categoryName, family]) id from it), m as (select a.oid, a.id || '>' || b.id ids from u a join u b on a.oid = b.oid and b.pos = a.pos + 1)
select ids pattern, count(distinct oid)::bigint oids from m group by ids having count(distinct oid) * 100 >= 90 * {_N}""",
        "base_postfilter": f"{EXPRESSIONS['re1'][2]} select ids pattern, count(distinct oid)::bigint oids from m group by ids having count(distinct oid) * 2 >= {_N}",
        "base_enumerated": out["q3"],
    }
    first, second = "('C0', 'C1')", "('V0', 'V1', 'C2')"
    ids = fixed(2, f"a.id in {first} and b.id in {second}")
    often = f"count(distinct oid) * 100 >= {IDS_PERCENT} * {_N}"
    kept = lambda cond: f"select count(*) from (select id from it where {cond} group by id having {often})"
    words = f"select count(*) from (select ids from m group by ids having {often})"
    one = {"naive": kept(f"id in {first} or id in {second}"), "legal": kept(f"id in {first} or id in {second}"), "wrt": kept(f"id in {second}"), "valid": "0"}
    pairs = f"select count(*) from (select a.id x, b.id y, count(distinct a.oid) n from it a join it b on a.oid = b.oid and b.pos = a.pos + 1 where (a.id in {first} or a.id in {second}) and (b.id in {first} or b.id in {second}) group by 1, 2) where n * 100 >= {IDS_PERCENT} * {_N}"
    rows = " union all ".join(f"select '{r}' relaxed, {k}::int len, ({sql})::bigint lists" for r in RELAXED_IDS for k, sql in ((1, one[r]), (2, pairs if r == "naive" else words)))
    out["base_idregex_levels"] = f"{ids} select * from ({rows}) where lists > 0"
    out["q2_all"] = f"""{P17}, m as (select a.oid, string_agg(c.id, '>' order by c.pos) ids, count(*) n from it a join it b on a.oid = b.oid and b.pos > a.pos join it c on c.oid = a.oid and c.pos between a.pos and b.pos
 where a.id = 'C0' and b.id in ('S0', 'C0') group by a.oid, a.pos, b.pos) select ids pattern, n::int len, count(distinct oid)::bigint oids from m group by ids, n"""
    out |= {"levels_re1": LEVELS_RE1, "levels_re2": LEVELS_RE2, "levels_re4_legal": LEVELS_RE4, "cost_selfjoin": SELFJOIN}
    return out | {f"base_idregex_{r}": f"{ids} select ids pattern, count(distinct oid)::bigint oids from m group by ids having {often}" for r in RELAXED_IDS}


# Sizes per level by other means than the miner's: lists that objects have, and the conditions of each expression written out.
_MID = "('P0', 'S0')"
LEVELS_RE1 = f"""{P17}, t1 as (select distinct it.id, it.tier from it where tier is not null), t2 as (select distinct a.id x, b.id y from it a join it b on a.oid = b.oid and b.pos = a.pos + 1 and a.tier = b.tier)
select 1::int k, (select count(*) from cat)::bigint populated, (select count(*) from cat where tier is not null)::bigint after_automaton, (select count(*) from t1)::bigint after_toi
union all select 2, (select count(*) from t1) * (select count(*) from cat), (select count(*) from cat c join t1 on c.tier = t1.tier), (select count(*) from t2)
union all select 3, (select count(*) from t2) * (select count(*) from cat), 0, 0"""
LEVELS_RE2 = f"""{P17}, g as (select oid, pos, id ids, id f, tier v, 1 n from it where tier is not null
 union all select g.oid, b.pos, b.id || '>' || g.ids, b.id, g.v, g.n + 1 from g join it b on b.oid = g.oid and b.pos = g.pos - 1 where (g.n = 1 or g.f in {_MID}) and (b.id in {_MID} or b.tier = g.v)),
t as (select distinct n, ids, f, v from g), l as (select n k, count(*) c from t group by n), a as (select t.n + 1 k, count(*) c from t join cat on (t.n = 1 or t.f in {_MID}) and (cat.id in {_MID} or cat.tier = t.v) group by t.n)
select k::int k, case when k = 1 then (select count(*) from cat) else (select c from l where l.k = r.k - 1) * (select count(*) from cat) end::bigint populated,
 case when k = 1 then (select count(*) from cat where tier is not null) else coalesce((select c from a where a.k = r.k), 0) end::bigint after_automaton, coalesce((select c from l where l.k = r.k), 0)::bigint after_toi
from (select unnest(range(1, (select max(k) from l) + 2)) k) r"""
LEVELS_RE4 = f"""{P17}, c1 as (select id, tier, topic from cat where tier is not null or id in {_MID}), t1 as (select * from c1 where id in (select id from it)),
p2 as (select x.id a, y.id b, x.tier ta, y.tier tb, y.topic pb from t1 x, t1 y), c2 as (select * from p2 where ta is not null and b in {_MID} or a in {_MID} and pb = 'north' and tb is not null),
t2 as (select * from c2 where (a, b) in (select (x.id, y.id) from it x join it y on x.oid = y.oid and y.pos = x.pos + 1)),
p3 as (select x.a, x.b, y.b c, x.ta, y.tb tc, y.pb pc from t2 x join t2 y on x.b = y.a), c3 as (select * from p3 where b in {_MID} and ta = tc and pc = 'north'),
t3 as (select * from c3 where (a, b, c) in (select (x.id, y.id, z.id) from it x join it y on x.oid = y.oid and y.pos = x.pos + 1 join it z on z.oid = y.oid and z.pos = y.pos + 1))
select 1::int k, (select count(*) from cat)::bigint populated, (select count(*) from c1)::bigint after_automaton, (select count(*) from t1)::bigint after_toi
union all select 2, (select count(*) from p2), (select count(*) from c2), (select count(*) from t2) union all select 3, (select count(*) from p3), (select count(*) from c3), (select count(*) from t3)
union all select 4, (select count(*) from t3 x join t3 y on x.b = y.a and x.c = y.b), 0, 0 where (select count(*) from t3) > 0"""
SELFJOIN = f"""{P17}, g as (select oid, pos, [id] ids, id f, tier ft, id l, tier lt, 1 n from it where tier is not null or id in {_MID}
 union all select g.oid, b.pos, list_append(g.ids, b.id), g.f, g.ft, b.id, b.tier, g.n + 1 from g join it b on b.oid = g.oid and b.pos = g.pos + 1
 where (g.n = 1 or g.l in {_MID}) and (b.id in {_MID} or b.tier is not null and (g.f in {_MID} or g.ft = b.tier))),
t as (select distinct n, ids from g), l as (select n k, count(*) c from t group by n)
select l.k::int + 1 k, (select count(*) from t x join t y on x.n = y.n and x.ids[2:] = y.ids[:-2] where x.n = l.k)::bigint populated, (c * c)::bigint square from l"""
