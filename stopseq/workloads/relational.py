"""Preparation methods and the relational operators around the miner, each with DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stopseq.functions.dims import part_of_day, rollup_closure
from stopseq.operators import prep
from stopseq.sources import io, tables
from stopseq.sources.tables import place17, place17_categories, table

from .mining import P17

_T = F.date_format
_TS = "yyyy-MM-dd HH:mm:ss"
_EV = "(select user_id oid, ts t, value x, json_extract(props, '$.k')::int y from events)"
_PLACED = f"(select oid, t, case when x < 30 and y < 25 then 'A' when x < 60 and y >= 25 and y < 60 then 'B' when x < 45 and y >= 60 then 'C' when x >= 90 then 'D' end place from {_EV})"
_RUNS = f"""with s as (select *, case when place is not distinct from lag(place) over w and row_number() over w > 1 then 0 else 1 end c from {_PLACED} window w as (partition by oid order by t)),
r as (select *, sum(c) over (partition by oid order by t) run from s), q as (select oid, place, min(t) ts, max(t) tf, count(*) n from r where place is not null group by oid, run, place)"""

REGISTRY: dict[str, tuple] = {}


def query(sql: str | None = None):
    def add(f):
        REGISTRY[f.__name__] = (f, sql)
        return f
    return add


def _toi(s, d):
    return place17(s, d)


def _items(s, d):
    return place17(s, d).join(F.broadcast(place17_categories(s)), "id")


@query(f"select place, count(*)::bigint n from {_PLACED} group by place")
def prep_assign_places(s, d):
    return prep.assign_places(tables.samples(s, d), tables.rectangles(s)).groupBy("place").agg(F.count("*").alias("n"))


@query("select user_id oid, count(*)::bigint n from events where value >= 0 and value < 30 and json_extract(props, '$.k')::int < 25 group by user_id")
def fn_contains_polygon(s, d):
    poly = F.array(*(F.struct(F.lit(a).alias("x"), F.lit(b).alias("y")) for a, b in ((-1.0, -1.0), (30.0, -1.0), (30.0, 25.0), (-1.0, 25.0))))
    return tables.samples(s, d).where(prep.contains(poly, F.col("x"), F.col("y"))).groupBy("oid").agg(F.count("*").alias("n"))


@query(_RUNS + " select oid, place id, strftime(ts, '%Y-%m-%d %H:%M:%S') ts, strftime(tf, '%Y-%m-%d %H:%M:%S') tf, row_number() over (partition by oid order by ts)::int pos from q where date_diff('second', ts, tf) >= 7200")
def prep_extract_stops(s, d):
    stops = prep.extract_stops(prep.assign_places(tables.samples(s, d), tables.rectangles(s)), 7200)
    return stops.select("oid", "id", _T("ts", _TS).alias("ts"), _T("tf", _TS).alias("tf"), "pos")


@query(f"""with s as (select *, case when t < lag(t) over w + interval 12 hour then 0 else 1 end c from {_PLACED} where place is not null window w as (partition by oid, place order by t)),
r as (select *, sum(c) over (partition by oid, place order by t) run from s), q as (select oid, place, min(t) ts, max(t) tf, count(*) n from r group by oid, place, run)
select oid, place id, strftime(ts, '%Y-%m-%d %H:%M:%S') ts, n::bigint n from q where date_diff('second', ts, tf) >= 3600""")
def prep_stops_session(s, d):
    out = prep.extract_stops_session(prep.assign_places(tables.samples(s, d), tables.rectangles(s)), "12 hours", 3600)
    return out.select("oid", "id", _T("ts", _TS).alias("ts"), "n")


@query("select id, count(*)::bigint n from (select p_partkey::varchar id from part union all select s_suppkey::varchar from supplier) group by id having count(*) > 1")
def check_category_ids(s, d):
    ids = table(s, d, "part").select(F.col("p_partkey").cast("string").alias("id")).unionByName(table(s, d, "supplier").select(F.col("s_suppkey").cast("string").alias("id")))
    return prep.validate_categories(ids)


@query("""with x as (select distinct o_custkey oid, o_orderdate ts, o_orderdate + interval 30 day tf from orders), y as (select *, max(tf) over (partition by oid order by ts, tf rows between unbounded preceding and 1 preceding) reach from x)
select oid, strftime(ts, '%Y-%m-%d') ts from y where reach >= ts""")
def check_toi_overlap(s, d):
    toi = table(s, d, "orders").select(F.col("o_custkey").alias("oid"), F.col("o_orderdate").alias("ts"), F.expr("o_orderdate + interval 30 days").alias("tf"))
    return prep.validate_toi(toi).select("oid", _T("ts", "yyyy-MM-dd").alias("ts"))


@query(f"{P17} select oid, pos, id, tier, topic from it")
def toi_denormalize(s, d):
    toi, cat = prep.normalize(_items(s, d), ["categoryName", "family", "tier", "topic", "grade"])
    return prep.denormalize(toi, cat).select("oid", "pos", "id", "tier", "topic")


@query("select o_custkey oid, dense_rank() over (partition by o_custkey order by o_orderdate)::int pos, string_agg(distinct o_orderstatus || left(o_orderpriority, 1), ',' order by o_orderstatus || left(o_orderpriority, 1)) ids from orders group by o_custkey, o_orderdate")
def toi_itemsets(s, d):
    return prep.itemsets(tables.orders(s, d)[0].drop("pos")).select("oid", "pos", F.array_join("ids", ",").alias("ids"))


@query(f"{P17} select oid, string_agg(id, '>' order by pos) ids from it group by oid")
def toi_sequences(s, d):
    return prep.sequences(_toi(s, d)).select("oid", F.array_join("ids", ">").alias("ids"))


@query(f"{P17}, p as (select oid, count(*) n from it group by oid) select count(*)::bigint oids, sum(n)::bigint as items, min(n)::bigint least, round(avg(n), 6) mean, max(n)::bigint most from p")
def toi_profile(s, d):
    return prep.profile(_toi(s, d))


@query(f"{P17} select oid, pos as start, id || '>' || lead(id) over w ids from it window w as (partition by oid order by pos) qualify lead(id) over w is not null")
def toi_klists_2(s, d):
    return prep.contiguous_lists(_toi(s, d), 2).select("oid", "start", F.array_join("ids", ">").alias("ids"))


@query(f"{P17} select oid, pos as start, id || '>' || lead(id) over w || '>' || lead(id, 2) over w ids from it window w as (partition by oid order by pos) qualify lead(id, 2) over w is not null")
def toi_klists_3(s, d):
    return prep.contiguous_lists(_toi(s, d), 3).select("oid", "start", F.array_join("ids", ">").alias("ids"))


@query("select distinct p_partkey::varchar member, 'brand' as level, p_brand ancestor from part union all select distinct p_partkey::varchar, 'type', p_type from part")
def dim_closure(s, d):
    return rollup_closure(table(s, d, "part").select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("brand"), F.col("p_type").alias("type")), ["id", "brand", "type"])


@query(f"{P17} select oid, pos, 'Q' || quarter(ts) as quarter, ['night', 'morning', 'afternoon', 'evening'][part + 1] as part, monthname(ts) as month, year(ts)::varchar as year from it")
def valuate_rollup(s, d):
    from stopseq.functions.dims import TIME

    return _toi(s, d).select("oid", "pos", TIME["quarter"](F.col("ts")).alias("quarter"), part_of_day(F.col("ts")).alias("part"), TIME["month"](F.col("ts")).alias("month"), TIME["year"](F.col("ts")).alias("year"))


@query(f"{P17} select oid, pos, 'tier=' || tier || coalesce(',topic=' || topic, '') sub from it where tier is not null")
def transformed_subitem(s, d):
    return _items(s, d).where("tier is not null").select("oid", "pos", F.expr("concat('tier=', tier, coalesce(concat(',topic=', topic), ''))").alias("sub"))


@query(f"{P17} select a.oid, a.pos as start from it a join it b on a.oid = b.oid and b.pos = a.pos + 1 where a.tier = 'cheap' and b.tier = 'cheap' and b.topic = 'north'")
def subsumes_pair(s, d):
    from stopseq.plans.support import subsumes

    own = _items(s, d).select("oid", "pos", "id", F.array_compact(F.array("tier", "topic")).alias("sub"))
    pattern = F.array(F.array(F.lit("cheap")), F.array(F.lit("cheap"), F.lit("north")))
    return prep.contiguous_lists(own, 2, "sub").where(subsumes(F.col("sub_list"), pattern)).select("oid", "start")


@query("select event_type, count(*)::bigint n from events where value > 50 group by event_type")
def scan_events(s, d):
    return table(s, d, "events", "event_type", "value").where("value > 50").groupBy("event_type").agg(F.count("*").alias("n"))


@query("select json_extract(props, '$.k')::int k, count(*)::bigint n from events group by 1")
def scan_props_json(s, d):
    return table(s, d, "events", "props").select(F.from_json("props", "k int")["k"].alias("k")).groupBy("k").agg(F.count("*").alias("n"))


@query("select json_extract(props, '$.k')::int k, count(*)::bigint n from events group by 1")
def scan_props_variant(s, d):
    return table(s, d, "events", "props").select(F.expr("try_variant_get(try_parse_json(props), '$.k', 'int')").alias("k")).groupBy("k").agg(F.count("*").alias("n"))


@query("select p_brand brand, count(*)::bigint n from part group by p_brand")
def scan_category_table(s, d):
    return tables.parts(s, d)[1].groupBy("brand").agg(F.count("*").alias("n"))


@query("select p_partkey::varchar id, p_brand brand, p_type as type, case when p_size <= 10 then 'S' when p_size <= 30 then 'M' else 'L' end band from part")
def scan_category_xml(s, d):
    cat = tables.parts(s, d)[1]
    return io.category_from_xml(s, io.category_to_xml(cat), cat.schema)


def _roundtrip(fmt):
    def f(s, d):
        return io.roundtrip(_toi(s, d).select("oid", "pos", "id"), fmt).groupBy("id").agg(F.count("*").alias("n"), F.max("pos").alias("most"))
    f.__name__ = f"io_roundtrip_{fmt}"
    return query(f"{P17} select id, count(*)::bigint n, max(pos) most from it group by id")(f)


for _fmt in ("csv", "json", "orc", "parquet"):
    _roundtrip(_fmt)


@query(f"{P17} select id, count(*)::bigint n from it where d = '2024-01-10' group by id")
def scan_partition_pruned(s, d):
    return io.partitioned_by_date(_toi(s, d)).where("ts_date = date'2024-01-10'").groupBy("id").agg(F.count("*").alias("n"))


@query(f"{P17} select oid, pos, coalesce(tier, '-') tier, upper(id) id from it")
def op_project(s, d):
    return _items(s, d).select("oid", "pos", F.coalesce("tier", F.lit("-")).alias("tier"), F.upper("id").alias("id"))


@query(f"{P17} select count(*)::bigint n from it where (tier = 'cheap' or topic is not distinct from null) and id in ('V0', 'P0', 'S0') and id like '%0' and pos between 2 and 50")
def op_filter_atoms(s, d):
    return _items(s, d).where(((F.col("tier") == "cheap") | F.col("topic").eqNullSafe(None)) & F.col("id").isin("V0", "P0", "S0") & F.col("id").like("%0") & F.col("pos").between(2, 50)).agg(F.count("*").alias("n"))


@query(f"{P17} select string_agg(id, '' order by pos) ids, oid from it group by oid")
def op_posexplode(s, d):
    flat = prep.sequences(_toi(s, d)).select("oid", F.posexplode("ids").alias("p", "id"))
    return flat.groupBy("oid").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("p", "id"))), lambda x: x["id"]), "").alias("ids"))


@query(f"{P17} select oid, pos, attr, val from (select oid, pos, unnest(['tier', 'topic']) attr, unnest([tier, topic]) val from it) where val is not null")
def op_unpivot(s, d):
    return _items(s, d).unpivot(["oid", "pos"], ["tier", "topic"], "attr", "val").where("val is not null")


_BYCAT = f"{P17} select categoryName, count(*)::bigint n from it group by categoryName"


@query(_BYCAT)
def join_broadcast(s, d):
    return _items(s, d).groupBy("categoryName").agg(F.count("*").alias("n"))


@query(_BYCAT)
def join_sortmerge(s, d):
    return _toi(s, d).join(place17_categories(s).hint("merge"), "id").groupBy("categoryName").agg(F.count("*").alias("n"))


@query(_BYCAT)
def join_shufflehash(s, d):
    return _toi(s, d).join(place17_categories(s).hint("shuffle_hash"), "id").groupBy("categoryName").agg(F.count("*").alias("n"))


@query(f"select place, count(*)::bigint n from {_PLACED} where place is not null group by place")
def join_range_places(s, d):
    return prep.assign_places(tables.samples(s, d), tables.rectangles(s)).where("place is not null").groupBy("place").agg(F.count("*").alias("n"))


@query(f"{P17} select a.id, count(*)::bigint n from it a join it b on a.id = b.id and a.oid < b.oid and a.ts < b.ts + interval 1 hour and b.ts < a.ts + interval 1 hour group by a.id")
def join_interval_overlap(s, d):
    """Two objects in one place within an hour, met in hour bins: a stay spans two bins, pairs count in the first they share."""
    # In microseconds: a stay that begins within the first second of an hour also reaches into the next one.
    a = _toi(s, d).select("oid", "id", "ts", F.expr("unix_micros(cast(ts as timestamp))").alias("u")).withColumn("first", F.expr("(u - pmod(u, 3600000000)) div 3600000000"))
    a = a.withColumn("bin", F.explode(F.expr("sequence(first, first + if(pmod(u, 3600000000) = 0, 0, 1))")))
    b = a.select(*(F.col(c).alias(f"b_{c}") for c in a.columns))
    both = a.join(b, (F.col("id") == F.col("b_id")) & (F.col("bin") == F.col("b_bin")) & (F.col("oid") < F.col("b_oid")))
    first = F.col("bin") == F.greatest("first", "b_first")
    return both.where(first & F.expr("ts < b_ts + interval 1 hour and b_ts < ts + interval 1 hour")).groupBy("id").agg(F.count("*").alias("n"))


@query("select e.event_id, o.o_totalprice price from (select *, ts - interval 8 year t from events) e asof join (select o_custkey, o_orderdate, max(o_totalprice) o_totalprice from orders group by 1, 2) o on e.user_id = o.o_custkey and e.t >= o.o_orderdate")
def join_asof(s, d):
    """The customer's last order eight years before each event, by one sort of both."""
    e = table(s, d, "events", "event_id", "user_id", "ts").select("event_id", F.col("user_id").alias("k"), F.expr("ts - interval 8 years").alias("t"), F.lit(None).cast("double").alias("price"), F.lit(1).alias("side"))
    o = table(s, d, "orders", "o_custkey", "o_orderdate", "o_totalprice").groupBy("o_custkey", "o_orderdate").agg(F.max("o_totalprice").alias("price"))
    o = o.select(F.lit(None).cast("long").alias("event_id"), F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), "price", F.lit(0).alias("side"))
    w = Window.partitionBy("k").orderBy("t", "side").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("price", F.last("price", ignorenulls=True).over(w)).where("side = 1 and price is not null").select("event_id", "price")


@query(f"{P17} select distinct oid from it where oid in (select oid from it where id = 'S0')")
def join_semi(s, d):
    t = _toi(s, d)
    return t.join(t.where("id = 'S0'").select("oid"), "oid", "left_semi").select("oid").distinct()


@query("select p_partkey from part where p_partkey not in (select l_partkey from lineitem where l_quantity > 45)")
def join_anti(s, d):
    return table(s, d, "part", "p_partkey").join(table(s, d, "lineitem", "l_partkey", "l_quantity").where("l_quantity > 45"), F.expr("p_partkey = l_partkey"), "left_anti")


@query(f"{P17} select c.id, count(t.oid)::bigint n from cat c left join (select * from toi where pos = 1) t on c.id = t.id group by c.id")
def join_left_zero(s, d):
    return place17_categories(s).join(_toi(s, d).where("pos = 1"), "id", "left").groupBy("id").agg(F.count("oid").alias("n"))


@query(f"{P17}, c as (select distinct id from it) select count(*)::bigint n from c a, c b")
def cand_cross(s, d):
    """Pairs of the ids that objects have."""
    c = _toi(s, d).select("id").distinct()
    return c.crossJoin(c.withColumnRenamed("id", "id2")).agg(F.count("*").alias("n"))


@query(f"{P17} select a.oid, count(*)::bigint n from it a join it b on a.oid = b.oid and a.pos < b.pos where a.id = 'P0' and b.id = 'S0' group by a.oid")
def join_theta_gapped(s, d):
    t = _toi(s, d)
    a, b = t.where("id = 'P0'").select("oid", "pos"), t.where("id = 'S0'").select("oid", F.col("pos").alias("p2"))
    return a.join(b, "oid").where("pos < p2").groupBy("oid").agg(F.count("*").alias("n"))


@query(f"{P17} select c.id, x.oid from cat c, lateral (select oid from toi t where t.id = c.id order by oid, pos limit 1) x")
def join_lateral(s, d):
    return place17_categories(s).select("id").alias("c").lateralJoin(_toi(s, d).select("oid", "pos", F.col("id").alias("tid")).where(F.col("tid") == F.col("c.id").outer()).orderBy("oid", "pos").limit(1).select("oid"))


@query(f"{P17} select id, count(*)::bigint n, count(distinct oid)::bigint oids from it group by id")
def agg_distinct(s, d):
    return _toi(s, d).groupBy("id").agg(F.count("*").alias("n"), F.count_distinct("oid").alias("oids"))


@query(f"{P17} select id || '>' || nxt as pattern, count(*)::bigint n from (select id, lead(id) over (partition by oid order by pos) nxt from it) where nxt is not null group by 1")
def agg_patterns(s, d):
    return prep.contiguous_lists(_toi(s, d), 2).groupBy(F.array_join("ids", ">").alias("pattern")).agg(F.count("*").alias("n"))


@query()
def agg_approx(s, d):
    return _toi(s, d).groupBy("id").agg(F.approx_count_distinct("oid").alias("oids"), F.percentile_approx("pos", 0.5).alias("middle"))


@query(f"{P17} select categoryName, 'Q' || quarter(ts) as quarter, year(ts)::int as year, count(*)::bigint n from it group by cube(categoryName, 'Q' || quarter(ts), year(ts))")
def agg_cube_visits(s, d):
    return _items(s, d).select("categoryName", F.concat(F.lit("Q"), F.quarter("ts")).alias("quarter"), F.year("ts").alias("year")).cube("categoryName", "quarter", "year").agg(F.count("*").alias("n"))


@query("select year(o_orderdate)::int as year, quarter(o_orderdate)::int as quarter, month(o_orderdate)::int as month, count(*)::bigint n from orders group by rollup(year(o_orderdate), quarter(o_orderdate), month(o_orderdate))")
def agg_rollup_time(s, d):
    return table(s, d, "orders", "o_orderdate").select(F.year("o_orderdate").alias("year"), F.quarter("o_orderdate").alias("quarter"), F.month("o_orderdate").alias("month")).rollup("year", "quarter", "month").agg(F.count("*").alias("n"))


@query(f"{P17} select categoryName, tier, count(*)::bigint n from it group by grouping sets ((categoryName), (tier), ())")
def agg_grouping_sets(s, d):
    return s.sql("select categoryName, tier, count(*) n from {visits} group by grouping sets ((categoryName), (tier), ())", visits=_items(s, d))


@query(f"{P17} select id, count(*) filter (where part = 0)::bigint night, count(*) filter (where part = 1)::bigint morning, count(*) filter (where part = 2)::bigint afternoon, count(*) filter (where part = 3)::bigint evening from it group by id")
def agg_pivot(s, d):
    p = _toi(s, d).withColumn("part", part_of_day(F.col("ts"))).groupBy("id").pivot("part", ["night", "morning", "afternoon", "evening"]).count()
    return p.na.fill(0)


@query(f"{P17} select oid, arg_min(id, pos) first_id, arg_max(id, pos) last_id, count(*) filter (where tier = 'cheap')::bigint cheap, bool_or(id = 'S0') any_spire from it group by oid")
def agg_first_last(s, d):
    return _items(s, d).groupBy("oid").agg(F.min_by("id", "pos").alias("first_id"), F.max_by("id", "pos").alias("last_id"), F.count_if(F.col("tier") == "cheap").alias("cheap"), F.bool_or(F.col("id") == "S0").alias("any_spire"))


_VISITS = f"{P17}, v as (select oid, id, count(*) n from it group by oid, id)"


@query(_VISITS + " select oid, id, n::bigint n, row_number() over w::int rn, rank() over (partition by oid order by n desc)::int rk, dense_rank() over (partition by oid order by n desc)::int dr, ntile(4) over w::int nt, round(percent_rank() over (partition by oid order by n desc), 6) pr, round(cume_dist() over (partition by oid order by n desc), 6) cd from v window w as (partition by oid order by n desc, id)")
def win_rank(s, d):
    v = _toi(s, d).groupBy("oid", "id").agg(F.count("*").alias("n"))
    w, t = Window.partitionBy("oid").orderBy(F.desc("n"), "id"), Window.partitionBy("oid").orderBy(F.desc("n"))
    return v.select("oid", "id", "n", F.row_number().over(w).alias("rn"), F.rank().over(t).alias("rk"), F.dense_rank().over(t).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(t), 6).alias("pr"), F.round(F.cume_dist().over(t), 6).alias("cd"))


@query(f"{P17} select oid, pos, lag(id) over w before, lead(id, 2) over w after2, first_value(id) over w head, nth_value(id, 2) over w nd from it window w as (partition by oid order by pos)")
def win_lead_lag(s, d):
    w = Window.partitionBy("oid").orderBy("pos")
    return _toi(s, d).select("oid", "pos", F.lag("id").over(w).alias("before"), F.lead("id", 2).over(w).alias("after2"), F.first("id").over(w).alias("head"), F.nth_value("id", 2).over(w).alias("nd"))


@query(f"{P17} select oid, pos, string_agg(id, '>') over (partition by oid order by pos rows between current row and 2 following) ids from it")
def win_rows_frame(s, d):
    w = Window.partitionBy("oid").orderBy("pos").rowsBetween(0, 2)
    return _toi(s, d).select("oid", "pos", F.array_join(F.collect_list("id").over(w), ">").alias("ids"))


@query(f"{P17} select oid, pos, count(*) over (partition by oid order by ts range between interval 7 day preceding and current row)::bigint n from it")
def win_range_frame(s, d):
    u = F.expr("unix_micros(cast(ts as timestamp))")
    w = Window.partitionBy("oid").orderBy("u").rangeBetween(-7 * 86_400_000_000, 0)
    return _toi(s, d).withColumn("u", u).select("oid", "pos", F.count("*").over(w).alias("n"))


@query(f"{P17}, x as (select *, sum(case when tier is null then 1 else 0 end) over (partition by oid order by pos) island from it) select oid, count(*)::bigint runs, max(n)::bigint longest from (select oid, island, count(*) n from x where tier is not null group by oid, island) group by oid")
def win_islands(s, d):
    x = _items(s, d).withColumn("island", F.sum(F.when(F.col("tier").isNull(), 1).otherwise(0)).over(Window.partitionBy("oid").orderBy("pos"))).where("tier is not null")
    return x.groupBy("oid", "island").agg(F.count("*").alias("n")).groupBy("oid").agg(F.count("*").alias("runs"), F.max("n").alias("longest"))


@query(f"{P17}, m as (select oid, id || '>' || lead(id) over (partition by oid order by pos) ids from it) select ids pattern, count(distinct oid)::bigint oids from m where ids is not null group by ids order by oids desc, ids limit 20")
def topk_patterns(s, d):
    from stopseq.plans.support import per_pattern

    p = per_pattern(prep.contiguous_lists(_toi(s, d), 2)).select(F.array_join("ids", ">").alias("pattern"), "oids")
    return p.orderBy(F.desc("oids"), "pattern").limit(20)


_K2 = f"{P17}, a as (select distinct id || '>' || nxt ids from (select id, tier, lead(id) over w nxt, lead(tier) over w t2 from it window w as (partition by oid order by pos)) where tier = t2), b as (select distinct id || '>' || nxt ids from (select id, lead(id) over (partition by oid order by pos) nxt, topic from it) where nxt is not null and topic = 'north')"


def _two(s, d):
    k = prep.contiguous_lists(_items(s, d), 2, "tier", "topic")
    ids = F.array_join("ids", ">").alias("ids")
    return k.where("tier_list[0] = tier_list[1]").select(ids).distinct(), k.where("topic_list[0] = 'north'").select(ids).distinct()


@query(_K2 + " select * from a union all select * from b")
def set_union_f(s, d):
    a, b = _two(s, d)
    return a.unionByName(b)


@query(_K2 + " select * from a intersect select * from b")
def set_intersect_variants(s, d):
    a, b = _two(s, d)
    return a.intersect(b)


@query(_K2 + " select * from a except all select * from b")
def set_except_variants(s, d):
    a, b = _two(s, d)
    return a.exceptAll(b)


@query(f"{P17} select distinct oid from it a where exists (select 1 from it b where b.oid = a.oid and b.id = 'S0') and exists (select 1 from it b where b.oid = a.oid and b.id = 'C0')")
def sub_exists(s, d):
    return s.sql("select distinct oid from {toi} a where exists (select 1 from {toi} b where b.oid = a.oid and b.id = 'S0') and exists (select 1 from {toi} b where b.oid = a.oid and b.id = 'C0')", toi=_toi(s, d))


@query(f"{P17}, p as (select oid, count(*) n from it group by oid) select oid, n::bigint n from p where n > (select avg(n) from p)")
def sub_scalar(s, d):
    return s.sql("select oid, n from {per} where n > (select avg(n) from {per})", per=_toi(s, d).groupBy("oid").agg(F.count("*").alias("n")))


@query(f"""{P17}, e as (select distinct categoryName f, nxt t from (select categoryName, lead(categoryName) over (partition by oid order by pos) nxt from it) where nxt is not null),
g as (select 'spire' s, 0 k union all select t, k + 1 from g join e on f = s where k < 6) select s, k::int k, count(*)::bigint n from g group by s, k""")
def cte_recursive_paths(s, d):
    """Paths of each length from a spire through the categories that follow each other in some object."""
    from stopseq.storage import Scratch

    pair = F.col("categoryName_list")
    edges = prep.contiguous_lists(_items(s, d), 2, "categoryName").select(pair[0].alias("f"), pair[1].alias("t")).distinct()
    return s.sql("with recursive g(s, k) as (select 'spire', 0 union all select e.t, g.k + 1 from g join {edges} e on e.f = g.s where g.k < 6) select s, k, count(*) n from g group by s, k", edges=Scratch(s, "edges").save(edges, "edges"))


@query()
def sample_objects(s, d):
    from stopseq.plans.support import sampled

    return sampled(_toi(s, d), 30).groupBy("oid").agg(F.count("*").alias("n"))


@query(f"{P17} select ['night', 'morning', 'afternoon', 'evening'][part + 1] as part, count(*)::bigint n from it group by 1")
def udf_sql_range(s, d):
    s.sql("create or replace temporary function part_of_day(t timestamp_ntz) returns string return element_at(array('night', 'morning', 'afternoon', 'evening'), cast(hour(t) div 6 as int) + 1)")
    return s.sql("select part_of_day(ts) part, count(*) n from {toi} group by 1", toi=_toi(s, d))


_LONGEST = f"{P17}, x as (select oid, id, pos - row_number() over (partition by oid, left(id, 1) order by pos) g, left(id, 1) c from it) select oid, max(n)::bigint longest from (select oid, c, g, count(*) n from x group by oid, c, g) group by oid"


@query(_LONGEST)
def udf_longest_run(s, d):
    from stopseq.functions.udx import longest_run

    return longest_run(_toi(s, d))


@query(f"{P17} select oid, string_agg(id, '>' order by pos) ids from it where false group by oid")
def fn_empty(s, d):
    return prep.sequences(_toi(s, d).where(F.lit(False))).select("oid", F.array_join("ids", ">").alias("ids"))


@query(f"""{P17}, b as (select oid, pos, id, max(case when id <> 'S0' then pos end) over (partition by oid order by pos rows between unbounded preceding and 1 preceding) q from it)
select oid, start::int as start, (pos - start + 1)::int len from (select oid, pos, unnest(range(coalesce(q, 0) + 1, pos)) start from b where id in ('V0', 'V3', 'V6', 'V9'))""")
def udtf_match_runs(s, d):
    from stopseq.functions.udx import match_runs

    return match_runs(s, prep.sequences(_toi(s, d)), "S0", ("V0", "V3", "V6", "V9"))


@query(f"{P17} select id, sum(gap)::bigint gaps from (select id, date_diff('microsecond', ts, lead(ts) over (partition by oid order by pos)) gap from it) where gap is not null group by id")
def layout_sorted(s, d):
    """Microseconds until the next item, over a table dealt by object and sorted within its partitions: the window needs no further exchange or sort."""
    from pyspark.sql import Window

    toi = _toi(s, d).repartition("oid").sortWithinPartitions("oid", "pos")
    gap = F.timestamp_diff("MICROSECOND", F.col("ts"), F.lead("ts").over(Window.partitionBy("oid").orderBy("pos")))
    return toi.select("id", gap.alias("gap")).where("gap is not null").groupBy("id").agg(F.sum("gap").alias("gaps"))


@query(f"{P17} select id, left(id, 1) || length(id) code, count(*)::bigint n from it group by 1, 2")
def udf_arrow_scalar(s, d):
    from stopseq.functions.udx import letter_code

    return _toi(s, d).select("id", letter_code(F.col("id")).alias("code")).groupBy("id", "code").agg(F.count("*").alias("n"))


@query(f"{P17} select a.id || '>' || b.id pattern, 2 len, count(distinct a.oid)::bigint oids from it a join it b on a.oid = b.oid and b.pos = a.pos + 1 where left(a.id, 1) = left(b.id, 1) and b.topic = 'north' group by 1")
def external_function(s, d):
    """An expression over an external function: two places whose names begin alike, the second in the north."""
    from stopseq.functions.udx import letter_code
    from stopseq.plans.compile import bind
    from stopseq.plans.scan import scan
    from stopseq.plans.support import answer
    from stopseq.sources import tables

    catalog = tables.place17_catalog()
    catalog.functions.register("letter", lambda c: F.substring(letter_code(c), 1, 1))
    toi = _toi(s, d)
    return answer(scan(toi, tables.place17_categories(s), bind("[letter(id)=@x].[letter(id)=@x & topic='north']", catalog)), toi)


@query(f"{P17} select a.id || '>' || b.id pattern, 2 len, count(distinct a.oid)::bigint oids from it a join it b on a.oid = b.oid and b.pos = a.pos + 1 where a.tier = b.tier group by 1 having (select count(distinct x.oid) from it x join it y on x.oid = y.oid and y.pos = x.pos + 1 and x.tier = y.tier) * 100 >= 20 * (select count(distinct oid) from it)")
def facade(s, d):
    from stopseq.query import Sequences
    from stopseq.sources import tables

    return Sequences(_toi(s, d), tables.place17_categories(s), tables.place17_catalog()).matching("[tier=@x].[tier=@x]").support(20).patterns()


def queries() -> dict:
    return {k: f for k, (f, _) in REGISTRY.items() if k != "fn_empty"}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in REGISTRY.items() if sql and k != "fn_empty"}
