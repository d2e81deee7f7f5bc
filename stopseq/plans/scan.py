"""Single-pass engines: contiguous runs accepted by the strict automaton.

The answer to an expression is the set of such runs, if the objects that have one reach the
support. `fixed` unrolls expressions without loops into column comparisons over a window;
`fold` runs the automaton along each object's array of items; `frontier` extends partial
matches by joins, for itemsets of several items and very long trajectories; `sql`
does so in a recursive query; `arrow` walks groups in Python, for custom code. All return (oid, ids).

Positions are whole numbers; items are in a row if their positions follow each other. `fixed`, `fold` and `arrow`
take one item per position and raise an error where two share one; `frontier` and `sql` take any number.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stopseq.storage import Scratch

from .compile import FULL, MOST_LIVE, Bound, items, live_type, moves, no_binding

#: `fixed` is used up to this many letters over all words.
MOST_UNROLLED = 200


#: Items of an object that `fixed` sorts in one task; longer objects are cut, with as much overlap as the longest word needs.
CHUNK = 100_000
_ROW_LIMIT = "spark.sql.cteRecursionRowLimit"
_TIED = "several items of an object share a position: use the frontier engine"


def islands(rows: DataFrame, bound: Bound, pruned: bool = True) -> DataFrame:
    """Items that meet some atom's constants, with the number of the unbroken run they belong to; runs too short are dropped."""
    least = bound.automaton.lengths()[0] or 1
    order = Window.partitionBy("oid").orderBy("pos")
    useful = (F.col("mask").bitwiseAND(F.col("tmask")) != 0) if pruned else F.lit(True)
    step = F.col("pos") - F.lag("pos").over(order)
    rows = rows.withColumn("_break", F.when(step == 0, F.raise_error(F.lit(_TIED)).cast("int")).when(useful & F.coalesce(step == 1, F.lit(False)), 0).otherwise(1))
    rows = rows.withColumn("island", F.sum("_break").over(order)).drop("_break").where(useful)
    return rows if least < 2 else rows.withColumn("_n", F.count("*").over(Window.partitionBy("oid", "island"))).where(F.col("_n") >= least).drop("_n")


def _word_matches(bound: Bound, word: tuple[int, ...], at: list[Column]) -> Column:
    ok, seen = F.lit(True), {}
    for k, atom in enumerate(word):
        bit = F.lit(1 << atom).cast("long")
        ok = ok & (at[k]["mask"].bitwiseAND(bit) != 0) & (at[k]["tmask"].bitwiseAND(bit) != 0)
        for var, val, _ in bound.uses(atom):
            v = at[k]["vals"][val]
            ok = ok & (v.isNotNull() if var not in seen else seen[var] == v)
            seen.setdefault(var, v)
    return F.coalesce(ok, F.lit(False))


def scan_fixed(rows: DataFrame, bound: Bound, chunk: int = CHUNK) -> DataFrame:
    """One sort per object, or per part of a long one; the rest is generated code."""
    return scan_fixed_many(rows.select("oid", "pos", "id", F.struct("mask", "tmask", "vals").alias("q0")), {"q0": bound}, chunk).select("oid", "ids")


def scan_fixed_many(rows: DataFrame, bounds: dict[str, Bound], chunk: int = CHUNK) -> DataFrame:
    """(query, oid, ids) of several expressions from one sort; rows(oid, pos, id, and by each query's name its conditions on the item)."""
    words = {q: [w for w in b.automaton.words(b.automaton.lengths()[1] or 0) if w] for q, b in bounds.items()}
    most = max((len(w) for ws in words.values() for w in ws), default=0)
    if not most:
        return rows.select(F.lit("").alias("query"), "oid", F.array("id").alias("ids")).where(F.lit(False))
    own = F.expr(f"pos div {chunk}")
    if most > 1:
        # The first items of a part also end the part before it.
        rows = rows.withColumn("part", F.explode(F.when(F.expr(f"pmod(pos, {chunk})") < most - 1, F.array(own, own - 1)).otherwise(F.array(own))))
        w = Window.partitionBy("oid", "part").orderBy("pos")
        item = F.struct("pos", "id", *bounds)
        rows = rows.select("oid", "part", "pos", *(F.lead(item, k).over(w).alias(f"i{k}") if k else item.alias("i0") for k in range(most))).where(own == F.col("part"))
    else:
        rows = rows.select("oid", F.struct("pos", "id", *bounds).alias("i0"))
    at = [F.col(f"i{k}") for k in range(most)]
    found = []
    for q, b in bounds.items():
        for n in sorted({len(x) for x in words[q]}):
            any_of = F.lit(False)
            for x in words[q]:
                if len(x) == n:
                    any_of = any_of | _word_matches(b, x, [c[q] for c in at])
            row = F.lit(True) if n == 1 else at[n - 1]["pos"] == at[0]["pos"] + n - 1
            found.append(F.when(row & any_of, F.struct(F.lit(q).alias("query"), F.array(*(c["id"] for c in at[:n])).alias("ids"))))
    if most > 1:
        found[0] = F.when(at[1]["pos"] == at[0]["pos"], F.raise_error(F.lit(_TIED)).cast("struct<query:string,ids:array<string>>")).otherwise(found[0])
    if len(found) == 1:
        hits = rows.select("oid", found[0].alias("x")).where("x is not null")
    else:
        hits = rows.select("oid", F.explode(F.filter(F.array(*found), lambda x: x.isNotNull())).alias("x"))
    return hits.select("x.query", "oid", "x.ids")


def scan_fold(rows: DataFrame, bound: Bound, pruned: bool = True, emit: str = "patterns") -> DataFrame:
    """One pass over each unbroken run's array, from all starts at once.

    emit: patterns gives every match, shortest one shortest match per object (earliest, then first ids).
    """
    auto = bound.automaton
    rows = islands(rows, bound, pruned)
    runs = rows.groupBy("oid", "island").agg(F.array_sort(F.collect_list(F.struct("pos", "id", "mask", "tmask", "vals"))).alias("seq"))
    live, out = live_type(bound, ",start:int"), "array<struct<start:int,end:int>>"
    finals = sorted(auto.finals)

    def merge(acc: Column, it: Column) -> Column:
        starts = F.array(*(F.struct(F.lit(s).alias("state"), acc["at"].alias("start"), *no_binding(bound)) for s in sorted(auto.starts)))
        now = F.array_distinct(F.flatten(F.transform(F.concat(acc["live"], starts), lambda e: moves(bound, auto, e, it, FULL, carry=("start",)))))
        now = F.when(F.size(now) > MOST_LIVE, F.raise_error(F.lit(f"over {MOST_LIVE} open matches in an object: use the frontier engine")).cast(live)).otherwise(now)
        done = F.array_distinct(F.transform(F.filter(now, lambda e: e["state"].isin(*finals)), lambda e: F.struct(e["start"].alias("start"), acc["at"].alias("end"))))
        return F.struct((acc["at"] + 1).alias("at"), now.cast(live).alias("live"), F.concat(acc["out"], done).cast(out).alias("out"))

    init = F.struct(F.lit(0).alias("at"), F.expr(f"cast(array() as {live})").alias("live"), F.expr(f"cast(array() as {out})").alias("out"))
    hits = runs.select("oid", "seq", F.aggregate("seq", init, merge, lambda acc: acc["out"]).alias("hits"))
    ids = lambda h: F.transform(F.slice("seq", h["start"] + 1, h["end"] - h["start"] + 1), lambda x: x["id"])
    if emit == "shortest":
        best = hits.select("oid", F.array_min(F.transform("hits", lambda h: F.struct((h["end"] - h["start"]).alias("n"), F.element_at(F.col("seq"), h["start"] + 1)["pos"].alias("pos"), ids(h).alias("ids")))).alias("x"))
        return best.where("x is not null").groupBy("oid").agg(F.min("x").alias("x")).select("oid", "x.ids")
    return hits.select("oid", F.explode(F.transform("hits", ids)).alias("ids"))


def scan_frontier(rows: DataFrame, bound: Bound, bindings: bool = False) -> DataFrame:
    """Partial matches joined to the items at the next position; any number of items per position.

    Only items that meet some atom's constants are joined. Expressions without loops give one plan; with
    loops each round is written to the shared folder, until none goes on, and removed once the next one is written.
    With `bindings` also the values that the variables took, in the order of bound.variables.
    """
    auto, most = bound.automaton, bound.automaton.lengths()[1]
    rows = rows.where(F.col("mask").bitwiseAND(F.col("tmask")) != 0).select("oid", "pos", "id", F.struct("mask", "tmask", "vals").alias("it"))
    start = F.explode(F.array(*(F.struct(F.lit(s).alias("state"), *no_binding(bound)) for s in sorted(auto.starts))))
    values = F.array(*(F.col(f"e.b{k}") for k in range(len(bound.variables)))).cast("array<string>").alias("bindings")
    out = ["oid", "ids", values] if bindings else ["oid", "ids"]
    if not auto.starts or not auto.finals:
        return rows.select("oid", F.array("id").alias("ids"), *([F.expr("cast(array() as array<string>) bindings")] if bindings else [])).where(F.lit(False))

    def advance(df: DataFrame, ids: Column) -> DataFrame:
        df = df.select("oid", "pos", ids.alias("ids"), F.explode(moves(bound, auto, F.col("e"), F.col("it"), FULL)).alias("e"))
        return df.select("oid", "pos", "ids", "e").distinct()

    def ended(df: DataFrame) -> DataFrame:
        return df.where(F.col("e.state").isin(*sorted(auto.finals))).select(*out)

    now = advance(rows.withColumn("e", start), F.array("id"))
    done, scratch, turn = None, Scratch(rows.sparkSession, "frontier"), 1
    while True:
        if most is None:
            now = scratch.save(now, f"open{turn}")
            scratch.drop(f"open{turn}", *(f"done{k}" for k in range(turn)))
            hit = scratch.save(ended(now), f"done{turn}")
        else:
            hit = ended(now)
        done = hit if done is None else done.unionByName(hit)
        if turn == most or most is None and now.isEmpty():
            if most is None:
                scratch.drop(*(f"done{k}" for k in range(turn + 1)))
            return done.distinct()
        ahead = now.withColumn("pos", F.col("pos") + 1).join(rows, ["oid", "pos"])
        now, turn = advance(ahead, F.concat("ids", F.array("id"))), turn + 1


def scan_sql(rows: DataFrame, bound: Bound) -> DataFrame:
    """`frontier` as one recursive query over the items that meet some atom's constants; Spark raises an error beyond 100 levels.

    Spark ends recursive queries at a number of rows (a million by default). The limit is lifted while this one runs, so its result is written to the shared folder here.
    """
    spark, auto = rows.sparkSession, bound.automaton
    if not auto.starts or not auto.finals:
        return rows.select("oid", F.array("id").alias("ids")).where(F.lit(False))
    scratch = Scratch(spark, "sql")
    own = scratch.save(rows.where(F.col("mask").bitwiseAND(F.col("tmask")) != 0).select("oid", "pos", "id", "mask", "tmask", "vals"), "items")
    edges = spark.createDataFrame([(s, a, t) for s, a, t in auto.edges], "src int, atom int, dst int")
    n = len(bound.variables)
    uses = {a: bound.uses(a) for a in range(len(auto.atoms))}

    def value(k: int, old: str) -> tuple[str, str]:
        """(new binding, condition) of variable k."""
        when, cond = "", []
        for a, u in uses.items():
            vs = [f"i.vals[{val}]" for var, val, _ in u if var == k]
            if vs:
                when += f" when {a} then coalesce({old}, {vs[0]})"
                cond.append(f"(e.atom <> {a} or ({' and '.join(f'{v} is not null and {v} = coalesce({old}, {vs[0]})' for v in vs)}))")
        return f"case e.atom{when} else {old} end" if when else old, " and ".join(cond) or "true"

    hold = "(i.mask & shiftleft(1L, e.atom)) <> 0 and (i.tmask & shiftleft(1L, e.atom)) <> 0"
    first, later = [value(k, "cast(null as string)") for k in range(n)], [value(k, f"m.b{k}") for k in range(n)]
    cols = "".join(f", b{k}" for k in range(n))
    starts, finals = (", ".join(map(str, sorted(x))) for x in (auto.starts, auto.finals))
    limit = spark.conf.get(_ROW_LIMIT)
    spark.conf.set(_ROW_LIMIT, -1)
    try:
        found = scratch.save(spark.sql(f"""with recursive m(oid, pos, state, ids{cols}) as (
        select i.oid, i.pos, e.dst, array(i.id){''.join(f', {v}' for v, _ in first)} from {{own}} i join {{edges}} e on e.src in ({starts}) and {hold} {''.join(f' and {c}' for _, c in first)}
        union all select i.oid, i.pos, e.dst, concat(m.ids, array(i.id)){''.join(f', {v}' for v, _ in later)} from m join {{own}} i on i.oid = m.oid and i.pos = m.pos + 1
        join {{edges}} e on e.src = m.state and {hold} {''.join(f' and {c}' for _, c in later)})
        select distinct oid, ids from m where state in ({finals})""", own=own, edges=edges), "found")
    finally:
        spark.conf.set(_ROW_LIMIT, limit)
    scratch.drop("found")
    return found


def scan_arrow(rows: DataFrame, bound: Bound) -> DataFrame:
    """The automaton in Python over each object's items, for custom functions; a group is one object."""
    import pyarrow as pa

    edges, starts, finals = bound.automaton.edges, bound.automaton.starts, bound.automaton.finals
    uses = {a: bound.uses(a) for a in range(len(bound.automaton.atoms))}
    n = len(bound.variables)

    def run(t: pa.Table) -> pa.Table:
        seq = sorted(t.to_pylist(), key=lambda r: r["pos"])
        out, live = set(), set()
        for p, r in enumerate(seq):
            new = set()
            if p and r["pos"] == seq[p - 1]["pos"]:
                raise ValueError(_TIED)
            if p and r["pos"] != seq[p - 1]["pos"] + 1:
                live = set()
            for state, begin, held in live | {(s, p, (None,) * n) for s in starts}:
                for src, atom, dst in edges:
                    if src == state and r["mask"] >> atom & 1 and r["tmask"] >> atom & 1:
                        b = list(held)
                        for var, val, _ in uses[atom]:
                            v = r["vals"][val]
                            if v is None or b[var] not in (None, v):
                                break
                            b[var] = v
                        else:
                            new.add((dst, begin, tuple(b)))
            live = new
            out |= {(begin, p) for s, begin, _ in live if s in finals}
        ids = [[r["id"] for r in seq[a:b + 1]] for a, b in sorted(out)]
        return pa.table({"oid": pa.array([seq[0]["oid"]] * len(ids), pa.int64()), "ids": pa.array(ids, pa.list_(pa.string()))})

    return rows.select("oid", "pos", "id", "mask", "tmask", "vals").groupBy("oid").applyInArrow(run, "oid long, ids array<string>")


def choose(bound: Bound) -> str:
    most = bound.automaton.lengths()[1]
    if bound.catalog.itemsets:
        return "frontier"
    if most is None or most > 8:
        return "fold"
    return "fixed" if sum(map(len, bound.automaton.words(most))) <= MOST_UNROLLED else "fold"


def scan(toi: DataFrame, cat: DataFrame, bound: Bound, engine: str = "auto") -> DataFrame:
    """(oid, ids) of every accepted contiguous run; ids may repeat for an object.

    engine auto follows the expression, and the catalog where it declares several items per position.
    """
    rows = items(toi, cat, bound)
    engine = choose(bound) if engine == "auto" else engine
    return {"fixed": scan_fixed, "fold": scan_fold, "frontier": scan_frontier, "sql": scan_sql, "arrow": scan_arrow}[engine](rows, bound)


def scan_many(toi: DataFrame, cat: DataFrame, bounds: dict[str, Bound]) -> DataFrame:
    """(query, oid, ids) of several expressions over one table: those without loops share one scan and one sort."""
    plain = {q: b for q, b in bounds.items() if choose(b) == "fixed"}
    out = None
    if plain:
        # Each query's conditions on a category are evaluated on the category table, and come with one join.
        side = cat.select("id", *(F.struct(b.mask(False).alias("m"), b.value_array(False).alias("v")).alias(f"_{q}") for q, b in plain.items()))
        own = toi.select("oid", "pos", "id", *(F.struct(b.mask(True).alias("m"), b.value_array(True).alias("v")).alias(q) for q, b in plain.items())).join(side, "id", "left")

        def item(q: str, b: Bound) -> Column:
            vals = F.zip_with(F.col(f"_{q}.v"), F.col(f"{q}.v"), lambda x, y: F.coalesce(x, y)) if b.values else F.col(f"{q}.v")
            return F.struct(F.coalesce(F.col(f"_{q}.m"), F.lit(0).cast("long")).alias("mask"), F.col(f"{q}.m").alias("tmask"), vals.alias("vals")).alias(q)

        out = scan_fixed_many(own.select("oid", "pos", "id", *(item(q, b) for q, b in plain.items())), plain)
    for q in bounds.keys() - plain.keys():
        one = scan(toi, cat, bounds[q]).select(F.lit(q).alias("query"), "oid", "ids")
        out = one if out is None else out.unionByName(one)
    return out


def bindings(toi: DataFrame, cat: DataFrame, bound: Bound) -> DataFrame:
    """(oid, ids, bindings): every accepted run with each of the values that its variables can take, in the order of bound.variables."""
    return scan_frontier(items(toi, cat, bound), bound, True)
