"""Binding an expression to a catalog, and its conditions as columns.

Every equality has a kind: temporal if its attribute is one of the table of items, else
constant or variable over the category. Constants become bits of two masks per item
(category and temporal), computed once per category row and once per item; variables become
an array of strings per item, one per distinct left side, null where the attribute is absent. A run
of the automaton is then a set of (state, bindings), stepped by the expressions built here.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stopseq.functions.dims import Functions
from stopseq.lang.ast import Const, Fn, Var
from stopseq.lang.parser import parse

from .automaton import Automaton, build

#: Temporal attributes and how they follow from an item's interval.
TEMPORAL: dict[str, Callable[[], Column]] = {
    "ts": lambda: F.col("ts"), "tf": lambda: F.col("tf"),
    "ts_date": lambda: F.to_date("ts"), "tf_date": lambda: F.to_date("tf"),
    "ts_time": lambda: F.col("ts"), "tf_time": lambda: F.col("tf"),
}
#: Open partial matches that one item may leave in an object; more raise an error, since arrays are scanned whole.
MOST_LIVE = 10_000


@dataclass(frozen=True)
class Catalog:
    """Attributes of categories and of items, with the functions that expressions may use."""

    attributes: tuple[str, ...]
    items: tuple[str, ...] = ()  # further attributes held by the table of items
    functions: Functions = field(default_factory=Functions, compare=False)
    itemsets: bool = False  # several items of an object may share a position

    def known(self, name: str) -> str:
        for a in ("id", *self.attributes, *self.items, *TEMPORAL):
            if a.lower() == name.lower():
                return a
        raise KeyError(f"unknown attribute {name!r}")

    def is_temporal(self, name: str) -> bool:
        return name in TEMPORAL or name in self.items

    def column(self, left: Fn) -> Column:
        name = self.known(left.attr)
        base = TEMPORAL[name]() if name in TEMPORAL else F.col(name)
        if left.name:
            return self.functions.apply(left.name, base, left.args)
        if name.endswith("_time"):
            return F.date_format(base, "HH:mm:ss")
        return base


@dataclass(frozen=True)
class EvalPolicy:
    """When sub-conditions are checked. cat_var late tests existence early and equality at the end; late_all nothing until the end."""

    cat_const: str = "early"
    cat_var: str = "late"
    temporal: str = "late"


FULL = EvalPolicy("early", "early", "early")


def _text(c: Column) -> Column:
    return c.cast("string")


@dataclass(frozen=True)
class Bound:
    text: str
    catalog: Catalog
    automaton: Automaton
    values: tuple[Fn, ...]  # left sides compared with variables
    variables: tuple[str, ...]

    def uses(self, atom: int) -> list[tuple[int, int, bool]]:
        """(variable, value, temporal) for each equality of an atom with a variable."""
        return [(self.variables.index(e.right.name), self.values.index(self.canonical(e.left)), self.catalog.is_temporal(self.catalog.known(e.left.attr)))
                for e in self.automaton.atoms[atom].parts if isinstance(e.right, Var)]

    def canonical(self, left: Fn) -> Fn:
        return Fn(self.catalog.known(left.attr), left.name.lower(), left.args)

    def kinds(self) -> list[tuple[str, str]]:
        """(equality, kind) in reading order: cat_const, cat_var or temporal."""
        from stopseq.lang.ast import _show_eq

        return [(_show_eq(e), "temporal" if self.catalog.is_temporal(self.catalog.known(e.left.attr)) else "cat_const" if isinstance(e.right, Const) else "cat_var")
                for a in self.automaton.atoms for e in a.parts]

    def mask(self, temporal: bool) -> Column:
        """Bit a is set where the constants of atom a, of this side, hold."""
        out = F.lit(0).cast("long")
        for a, atom in enumerate(self.automaton.atoms):
            holds = F.lit(True)
            for e in atom.parts:
                if isinstance(e.right, Const) and self.catalog.is_temporal(self.catalog.known(e.left.attr)) == temporal:
                    left = self.catalog.column(e.left)
                    holds = holds & F.coalesce(_constant(left, e.right.text, self.catalog.known(e.left.attr) if not e.left.name else ""), F.lit(False))
            out = out.bitwiseOR(F.when(holds, F.lit(1 << a).cast("long")).otherwise(F.lit(0).cast("long")))
        return out

    def value_array(self, temporal: bool | None) -> Column:
        """The compared values as strings; of one side only unless temporal is None."""
        none = F.lit(None).cast("string")
        cols = [none if temporal is not None and self.catalog.is_temporal(v.attr) != temporal else _text(self.catalog.column(v)) for v in self.values]
        return F.array(*cols) if cols else F.expr("cast(array() as array<string>)")


def _constant(left: Column, text: str, attr: str) -> Column:
    if attr in ("ts", "tf"):
        return left == F.lit(text).cast("timestamp_ntz")
    if attr.endswith("_date"):
        return left == F.lit(text).cast("date")
    if attr.endswith("_time"):
        return left == F.lit(text if text.count(":") == 2 else f"{text}:00")
    return left.cast("string") == F.lit(text)


def bind(text: str, catalog: Catalog) -> Bound:
    """Parse and bind; unknown attributes, functions and levels raise here."""
    auto = build(parse(text))
    if len(auto.atoms) > 62:
        raise ValueError("over 62 distinct conditions")
    values, variables = [], []
    for atom in auto.atoms:
        for e in atom.parts:
            catalog.column(e.left)
            if isinstance(e.right, Var):
                left = Fn(catalog.known(e.left.attr), e.left.name.lower(), e.left.args)
                values += [left] if left not in values else []
                variables += [e.right.name] if e.right.name not in variables else []
    return Bound(text, catalog, auto, tuple(values), tuple(variables))


def classes(cat: DataFrame, bound: Bound) -> DataFrame:
    """(id, mask, vals): each category row's bits and compared values; temporal values are null."""
    return cat.select("id", bound.mask(False).alias("mask"), bound.value_array(False).alias("vals"))


def signature_classes(cat: DataFrame, bound: Bound) -> DataFrame:
    """Ids that no condition tells apart, grouped: (mask, vals, ids)."""
    return classes(cat, bound).groupBy("mask", "vals").agg(F.sort_array(F.collect_list("id")).alias("ids"))


def items(toi: DataFrame, cat: DataFrame, bound: Bound) -> DataFrame:
    """(oid, pos, ts, tf, id, mask, tmask, vals): the table of items with all conditions evaluated.

    The category side is evaluated on its own table and joined by id; Catalyst
    broadcasts it where its size allows. An item whose id is null or has no category meets no
    condition, not even the empty one, but stays, for it parts the items around it.
    """
    side = classes(cat, bound).select("id", F.col("mask").alias("cat_mask"), F.col("vals").alias("cat_vals"))
    both = toi.select("oid", "pos", "ts", "tf", "id", bound.mask(True).alias("tmask"), bound.value_array(True).alias("own_vals")).join(side, "id", "left")
    vals = F.zip_with("cat_vals", "own_vals", lambda a, b: F.coalesce(a, b)) if bound.values else F.col("own_vals")
    return both.select("oid", "pos", "ts", "tf", "id", F.coalesce("cat_mask", F.lit(0).cast("long")).alias("mask"), "tmask", vals.alias("vals"))


def live_type(bound: Bound, extra: str = "") -> str:
    return f"array<struct<state:int{extra}{''.join(f',b{k}:string' for k in range(len(bound.variables)))}>>"


def no_binding(bound: Bound) -> list[Column]:
    return [F.lit(None).cast("string").alias(f"b{k}") for k in range(len(bound.variables))]


def moves(bound: Bound, auto: Automaton, entry: Column, item: Column, policy: EvalPolicy, backward: bool = False, carry: tuple[str, ...] = (), category_only: bool = False) -> Column:
    """Array of the entries that follow from one entry by one item."""
    found = []
    for src, atom, dst in auto.edges:
        a, b = (dst, src) if backward else (src, dst)
        ok = entry["state"] == a
        bit = F.lit(1 << atom).cast("long")
        if policy.cat_const == "early":
            ok = ok & (item["mask"].bitwiseAND(bit) != 0)
        if policy.temporal == "early" and not category_only:
            ok = ok & (item["tmask"].bitwiseAND(bit) != 0)
        now = {k: entry[f"b{k}"] for k in range(len(bound.variables))}
        for var, val, temporal in bound.uses(atom):
            if temporal and (category_only or policy.temporal != "early"):
                continue
            how = "early" if temporal else policy.cat_var
            if how == "late_all":
                continue
            v = item["vals"][val]
            ok = ok & v.isNotNull()
            if how == "early":
                ok = ok & (now[var].isNull() | (now[var] == v))
                now[var] = F.coalesce(now[var], v)
        found.append(F.when(ok, F.struct(F.lit(b).alias("state"), *(entry[c].alias(c) for c in carry), *(now[k].alias(f"b{k}") for k in now))))
    if not found:
        return F.expr(f"cast(array() as {live_type(bound, ''.join(f',{c}:int' for c in carry))})")
    return F.filter(F.array(*found), lambda x: x.isNotNull())


def begin(bound: Bound, states) -> Column:
    rows = [F.struct(F.lit(s).cast("int").alias("state"), *no_binding(bound)) for s in sorted(states)]
    return (F.array(*rows) if rows else F.array()).cast(live_type(bound))


def step(bound: Bound, auto: Automaton, live: Column, item: Column, policy: EvalPolicy, backward: bool = False, category_only: bool = False) -> Column:
    """The live set after one more item (before it, if backward)."""
    return F.array_distinct(F.flatten(F.transform(live, lambda e: moves(bound, auto, e, item, policy, backward, category_only=category_only)))).cast(live_type(bound))


def accepts(bound: Bound, auto: Automaton, seq: Column, policy: EvalPolicy = FULL, category_only: bool = False) -> Column:
    """Whether an array of items is accepted."""
    finals = [F.lit(s) for s in sorted(auto.finals)]
    return F.aggregate(seq, begin(bound, auto.starts), lambda acc, it: step(bound, auto, acc, it, policy, category_only=category_only),
                       lambda acc: F.exists(acc, lambda e: e["state"].isin(*[f for f in finals])) if finals else F.lit(False))
