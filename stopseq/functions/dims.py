"""Registry of functions of an attribute, with the roll-up along dimensions built in.

A builder takes the attribute's column and the constant arguments and returns a column, so
functions stay inside the plan. Names and levels are matched without regard to case.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Builder = Callable[..., Column]


def part_of_day(t: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, ("night", "morning", "afternoon", "evening"))), (F.floor(F.hour(t) / 6) + 1).cast("int"))


#: Levels of the time dimension.
TIME: dict[str, Callable[[Column], Column]] = {
    "day": lambda t: F.date_format(t, "dd"),
    "date": lambda t: F.date_format(t, "yyyy-MM-dd"),
    "month": lambda t: F.date_format(t, "MMMM"),
    "quarter": lambda t: F.concat(F.lit("Q"), F.quarter(t)),
    "year": lambda t: F.date_format(t, "yyyy"),
    "week": lambda t: F.weekofyear(t).cast("string"),
    "range": part_of_day,
}


class Functions:
    """Functions by name; `rollup` looks levels up in dimensions."""

    def __init__(self):
        self.builders: dict[str, Builder] = {"val": lambda c: c, "rollup": self._rollup}
        self.levels: dict[tuple[str, str], Callable[[Column], Column]] = {("time", k): f for k, f in TIME.items()}

    def register(self, name: str, builder: Builder) -> None:
        self.builders[name.lower()] = builder

    def level(self, dimension: str, level: str, build: Callable[[Column], Column]) -> None:
        self.levels[dimension.lower(), level.lower()] = build

    def mapping(self, dimension: str, level: str, pairs: dict[str, str]) -> None:
        """A level given by a table of members, of a fixed size; larger ones are joined to the category table."""
        if len(pairs) > 1000:
            raise ValueError("join mappings of over 1000 members to the category table instead")
        m = F.create_map(*(F.lit(x) for kv in pairs.items() for x in kv))
        self.level(dimension, level, lambda c: m[c])

    def apply(self, name: str, column: Column, args: tuple[str, ...]) -> Column:
        if name.lower() not in self.builders:
            raise KeyError(f"unknown function {name!r}")
        return self.builders[name.lower()](column, *args)

    def _rollup(self, column: Column, level: str, dimension: str) -> Column:
        dimension = {"date dimension": "time", "time dimension": "time"}.get(dimension.lower(), dimension.lower())
        if (dimension, level.lower()) not in self.levels:
            raise KeyError(f"unknown level {level!r} of dimension {dimension!r}")
        return self.levels[dimension, level.lower()](column)


def rollup_closure(dim: DataFrame, levels: list[str]) -> DataFrame:
    """(member, level, ancestor) for a dimension table whose columns are levels, lowest first."""
    out = None
    for level in levels[1:]:
        part = dim.select(F.col(levels[0]).cast("string").alias("member"), F.lit(level).alias("level"), F.col(level).cast("string").alias("ancestor"))
        out = part if out is None else out.unionByName(part)
    return out.distinct()
