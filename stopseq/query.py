"""A fluent front for the usual course: a table of items, an expression, a support, an answer.

    Sequences(toi, categories, catalog).matching("[tier=@x].[tier=@x]").support(20).patterns()
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame

from stopseq.plans import miner, support
from stopseq.plans.compile import Bound, Catalog, bind
from stopseq.plans.scan import bindings, scan


@dataclass(frozen=True)
class Sequences:
    """Each step returns a new object; `patterns`, `objects`, `bindings` and `mined` return results."""

    toi: DataFrame
    categories: DataFrame
    catalog: Catalog
    bound: Bound | None = None
    percent: float = 0
    scope: str = "expression"
    engine: str = "auto"

    def matching(self, text: str) -> Sequences:
        return replace(self, bound=bind(text, self.catalog))

    def support(self, percent: float, scope: str = "expression") -> Sequences:
        """scope expression: all patterns or none; sequence: each by its own support."""
        return replace(self, percent=percent, scope=scope)

    def using(self, engine: str) -> Sequences:
        return replace(self, engine=engine)

    def _bound(self) -> Bound:
        if self.bound is None:
            raise ValueError("name an expression by matching() first")
        return self.bound

    def matches(self) -> DataFrame:
        """(oid, ids)"""
        return scan(self.toi, self.categories, self._bound(), self.engine)

    def patterns(self) -> DataFrame:
        """(pattern, len, oids)"""
        return support.answer(self.matches(), self.toi, self.percent, self.scope)

    def objects(self) -> DataFrame:
        """One row (oids, n)."""
        return support.expression(self.matches(), self.toi)

    def bindings(self, variable: int = 0) -> DataFrame:
        """(binding, oids)"""
        return support.per_binding(bindings(self.toi, self.categories, self._bound()), variable)

    def mined(self, variant: str = "wrt_early", **how) -> miner.MineResult:
        """By the level-wise miner, with its levels and contributors."""
        return miner.mine(self.toi, self.categories, self._bound(), variant, self.percent, **how)
