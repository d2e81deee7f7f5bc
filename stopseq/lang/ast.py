"""Immutable syntax tree."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Const:
    text: str


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Fn:
    """An attribute, or a function of one with constant further arguments ("" is the identity)."""

    attr: str
    name: str = ""
    args: tuple[str, ...] = ()


@dataclass(frozen=True)
class Eq:
    left: Fn
    right: Const | Var


@dataclass(frozen=True)
class Atom:
    """A conjunction; empty holds for every item."""

    parts: tuple[Eq, ...] = ()


@dataclass(frozen=True)
class Cat:
    parts: tuple


@dataclass(frozen=True)
class Alt:
    parts: tuple


@dataclass(frozen=True)
class Star:
    body: object


@dataclass(frozen=True)
class Plus:
    body: object


@dataclass(frozen=True)
class Opt:
    body: object


def atoms_of(expr) -> list[Atom]:
    """Distinct atoms in reading order."""
    if isinstance(expr, Atom):
        return [expr]
    inner = expr.parts if isinstance(expr, (Cat, Alt)) else (expr.body,)
    return list(dict.fromkeys(a for p in inner for a in atoms_of(p)))


def show(expr) -> str:
    """The expression as text that parses to the same tree."""
    if isinstance(expr, Atom):
        return "[" + " & ".join(_show_eq(e) for e in expr.parts) + "]"
    if isinstance(expr, Cat):
        return ".".join(f"({show(p)})" if isinstance(p, Alt) else show(p) for p in expr.parts)
    if isinstance(expr, Alt):
        return "|".join(map(show, expr.parts))
    sign = {Star: "*", Plus: "+", Opt: "?"}[type(expr)]
    return (show(expr.body) if isinstance(expr.body, Atom) else f"({show(expr.body)})") + sign


def _show_eq(e: Eq) -> str:
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    left = e.left.attr if not e.left.name else f"{e.left.name}({', '.join([e.left.attr, *map(quote, e.left.args)])})"
    return f"{left}={quote(e.right.text) if isinstance(e.right, Const) else '@' + e.right.name}"
