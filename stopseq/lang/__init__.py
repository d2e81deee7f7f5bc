"""The constraint language: regular expressions whose letters are conditions on items."""

from .ast import Alt, Atom, Cat, Const, Eq, Fn, Opt, Plus, Star, Var, atoms_of, show
from .parser import ParseError, parse

__all__ = ["Alt", "Atom", "Cat", "Const", "Eq", "Fn", "Opt", "ParseError", "Plus", "Star", "Var", "atoms_of", "parse", "show"]
