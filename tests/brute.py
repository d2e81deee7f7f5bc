"""Plain matching of an expression against lists of items, as the definitions say it."""

from itertools import product

from stopseq.lang.ast import Alt, Atom, Cat, Const, Opt, Plus, Star
from stopseq.lang.parser import parse


def _ends(expr, seq, at, held):
    """All (end, bindings) that a match of expr from position `at` can have."""
    if isinstance(expr, Atom):
        if at >= len(seq) or seq[at] is None:
            return set()
        held = dict(held)
        for e in expr.parts:
            assert not e.left.name
            value = seq[at].get(e.left.attr)
            value = None if value is None else str(value)
            if isinstance(e.right, Const):
                if value != e.right.text:
                    return set()
            elif value is None or held.setdefault(e.right.name, value) != value:
                return set()
        return {(at + 1, tuple(sorted(held.items())))}
    if isinstance(expr, Cat):
        now = {(at, held)}
        for p in expr.parts:
            now = {x for a, h in now for x in _ends(p, seq, a, h)}
        return now
    if isinstance(expr, Alt):
        return {x for p in expr.parts for x in _ends(p, seq, at, held)}
    found = set() if isinstance(expr, Plus) else {(at, held)}
    now = {(at, held)}
    while now:
        now = {x for a, h in now for x in _ends(expr.body, seq, a, h)} - found
        found |= now
        if isinstance(expr, Opt):
            break
    return found


def matches(text, objects, categories):
    """{(oid, ids)}: objects is {oid: {pos: [ids]}}, categories {id: attributes}; a list takes one item from each of the positions that follow each other."""
    expr, out = parse(text), set()
    for oid, places in objects.items():
        for first in places:
            last = first
            while last in places:
                for ids in product(*(places[p] for p in range(first, last + 1))):
                    seq = [None if i is None or i not in categories else {"id": i, **categories[i]} for i in ids]
                    if any(end == len(seq) for end, _ in _ends(expr, seq, 0, ())):
                        out.add((oid, ids))
                last += 1
    return out
