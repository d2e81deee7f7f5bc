"""Automata whose edges are atoms.

Built by positions (no empty moves), made deterministic on distinct atoms, minimised
and trimmed. One item may satisfy several atoms, so runs keep sets of states.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from stopseq.lang.ast import Alt, Atom, Cat, Opt, Plus, Star, atoms_of


@dataclass(frozen=True)
class Automaton:
    atoms: tuple[Atom, ...]
    edges: tuple[tuple[int, int, int], ...]  # (from, atom number, to)
    starts: frozenset[int]
    finals: frozenset[int]
    naive: bool = False

    @property
    def states(self) -> frozenset[int]:
        return self.starts | self.finals | {s for a, _, b in self.edges for s in (a, b)}

    def relax(self, how: str) -> Automaton:
        """strict and valid leave it as is; legal, wrt and prefix move starts or finals; naive lets any item on any edge pass."""
        everywhere = self.states
        if how in ("strict", "valid"):
            return self
        if how == "legal":
            return replace(self, starts=everywhere, finals=everywhere)
        if how == "wrt":
            return replace(self, starts=everywhere)
        if how == "prefix":
            return replace(self, finals=everywhere)
        if how == "naive":
            labels = sorted({a for _, a, _ in self.edges})
            return Automaton(self.atoms, tuple((0, a, 0) for a in labels), frozenset({0}), frozenset({0}), True)
        raise ValueError(f"unknown relaxation {how!r}")

    def lengths(self) -> tuple[int | None, int | None]:
        """(shortest, longest) accepted word; longest None where loops make words unbounded, both None if there is none."""
        frontier, seen, least = set(self.starts), [], None
        for k in range(len(self.states) + 1):
            if least is None and frontier & self.finals:
                least = k
            seen.append(frozenset(frontier))
            frontier = {b for a, _, b in self.edges if a in frontier}
            if not frontier:
                most = max((i for i, s in enumerate(seen) if s & self.finals), default=None)
                return least, most
        return least, None

    def paths(self, k: int) -> int:
        """Number of accepted atom words of length k, by repeated products of the edge matrix."""
        ways = {s: 1 for s in self.starts}
        for _ in range(k):
            step: dict[int, int] = {}
            for a, _, b in self.edges:
                if a in ways:
                    step[b] = step.get(b, 0) + ways[a]
            ways = step
        return sum(n for s, n in ways.items() if s in self.finals)

    def words(self, most: int) -> list[tuple[int, ...]]:
        """All accepted atom words of an automaton without loops, of up to `most` letters."""
        out, frontier = [], [(s, ()) for s in sorted(self.starts)]
        for _ in range(most + 1):
            out += [w for s, w in frontier if s in self.finals]
            frontier = [(b, (*w, x)) for s, w in frontier for a, x, b in self.edges if a == s]
        return list(dict.fromkeys(out))

    def accepts(self, matching: list[set[int]]) -> bool:
        """Whether a list of items is accepted, each given as the atoms it satisfies (without variables)."""
        now = set(self.starts)
        for held in matching:
            now = {b for a, x, b in self.edges if a in now and x in held}
        return bool(now & self.finals)


def build(expr) -> Automaton:
    atoms = tuple(atoms_of(expr))
    number = {a: i for i, a in enumerate(atoms)}
    label: list[int] = []
    follow: list[set[int]] = []

    def visit(e) -> tuple[bool, set[int], set[int]]:
        """(may be empty, first positions, last positions)"""
        if isinstance(e, Atom):
            label.append(number[e])
            follow.append(set())
            p = len(label) - 1
            return False, {p}, {p}
        if isinstance(e, Alt):
            parts = [visit(p) for p in e.parts]
            return any(p[0] for p in parts), set().union(*(p[1] for p in parts)), set().union(*(p[2] for p in parts))
        if isinstance(e, Cat):
            empty, first, last = True, set(), set()
            for p in e.parts:
                n, f, t = visit(p)
                for x in last:
                    follow[x] |= f
                first = first | f if empty else first
                last = last | t if n else t
                empty = empty and n
            return empty, first, last
        n, f, t = visit(e.body)
        if isinstance(e, (Star, Plus)):
            for x in t:
                follow[x] |= f
        return n or isinstance(e, (Star, Opt)), f, t

    empty, first, last = visit(expr)
    # Subsets of positions, by atom.
    start = frozenset({-1})
    todo, seen, edges = [start], {start: 0}, []
    while todo:
        now = todo.pop(0)
        ahead: dict[int, set[int]] = {}
        for p in now:
            for q in first if p < 0 else follow[p]:
                ahead.setdefault(label[q], set()).add(q)
        for atom, to in sorted(ahead.items()):
            to = frozenset(to)
            if to not in seen:
                seen[to] = len(seen)
                todo.append(to)
            edges.append((seen[now], atom, seen[to]))
    finals = {i for s, i in seen.items() if (empty if s == start else s & last)}
    return trim(_minimal(Automaton(atoms, tuple(edges), frozenset({0}), frozenset(finals))))


def _minimal(a: Automaton) -> Automaton:
    group = {s: int(s in a.finals) for s in a.states}
    while True:
        mark = {s: (group[s], tuple(sorted((x, group[t]) for f, x, t in a.edges if f == s))) for s in group}
        names = {m: i for i, m in enumerate(sorted(set(mark.values())))}
        new = {s: names[mark[s]] for s in group}
        if len(set(new.values())) == len(set(group.values())):
            break
        group = new
    edges = tuple(sorted({(new[f], x, new[t]) for f, x, t in a.edges}))
    return Automaton(a.atoms, edges, frozenset(new[s] for s in a.starts), frozenset(new[s] for s in a.finals))


def trim(a: Automaton) -> Automaton:
    """Without states that can't be reached or from which no final state can."""
    def closure(start, pairs):
        seen, todo = set(start), list(start)
        while todo:
            s = todo.pop()
            for x, y in pairs:
                if x == s and y not in seen:
                    seen.add(y)
                    todo.append(y)
        return seen

    live = closure(a.starts, [(f, t) for f, _, t in a.edges]) & closure(a.finals, [(t, f) for f, _, t in a.edges])
    names = {s: i for i, s in enumerate(sorted(live, key=lambda s: (s not in a.starts, s)))}
    edges = tuple(sorted((names[f], x, names[t]) for f, x, t in a.edges if f in live and t in live))
    return replace(a, edges=edges, starts=frozenset(names[s] for s in a.starts if s in live), finals=frozenset(names[s] for s in a.finals if s in live))
