"""Conjunctive form: shared variables stand for equalities."""

from __future__ import annotations

from dataclasses import dataclass

from annoprop.lang.ast import AttrRef, Const, Fragment
from annoprop.logic.equality import classes

Term = str | tuple[str, object]  # a variable's name, or ("const", value)


@dataclass(frozen=True)
class Subgoal:
    relation: str
    terms: tuple[Term, ...]


@dataclass(frozen=True)
class ConjunctiveQuery:
    head: tuple[Term, ...]
    body: tuple[Subgoal, ...]

    def occurrences(self, term: Term) -> list[tuple[int, int]]:
        """(subgoal, column) at which a term stands."""
        return [(p, j) for p, g in enumerate(self.body) for j, t in enumerate(g.terms) if t == term]

    def sources(self, i: int) -> list[tuple[str, int]]:
        """(relation, column) from which the head's i-th place collects sets."""
        return [(self.body[p].relation, j) for p, j in self.occurrences(self.head[i])]


def of(f: Fragment, attrs: dict[str, tuple[str, ...]]) -> ConjunctiveQuery:
    """The conjunctive form of a fragment; ``attrs`` has each relation's attributes.

    Equalities with constants put the constant in their class's places.
    """
    found = classes(f)
    constants = {}
    for e in f.equalities:
        if isinstance(e.right, Const):
            for r in found[e.left]:
                constants[r] = ("const", e.right.value)
    names: dict[frozenset[AttrRef], str] = {}

    def term(r: AttrRef) -> Term:
        if r in constants:
            return constants[r]
        group = found.get(r, frozenset([r]))
        return names.setdefault(group, f"v{len(names)}")

    body = tuple(Subgoal(rel, tuple(term(AttrRef(v, a)) for a in attrs[rel])) for v, rel in f.from_)
    return ConjunctiveQuery(tuple(term(r) for r, _ in f.select), body)


def parse_cq(text: str) -> ConjunctiveQuery:
    """``q(x, y) :- r(x, z), s(z, y, 5)``; digits are constants."""
    import re

    head, _, body = text.partition(":-")
    atoms = re.findall(r"(\w+)\s*\(([^)]*)\)", body)

    def terms(part: str) -> tuple[Term, ...]:
        return tuple(("const", int(t)) if re.fullmatch(r"-?\d+", t) else t for t in (x.strip() for x in part.split(",")) if t)

    return ConjunctiveQuery(terms(re.search(r"\(([^)]*)\)", head)[1]), tuple(Subgoal(n, terms(ts)) for n, ts in atoms))
