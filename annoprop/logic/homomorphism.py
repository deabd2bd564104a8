"""Mappings between conjunctive queries, and what they decide."""

from __future__ import annotations

from collections.abc import Iterator

from annoprop.logic.cq import ConjunctiveQuery, Term


def extend(h: dict[Term, Term], terms: tuple[Term, ...], images: tuple[Term, ...]) -> dict[Term, Term] | None:
    """``h`` with terms sent to images; None where that is impossible."""
    if len(terms) != len(images):
        return None
    out = dict(h)
    for t, i in zip(terms, images):
        if isinstance(t, tuple):
            if t != i:
                return None
        elif out.setdefault(t, i) != i:
            return None
    return out


def all_from(a: ConjunctiveQuery, b: ConjunctiveQuery, start: dict[Term, Term] | None = None) -> Iterator[tuple[dict[Term, Term], tuple[int, ...]]]:
    """Homomorphisms from ``a`` to ``b``, head to head, each with the subgoals hit."""
    first = extend(start or {}, a.head, b.head)
    if first is None:
        return

    def search(k: int, h: dict[Term, Term], hit: tuple[int, ...]) -> Iterator[tuple[dict[Term, Term], tuple[int, ...]]]:
        if k == len(a.body):
            yield h, hit
            return
        goal = a.body[k]
        for p, other in enumerate(b.body):
            if other.relation == goal.relation:
                more = extend(h, goal.terms, other.terms)
                if more is not None:
                    yield from search(k + 1, more, (*hit, p))

    yield from search(0, first, ())


def find(a: ConjunctiveQuery, b: ConjunctiveQuery) -> dict[Term, Term] | None:
    return next((h for h, _ in all_from(a, b)), None)


def contained(a: ConjunctiveQuery, b: ConjunctiveQuery) -> bool:
    """Whether ``a`` returns no tuple that ``b`` doesn't, on any database."""
    return find(b, a) is not None


def equivalent(a: ConjunctiveQuery, b: ConjunctiveQuery) -> bool:
    return contained(a, b) and contained(b, a)


def isomorphic(a: ConjunctiveQuery, b: ConjunctiveQuery) -> bool:
    """Equal up to names: equivalence where multiplicities count."""
    if len(a.body) != len(b.body):
        return False
    for h, hit in all_from(a, b):
        if len(set(hit)) == len(hit) and len(set(h.values())) == len(h):
            return True
    return False
