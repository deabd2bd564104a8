"""Subgoals without which a query returns the same tuples."""

from __future__ import annotations

from annoprop.lang.ast import AttrRef, Const, Equal, Fragment
from annoprop.logic import cq
from annoprop.logic.cq import ConjunctiveQuery
from annoprop.logic.equality import classes
from annoprop.logic.homomorphism import equivalent


def core(q: ConjunctiveQuery) -> ConjunctiveQuery:
    """A minimal equivalent query, by dropping subgoals one at a time."""
    k = 0
    while k < len(q.body):
        less = ConjunctiveQuery(q.head, q.body[:k] + q.body[k + 1 :])
        heads = all(isinstance(t, tuple) or less.occurrences(t) for t in q.head)
        if less.body and heads and equivalent(less, q):
            q = less
        else:
            k += 1
    return q


def core_fragment(f: Fragment, attrs: dict[str, tuple[str, ...]]) -> Fragment:
    """``f`` without redundant variables; only for sets carried from everywhere.

    Outputs taken from a dropped variable are taken from an equal attribute of
    one that stays. Fragments with other conditions are left alone, as
    homomorphisms don't see those.
    """
    if f.others:
        return f
    kept = list(f.from_)
    for v, _ in f.from_:
        if len(kept) == 1:
            break
        less = _without(f.with_(from_=tuple(kept)), v)
        if less is not None and equivalent(cq.of(less, attrs), cq.of(f, attrs)):
            kept = list(less.from_)
            f = less
    return f


def _without(f: Fragment, var: str) -> Fragment | None:
    found = classes(f)
    constants = {r: e.right for e in f.equalities if isinstance(e.right, Const) for r in found[e.left]}

    def other(r: AttrRef) -> AttrRef | None:
        if r.var != var:
            return r
        return min((x for x in found[r] if x.var != var), default=None)

    select = tuple((other(r), o) for r, o in f.select)
    if any(r is None for r, _ in select):
        return None
    where: list[Equal] = []
    for group in {g for g in found.values()}:
        rest = sorted(x for x in group if x.var != var)
        where += [Equal(rest[0], x) for x in rest[1:]]
        if rest and rest[0] in constants:
            where.append(Equal(rest[0], constants[rest[0]]))
    return f.with_(select=select, from_=tuple(x for x in f.from_ if x[0] != var), where=tuple(where))
