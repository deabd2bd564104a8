"""Attributes that a query's conditions make equal."""

from __future__ import annotations

from collections.abc import Mapping

from annoprop.lang.ast import AttrRef, Const, Fragment


def classes(f: Fragment, through_constants: bool = True) -> Mapping[AttrRef, frozenset[AttrRef]]:
    """Each attribute the query mentions, with all attributes equal to it.

    ``through_constants``: attributes equal to one constant are equal.
    """
    parent: dict[object, object] = {}

    def root(x: object) -> object:
        parent.setdefault(x, x)
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for r, _ in f.select:
        root(r)
    for c in f.carries:
        root(c.source)
    for e in f.equalities:
        if isinstance(e.right, Const) and not through_constants:
            root(e.left)
            continue
        a, b = root(e.left), root(e.right)
        if a != b:
            parent[a] = b
    groups: dict[object, set[AttrRef]] = {}
    for x in list(parent):
        if isinstance(x, AttrRef):
            groups.setdefault(root(x), set()).add(x)
    return {r: frozenset(g) for g in groups.values() for r in g}


def constant_of(f: Fragment) -> dict[AttrRef, object]:
    """Constants that classes are equal to."""
    found = classes(f)
    out = {}
    for e in f.equalities:
        if isinstance(e.right, Const):
            for r in found[e.left]:
                out[r] = e.right.value
    return out
