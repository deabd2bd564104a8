"""Checks of a query against a catalog before anything is planned."""

from __future__ import annotations

from annoprop.lang.ast import AttrRef, Const, Equal, Fragment, Query, Scheme, fragments
from annoprop.model import Catalog, Unsupported


class Invalid(ValueError):
    """A query that doesn't fit the catalog or the language."""


def _numeric(kind: str) -> bool:
    return kind in ("tinyint", "smallint", "int", "bigint", "float", "double") or kind.startswith("decimal")


def check(q: Query, catalog: Catalog, bag: bool = False, strict: bool = True) -> None:
    """Raise Invalid or Unsupported; ``strict`` refuses what isn't proven complete."""
    outs = None
    for f in fragments(q):
        check_fragment(f, catalog, bag, strict)
        if outs is not None and f.outs != outs:
            raise Invalid("fragments of a union must name the same outputs in the same order")
        outs = f.outs


def check_fragment(f: Fragment, catalog: Catalog, bag: bool, strict: bool) -> None:
    variables = [v for v, _ in f.from_]
    if len(set(variables)) < len(variables):
        raise Invalid("a variable is declared twice")
    if not f.select:
        raise Invalid("nothing is selected")
    if len(set(f.outs)) < len(f.outs):
        raise Invalid("an output name is used twice")
    for v, relation in f.from_:
        if relation not in catalog:
            raise Invalid(f"unknown relation {relation}")

    def known(r: AttrRef) -> str:
        if r.var not in f.relation_of:
            raise Invalid(f"unknown variable {r.var}")
        rel = catalog[f.relation_of[r.var]]
        if r.attr not in rel.attrs:
            raise Invalid(f"{f.relation_of[r.var]} has no attribute {r.attr}")
        return rel.df.schema[r.attr].dataType.simpleString()

    for r, _ in f.select:
        if known(r).startswith("map") and not bag:
            raise Invalid(f"{r} is a map, which can't be told apart as a whole")
    for c in f.where:
        if isinstance(c, Equal):
            a = known(c.left)
            if not isinstance(c.right, Const):
                b = known(c.right)
                if a != b and not (_numeric(a) and _numeric(b)):
                    raise Invalid(f"{c.left} is {a}, {c.right} is {b}")
        else:
            for r in c.refs:
                known(r)
    for c in f.carries:
        known(c.source)
        if c.out not in f.outs:
            raise Invalid(f"{c.out} is no output")
    if not f.distinct and not bag:
        raise Invalid("DISTINCT is needed where results are sets")
    if f.scheme is Scheme.DEFAULT_ALL and f.others and strict:
        raise Unsupported("carrying from everywhere is proven for equalities only; strict=False keeps it, without that proof")
