"""Sizes of a query's answer before it runs, from the catalog's statistics.

Rows of a join are the product of its relations' rows, divided by the larger
number of values for each equality, as if values were spread evenly and the
smaller side's were among the larger side's.
"""

from __future__ import annotations

from annoprop.lang.ast import AttrRef, Const, Fragment
from annoprop.model import Catalog
from annoprop.schemes import default_all


def values(r: AttrRef, f: Fragment, catalog: Catalog) -> int:
    return max(1, catalog.stats(f.relation_of[r.var]).values[r.attr])


def bindings(f: Fragment, catalog: Catalog) -> float:
    """Rows before equal tuples merge; conditions other than equalities count as always true."""
    rows = 1.0
    for _, relation in f.from_:
        rows *= catalog.stats(relation).rows
    for e in f.equalities:
        sides = [values(e.left, f, catalog)] + ([] if isinstance(e.right, Const) else [values(e.right, f, catalog)])
        rows /= max(sides)
    return rows


def tuples(f: Fragment, catalog: Catalog) -> float:
    """Rows of the answer: at most one for each combination of the outputs' values."""
    combinations = 1.0
    for r, _ in f.select:
        combinations *= values(r, f, catalog)
    return min(combinations, bindings(f, catalog))


def copied_set(f: Fragment, catalog: Catalog) -> float:
    """Mean size of a cell's set where each binding gives one: bindings that make one tuple."""
    return bindings(f, catalog) / max(1.0, tuples(f, catalog))


def everywhere_set(f: Fragment, catalog: Catalog) -> float:
    """Mean size of the largest output's sets when carried from everywhere: cells that hold one value."""
    return max(sum(catalog.stats(rel).multiplicity(a) for rel, a in pairs) for pairs in default_all.triples(f).values())


def fan_out(f: Fragment, catalog: Catalog) -> float:
    """Rows of an auxiliary for each row of the query, at worst."""
    return max(catalog.stats(rel).multiplicity(a) for pairs in default_all.triples(f).values() for rel, a in pairs)
