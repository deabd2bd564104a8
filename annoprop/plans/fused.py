"""Custom and default carrying in one join: all sources of an output are united inside the row."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.lang.ast import AttrRef, Fragment
from annoprop.model import Catalog, ann, empty_set
from annoprop.plans import body, estimate, merge
from annoprop.translate.bins import fill


#: Expected rows of a tuple below which they aren't combined before the shuffle, where the query has so many rows at least.
LEAN = 2.0
LEAN_ROWS = 50_000


def united(sources: list[AttrRef]) -> Column:
    if not sources:
        return empty_set()
    return reduce(F.array_union, (F.col(body.companion(s)) for s in sources))


def emitted(f: Fragment, catalog: Catalog, semi: bool = True, frames: dict[str, DataFrame] | None = None) -> DataFrame:
    """One row per binding: outputs and their sets; equal tuples not merged yet."""
    bins = fill(f)
    rows = body.build(f, catalog, [s for b in bins.values() for s in b], semi=semi, frames=frames)
    return rows.select(*[c for r, o in f.select for c in (F.col(body.value(r)).alias(o), united(bins[o]).alias(ann(o)))])


def run(f: Fragment, catalog: Catalog) -> DataFrame:
    """Tuples with their sets, nested.

    Without duplicates to merge there is no shuffle for it. Where all relations
    were measured and few rows are expected for a tuple, most leave as they are.
    """
    rows = emitted(f, catalog)
    if body.key_covered(f, catalog):
        return rows.withColumns({ann(o): F.array_sort(F.array_distinct(ann(o))) for o in f.outs})
    if all(rel in catalog.measured for _, rel in f.from_) and estimate.bindings(f, catalog) >= LEAN_ROWS and estimate.copied_set(f, catalog) < LEAN:
        return merge.lean_merge(rows, f.outs)
    return merge.hash_merge(rows, f.outs)


def run_long(f: Fragment, catalog: Catalog) -> tuple[DataFrame, DataFrame]:
    """(tuples, their sets in long form)."""
    rows = emitted(f, catalog)
    return rows.select(*f.outs).distinct(), merge.long_merge(rows, f.outs)


def run_bag(f: Fragment, catalog: Catalog) -> DataFrame:
    """One row per binding with its own sets; multiplicities stay."""
    return emitted(f, catalog, semi=False).withColumns({ann(o): F.array_sort(F.array_distinct(ann(o))) for o in f.outs})


def plain(f: Fragment, catalog: Catalog, distinct: bool = True) -> DataFrame:
    """The query without annotations."""
    rows = body.build(f, catalog, semi=distinct).select(*[F.col(body.value(r)).alias(o) for r, o in f.select])
    return rows.distinct() if distinct and not body.key_covered(f, catalog) else rows
