"""Set operations on relations with the same attributes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, Unsupported
from annoprop.plans import merge

AR = AnnotatedRelation


def union_all(a: AR, b: AR) -> AR:
    return AR(a.df.select(*a.columns()).unionByName(b.df.select(*a.columns())), a.attrs, (), a.name)


def union(a: AR, b: AR) -> AR:
    return AR(merge.hash_merge(union_all(a, b).df, a.attrs), a.attrs, (), a.name)


def _met(a: AR, b: AR, how: str):
    right = b.values().distinct().withColumnsRenamed({x: f"_r_{x}" for x in a.attrs})
    same = reduce(lambda p, q: p & q, (F.col(x).eqNullSafe(F.col(f"_r_{x}")) for x in a.attrs))
    return a.df.select(*a.columns()).join(right, same, how)


def intersect(a: AR, b: AR, both: bool = False) -> AR:
    """Left cells' sets; with ``both`` also those of the right cells, as carrying from everywhere gives."""
    left = AR(merge.hash_merge(_met(a, b, "left_semi"), a.attrs), a.attrs, (), a.name)
    if not both:
        return left
    right = AR(_met(b, a, "left_semi"), b.attrs, (), b.name)
    return union(left, right)


def minus(a: AR, b: AR, everywhere: bool = False) -> AR:
    if everywhere:
        raise Unsupported("negation is outside the queries that can be carried from everywhere")
    return AR(merge.hash_merge(_met(a, b, "left_anti"), a.attrs), a.attrs, (), a.name)


