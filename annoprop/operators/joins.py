"""Joins of annotated relations; attribute names must differ, but for semi- and anti-joins."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann, empty_set
from annoprop.plans import merge

AR = AnnotatedRelation


def prefixed(rel: AR, prefix: str) -> AR:
    """The relation under names of its own, as a self-join needs."""
    return AR(rel.df.select(*[F.col(c).alias(prefix + c) for c in rel.columns()]), tuple(prefix + a for a in rel.attrs), tuple(prefix + k for k in rel.key), rel.name)


def _on(on: Sequence[tuple[str, str]] | Column) -> Column:
    if isinstance(on, Column):
        return on
    out = None
    for a, b in on:
        c = F.col(a) == F.col(b)
        out = c if out is None else out & c
    return out


def join(left: AR, right: AR, on: Sequence[tuple[str, str]] | Column, how: str = "inner", hint: str | None = None) -> AR:
    """Inner and outer joins copy cells of both sides; cells padded by an outer join carry nothing.

    Semi- and anti-joins copy the left side's. ``hint``: broadcast,
    shuffle_hash or merge, where the caller knows the side's size.
    """
    r = right.df.select(*right.columns())
    if hint:
        r = r.hint(hint)
    df = left.df.select(*left.columns()).join(r, _on(on), how)
    if how in ("left_semi", "left_anti"):
        return AR(df, left.attrs, left.key, left.name)
    attrs = (*left.attrs, *right.attrs)
    if how != "inner":
        df = df.withColumns({ann(a): F.coalesce(ann(a), empty_set()) for a in attrs})
    return AR(df.select(*[c for a in attrs for c in (a, ann(a))]), attrs, (*left.key, *right.key) if how == "inner" else (), f"{left.name}_{right.name}")


def cross(left: AR, right: AR) -> AR:
    attrs = (*left.attrs, *right.attrs)
    return AR(left.df.select(*left.columns()).crossJoin(right.df.select(*right.columns())), attrs, (), f"{left.name}_{right.name}")


def range_join(points: AR, ranges: AR, at: str, lo: str, hi: str, width: float) -> AR:
    """Pairs with lo <= at < hi, met in buckets of ``width`` instead of a nested loop."""
    p = points.df.withColumn("_bucket", F.floor(F.col(at) / width))
    r = ranges.df.filter(F.col(lo) < F.col(hi)).withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    df = p.join(r, "_bucket").filter((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi)))
    attrs = (*points.attrs, *ranges.attrs)
    return AR(df.select(*[c for a in attrs for c in (a, ann(a))]), attrs, (), f"{points.name}_{ranges.name}")


def asof(left: AR, right: AR, by: tuple[str, str], at: tuple[str, str]) -> AR:
    """Each left row with the latest right row of its key that isn't later.

    Both sides stand in one sorted line per key; a right row is handed down to
    the left rows after it. Left rows without one get nulls that carry nothing.
    """
    rows: DataFrame = left.df.select(F.col(by[0]).alias("_by"), F.col(at[0]).alias("_at"), F.lit(1).alias("_side"), F.struct(*left.columns()).alias("_l"), F.lit(None).alias("_r"))
    other = right.df.select(F.col(by[1]).alias("_by"), F.col(at[1]).alias("_at"), F.lit(0).alias("_side"), F.lit(None).alias("_l"), F.struct(*right.columns()).alias("_r"))
    line = Window.partitionBy("_by").orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    met = rows.unionByName(other).withColumn("_m", F.last("_r", ignorenulls=True).over(line)).filter("_side = 1")
    out = [F.col(f"_l.{c}").alias(c) for c in left.columns()]
    for a in right.attrs:
        out += [F.col(f"_m.{a}").alias(a), F.coalesce(F.col(f"_m.{ann(a)}"), empty_set()).alias(ann(a))]
    return AR(met.select(*out), (*left.attrs, *right.attrs), left.key, f"{left.name}_{right.name}")


def semi_carrying(left: AR, right: AR, on: Sequence[tuple[str, str]], routes: dict[str, str]) -> AR:
    """A semi-join whose right side still gives sets: ``routes`` sends right attributes to left outputs."""
    both = join(left, right, on)
    df = both.df.withColumns({ann(o): F.array_union(ann(o), ann(r)) for r, o in routes.items()})
    return AR(merge.hash_merge(df, left.attrs), left.attrs, left.key, left.name)
