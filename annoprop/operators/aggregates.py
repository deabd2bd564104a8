"""Aggregates under default carrying.

Counts, sums and averages carry nothing. A minimum or maximum carries the sets
of all cells that hold it. Group keys are copied cells, united in the group.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, Unsupported, ann, empty_set
from annoprop.plans import merge
from annoprop.plans.merge import union_sets

AR = AnnotatedRelation


@dataclass(frozen=True)
class Agg:
    kind: str
    attr: str | None = None
    by: str | None = None


def count() -> Agg:
    return Agg("count")


def sum_(attr: str) -> Agg:
    return Agg("sum", attr)


def avg(attr: str) -> Agg:
    return Agg("avg", attr)


def min_(attr: str) -> Agg:
    return Agg("min", attr)


def max_(attr: str) -> Agg:
    return Agg("max", attr)


def count_distinct(attr: str) -> Agg:
    return Agg("count_distinct", attr)


def approx_distinct(attr: str) -> Agg:
    return Agg("approx_distinct", attr)


def max_by(attr: str, by: str) -> Agg:
    return Agg("max_by", attr, by)


PLAIN = {
    "count": lambda a: F.count(F.lit(1)), "sum": lambda a: F.sum(a.attr), "avg": lambda a: F.avg(a.attr),
    "count_distinct": lambda a: F.countDistinct(a.attr), "approx_distinct": lambda a: F.approx_count_distinct(a.attr),
    "min": lambda a: F.min(a.attr), "max": lambda a: F.max(a.attr),
}


def group(rel: AR, keys: Sequence[str], everywhere: bool = False, carried: Sequence[str] | None = None, **aggs: Agg) -> AR:
    """One row per group: keys, then the aggregates by name.

    ``carried``: the keys whose sets are wanted, all by default; a key's set
    holds what all the group's cells carry, so of large groups it is large
    (:func:`key_sets` gives it as rows). Sets of extremes come from a join back
    on (keys, extreme) of rows that carry anything, so no group is gathered.
    """
    wanted = keys if carried is None else carried
    if everywhere:
        raise Unsupported("whether aggregates can be carried from everywhere is open")
    for a in aggs.values():
        if a.kind not in PLAIN and a.kind != "max_by":
            raise ValueError(f"unknown aggregate {a.kind}")
    made = []
    for name, a in aggs.items():
        if a.kind == "max_by":
            picked = F.max_by(F.struct(F.col(a.attr).alias("v"), F.col(ann(a.attr)).alias("s")), a.by)
            made += [picked["v"].alias(name), F.coalesce(picked["s"], empty_set()).alias(ann(name))]
        else:
            made.append(PLAIN[a.kind](a).alias(name))
    made += [union_sets(ann(k)).alias(ann(k)) for k in keys if k in wanted] or ([] if made else [F.count(F.lit(1)).alias("_n")])
    out = rel.df.groupBy(*keys).agg(*made) if keys else rel.df.agg(*made)
    out = out.withColumns({ann(k): empty_set() for k in keys if k not in wanted})
    for name, a in aggs.items():
        if a.kind in ("min", "max"):
            out = _with_extreme_sets(rel, out, keys, name, a)
        elif a.kind != "max_by":
            out = out.withColumn(ann(name), empty_set())
    attrs = (*keys, *aggs)
    return AR(out.select(*[c for x in attrs for c in (x, ann(x))]), attrs, tuple(keys), rel.name)


def key_sets(rel: AR, keys: Sequence[str], once: bool = True) -> DataFrame:
    """(keys, attr, ann): what the groups' key cells carry, a row for each annotation; no group is gathered."""
    return merge.long_merge(rel.df, tuple(keys), once)


def group_text(rel: AR, keys: Sequence[str], **aggs: Agg) -> DataFrame:
    """``group(...).formatted()`` for groups whose key sets are too large for arrays: they are made as text from rows."""
    heads = group(rel, keys, carried=[], **aggs).formatted().drop(*[f"{k}__anns" for k in keys])
    return merge.long_text(heads, key_sets(rel, keys, once=False), tuple(keys))


def _with_extreme_sets(rel: AR, out: DataFrame, keys: Sequence[str], name: str, a: Agg) -> DataFrame:
    held = rel.df.filter(F.size(ann(a.attr)) > 0).select(*[F.col(k).alias(f"_k_{k}") for k in keys], F.col(a.attr).alias("_x"), F.col(ann(a.attr)).alias("_s"))
    top = out.select(*keys, F.col(name).alias("_top")).alias("t")
    same = F.col("_x") == F.col("_top")
    for k in keys:
        same = same & F.col(f"t.{k}").eqNullSafe(F.col(f"_k_{k}"))
    sets = top.join(held, same).groupBy(*[F.col(f"t.{k}").alias(f"_g_{k}") for k in keys]).agg(union_sets("_s").alias(ann(name)))
    if not keys:
        return out.crossJoin(sets)  # one row each
    on = None
    for k in keys:
        c = F.col(k).eqNullSafe(F.col(f"_g_{k}"))
        on = c if on is None else on & c
    joined = out.join(sets, on, "left").drop(*[f"_g_{k}" for k in keys])
    return joined.withColumn(ann(name), F.coalesce(ann(name), empty_set()))


def having(rel: AR, condition: Column | str) -> AR:
    return AR(rel.df.filter(condition), rel.attrs, rel.key, rel.name)


def grouping(rel: AR, sets: Sequence[Sequence[str]], **aggs: Agg) -> AR:
    """Grouping sets: keys that a set leaves out are null and carry nothing."""
    keys = list(dict.fromkeys(k for s in sets for k in s))
    for a in aggs.values():
        if a.kind not in ("count", "sum", "avg"):
            raise Unsupported("grouping sets take count, sum and avg")
    choice = F.array(*[F.struct(*[F.lit(k in s).alias(k) for k in keys], F.lit(i).alias("_set")) for i, s in enumerate(sets)])
    wide = rel.df.withColumn("_c", F.explode(choice))
    kept = {k: F.when(F.col(f"_c.{k}"), F.col(k)) for k in keys}
    kept_sets = {ann(k): F.when(F.col(f"_c.{k}"), F.col(ann(k))).otherwise(empty_set()) for k in keys}
    flat = wide.select(*[e.alias(k) for k, e in kept.items()], *[e.alias(k) for k, e in kept_sets.items()], F.col("_c._set").alias("_set"), *[F.col(a.attr).alias(f"_v_{n}") for n, a in aggs.items() if a.attr])
    made = [(F.count(F.lit(1)) if a.kind == "count" else PLAIN[a.kind](Agg(a.kind, f"_v_{n}"))).alias(n) for n, a in aggs.items()]
    out = flat.groupBy("_set", *keys).agg(*[union_sets(ann(k)).alias(ann(k)) for k in keys], *made)
    out = out.withColumns({ann(n): empty_set() for n in aggs})
    attrs = (*keys, *aggs)
    return AR(out.select(*[c for x in attrs for c in (x, ann(x))]), attrs, (), rel.name)


def rollup(rel: AR, keys: Sequence[str], **aggs: Agg) -> AR:
    return grouping(rel, [keys[:n] for n in range(len(keys), -1, -1)], **aggs)


def cube(rel: AR, keys: Sequence[str], **aggs: Agg) -> AR:
    return grouping(rel, [[k for i, k in enumerate(keys) if m >> i & 1] for m in range(1 << len(keys))], **aggs)


