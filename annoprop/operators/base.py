"""Operators on one annotated relation.

Copied cells keep their sets, computed cells carry nothing. Every operator
returns a relation lazily.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann, empty_set
from annoprop.plans import merge

AR = AnnotatedRelation


def _make(df: DataFrame, attrs: Sequence[str], rel: AR, key: tuple[str, ...] = ()) -> AR:
    return AR(df.select(*[c for a in attrs for c in (a, ann(a))]), tuple(attrs), key, rel.name)


def select(rel: AR, **outs: str) -> AR:
    """``select(rel, out="attr")``: copied cells under new names."""
    return AR(rel.df.select(*[c for o, a in outs.items() for c in (F.col(a).alias(o), F.col(ann(a)).alias(ann(o)))]), tuple(outs), (), rel.name)


def keep(rel: AR, *attrs: str) -> AR:
    return _make(rel.df, attrs, rel, rel.key if set(rel.key) <= set(attrs) else ())


def drop(rel: AR, *attrs: str) -> AR:
    return keep(rel, *[a for a in rel.attrs if a not in attrs])


def with_column(rel: AR, out: str, expr: Column) -> AR:
    """A computed cell."""
    attrs = rel.attrs if out in rel.attrs else (*rel.attrs, out)
    return _make(rel.df.withColumns({out: expr, ann(out): empty_set()}), attrs, rel, rel.key)


def cast(rel: AR, attr: str, kind: str) -> AR:
    """Widening keeps the cell; any other cast computes a new one."""
    order = ["tinyint", "smallint", "int", "bigint"]
    now = rel.df.schema[attr].dataType.simpleString()
    wider = now == kind or now in order and (kind in order and order.index(kind) >= order.index(now) or kind == "double" and now != "bigint") or (now, kind) == ("float", "double")
    changed = {attr: F.col(attr).cast(kind)} | ({} if wider else {ann(attr): empty_set()})
    return _make(rel.df.withColumns(changed), rel.attrs, rel, rel.key if wider else ())


def carry(rel: AR, routes: dict[str, Sequence[str]]) -> AR:
    """Each output's set becomes the union of the sets of the attributes listed for it; others are empty."""
    sets = {ann(a): reduce(F.array_union, (F.col(ann(s)) for s in routes[a])) if routes.get(a) else empty_set() for a in rel.attrs}
    return _make(rel.df.withColumns(sets), rel.attrs, rel, rel.key)


def choose(rel: AR, out: str, branches: Sequence[tuple[Column | None, str]]) -> AR:
    """The first branch that holds gives value and set; a condition of None always holds."""
    cells = [(c, F.struct(F.col(a).alias("v"), F.col(ann(a)).alias("s"))) for c, a in branches]
    first = None
    for c, cell in cells:
        if c is None:
            first = cell if first is None else first.otherwise(cell)
            break
        first = F.when(c, cell) if first is None else first.when(c, cell)
    df = rel.df.withColumn("_cell", first).withColumns({out: F.col("_cell.v"), ann(out): F.coalesce("_cell.s", empty_set())})
    return _make(df, rel.attrs if out in rel.attrs else (*rel.attrs, out), rel, rel.key)


def coalesce(rel: AR, out: str, *attrs: str) -> AR:
    return choose(rel, out, [(F.col(a).isNotNull(), a) for a in attrs])


def where(rel: AR, condition: Column | str) -> AR:
    return _make(rel.df.filter(condition), rel.attrs, rel, rel.key)


def where_annotated(rel: AR, attr: str, like: str) -> AR:
    """Rows whose cell carries an annotation that matches a pattern."""
    return where(rel, F.exists(ann(attr), lambda x: x.rlike(like)))


def sample(rel: AR, fraction: float, seed: int) -> AR:
    return _make(rel.df.sample(fraction=fraction, seed=seed), rel.attrs, rel, rel.key)


def sample_by_key(rel: AR, fraction: float, seed: int) -> AR:
    """About that share of the rows, told by a hash of the key: the same rows on every run and engine."""
    if not rel.key:
        raise ValueError("a relation without a key can't be sampled by it")
    text = F.concat(F.concat_ws("-", *[F.col(k).cast("string") for k in rel.key]), F.lit(f"/{seed}"))
    bound = f"{min(round(fraction * (1 << 32)), (1 << 32) - 1):08x}"
    return where(rel, F.lit(fraction >= 1) | (F.substring(F.md5(text.cast("binary")), 1, 8) < bound))


def distinct(rel: AR, *attrs: str) -> AR:
    """Equal tuples become one, their sets united."""
    outs = attrs or rel.attrs
    return AR(merge.hash_merge(rel.df, tuple(outs)), tuple(outs), (), rel.name)


def order_by(rel: AR, *attrs: str, ascending: bool = True) -> AR:
    return _make(rel.df.orderBy(*attrs, ascending=ascending), rel.attrs, rel, rel.key)


def sort_in_partitions(rel: AR, *attrs: str) -> AR:
    return _make(rel.df.repartition(*attrs).sortWithinPartitions(*attrs), rel.attrs, rel, rel.key)


def limit(rel: AR, n: int, offset: int = 0) -> AR:
    """Sets are whole already: a limit never comes before a merge."""
    return _make((rel.df.offset(offset) if offset else rel.df).limit(n), rel.attrs, rel, rel.key)


def top_k(rel: AR, k: int, *by: Column) -> AR:
    return _make(rel.df.orderBy(*by).limit(k), rel.attrs, rel, rel.key)


def explode_annotations(rel: AR) -> DataFrame:
    """(attributes, attr, ann): a row for each annotation."""
    return merge.long_merge(rel.df, rel.attrs)


def annotate(rel: AR, predicate: Column | str, attr: str, text: str) -> AR:
    p = F.expr(predicate) if isinstance(predicate, str) else predicate
    return _make(rel.df.withColumn(ann(attr), F.when(p, F.array_union(ann(attr), F.array(F.lit(text)))).otherwise(F.col(ann(attr)))), rel.attrs, rel, rel.key)


def unannotate(rel: AR, predicate: Column | str, attr: str, text: str) -> AR:
    p = F.expr(predicate) if isinstance(predicate, str) else predicate
    return _make(rel.df.withColumn(ann(attr), F.when(p, F.array_except(ann(attr), F.array(F.lit(text)))).otherwise(F.col(ann(attr)))), rel.attrs, rel, rel.key)


def with_bodies(rel: AR, attr: str, catalog: DataFrame) -> DataFrame:
    """Rows (attributes, ann_id, body ...) of one attribute's annotations."""
    long = rel.df.select(*rel.attrs, F.explode(ann(attr)).alias("ann_id"))
    return long.join(catalog, "ann_id", "left")


def transform_values(rel: AR, functions: dict[str, Callable[[Column], Column]]) -> AR:
    """Computed cells in place: string, date, number or JSON functions of built-in kinds."""
    for a, f in functions.items():
        rel = with_column(rel, a, f(F.col(a)))
    return rel
