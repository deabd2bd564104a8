"""Carrying from everywhere without the basis' joins.

An auxiliary query gives an output value the sets of all cells of one attribute
that hold the value. So the tuples are one plain DISTINCT query, and the sets
depend on (output, value) only: each comes from value indexes. Where every
attribute behind an output is its relation's key, a value stands in one row of
each, the one that the tuple was made from: such an output keeps its own cells'
sets and needs no index.

Indexes stay long, one row for each value and annotation, so a value that a
third of all cells hold is never one row; only :meth:`Factored.materialized`
and :meth:`Factored.dictionary` gather sets.

Null outputs meet nothing by equality; their sets are the representative's.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop.lang.ast import AttrRef, Const, Fragment
from annoprop.logic.equality import classes
from annoprop.logic.minimize import core_fragment
from annoprop.model import Catalog, ann, empty_set
from annoprop.plans import body, fused, merge
from annoprop.schemes import default_all


@dataclass(frozen=True)
class Factored:
    """Tuples once, with the sets of the outputs in ``own``; for each other output rows (value, ann).

    Index rows may repeat; whatever reads them counts each once.
    """

    tuples: DataFrame
    indexes: dict[str, DataFrame]
    outs: tuple[str, ...]
    own: tuple[str, ...] = ()
    null_rows: DataFrame | None = None

    def dictionary(self, out: str) -> DataFrame:
        """(value, anns): an output's index with each value's set in one row."""
        return self.indexes[out].groupBy("value").agg(F.array_sort(F.collect_set("ann")).alias("anns"))

    def materialized(self) -> DataFrame:
        """Every tuple with its sets."""
        rows = self.tuples
        for o in self.indexes:
            index = self.dictionary(o).select(F.col("value").alias(f"_{o}"), F.col("anns").alias(ann(o)))
            rows = rows.join(index, F.col(o) == F.col(f"_{o}"), "left").drop(f"_{o}")
        rows = rows.select(*[c for o in self.outs for c in (F.col(o), F.coalesce(ann(o), empty_set()).alias(ann(o)))])
        if self.null_rows is None:
            return rows
        # null cells have no entry in any index
        nulls = self.null_rows.withColumnsRenamed({c: f"_r_{c}" for c in self.null_rows.columns})
        same = reduce(lambda a, b: a & b, (F.col(o).eqNullSafe(F.col(f"_r_{o}")) for o in self.outs))
        both = rows.join(nulls, same, "left")
        return both.select(*[c for o in self.outs for c in (F.col(o), F.when(F.col(o).isNull(), F.coalesce(f"_r_{ann(o)}", empty_set())).otherwise(F.col(ann(o))).alias(ann(o)))])

    def counted(self) -> DataFrame:
        """Every tuple with the sizes of its sets (n_<output>); no set is gathered."""
        rows = self.tuples
        for o, index in self.indexes.items():
            sizes = index.groupBy("value").agg(F.count_distinct("ann").alias(f"n_{o}")).withColumnRenamed("value", f"_{o}")
            rows = rows.join(sizes, F.col(o) == F.col(f"_{o}"), "left").drop(f"_{o}")
        return rows.select(*self.outs, *[(F.size(ann(o)).cast("long") if o in self.own else F.coalesce(f"n_{o}", F.lit(0).cast("long"))).alias(f"n_{o}") for o in self.outs])

    def parts(self) -> dict[str, DataFrame]:
        """What the answer consists of: ``tuples``, and each index with its rows once."""
        return {"tuples": self.tuples} | {o: index.distinct() for o, index in self.indexes.items()} | ({} if self.null_rows is None else {"nulls": self.null_rows})

    def save(self, path: str) -> None:
        """Tuples, and indexes in long form."""
        parts = self.parts()
        parts.pop("tuples").write.mode("overwrite").parquet(f"{path}/tuples")
        if (nulls := parts.pop("nulls", None)) is not None:
            nulls.write.mode("overwrite").parquet(f"{path}/nulls")
        for o, index in parts.items():
            index.write.mode("overwrite").parquet(f"{path}/sets/{o}")


def read(spark: SparkSession, path: str, outs: tuple[str, ...], own: tuple[str, ...] = (), nulls: bool = False) -> Factored:
    """What :meth:`Factored.save` wrote."""
    indexes = {o: spark.read.parquet(f"{path}/sets/{o}") for o in outs if o not in own}
    return Factored(spark.read.parquet(f"{path}/tuples"), indexes, outs, own, spark.read.parquet(f"{path}/nulls") if nulls else None)


def run(f: Fragment, catalog: Catalog, minimize: bool = True, prefilter: bool | None = None) -> Factored:
    """``prefilter``: indexes keep only values that the result holds.

    That reads the result once more for each index, so by default it is done
    where conditions beside the joins make the result small.
    """
    attrs = {r: catalog.attrs(r) for _, r in f.from_}
    pairs = default_all.triples(f)
    lean = core_fragment(f, attrs) if minimize else f
    own = {o: sources for o in f.outs if (sources := _keyed(lean, o, pairs[o], catalog))}
    rows = body.build(lean, catalog, [s for sources in own.values() for s in sources], semi=True)
    rows = rows.select(*[F.col(body.value(r)).alias(o) for r, o in lean.select], *[F.array_sort(F.array_distinct(fused.united(s))).alias(ann(o)) for o, s in own.items()])
    tuples = rows if body.key_covered(lean, catalog) else rows.distinct()
    if prefilter is None:
        prefilter = bool(f.others) or any(isinstance(e.right, Const) for e in f.equalities)
    indexes = {}
    for o in f.outs:
        if o in own:
            continue
        parts = [catalog[rel].df.select(F.col(a).alias("value"), F.explode(ann(a)).alias("ann")).filter("value is not null") for rel, a in pairs[o]]
        cells = reduce(DataFrame.unionByName, parts)
        indexes[o] = cells.join(tuples.select(F.col(o).alias("value")).distinct(), "value", "left_semi") if prefilter else cells
    null_rows = None
    if nullable := [o for r, o in f.select if not never_null(r, f, catalog)]:
        rep = default_all.representative(f)
        some = reduce(lambda a, b: a | b, (F.col(o).isNull() for o in nullable))
        null_rows = merge.hash_merge(fused.emitted(rep, catalog, semi=False).filter(some), f.outs)
    return Factored(tuples, indexes, f.outs, tuple(own), null_rows)


def _keyed(f: Fragment, out: str, pairs: list[tuple[str, str]], catalog: Catalog) -> list[AttrRef]:
    """The class behind an output if each member is the whole key of its relation; else nothing."""
    members = sorted(classes(f)[f.source(out)])
    found = [(f.relation_of[x.var], x.attr) for x in members]
    if set(found) != set(pairs) or any(catalog.key(rel) != (a,) for rel, a in found):
        return []
    return members


def never_null(r: AttrRef, f: Fragment, catalog: Catalog) -> bool:
    """An equality rules nulls out; so does a declaration."""
    met = classes(f)[r]
    compared = len(met) > 1 or any(isinstance(e.right, Const) and e.left in met for e in f.equalities)
    return compared or r.attr in catalog.not_null[f.relation_of[r.var]]
