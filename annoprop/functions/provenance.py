"""Addresses as annotations: where a result's cells come from, and where a cell went."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.lang.ast import AttrRef, Fragment
from annoprop.model import AnnotatedRelation, Catalog, CellAddress, ann
from annoprop.plans import body
from annoprop.sources import virtual


def address_all(catalog: Catalog) -> Catalog:
    """Every cell of every relation carries its address."""
    out = Catalog(catalog.spark)
    for name, rel in catalog.relations.items():
        out.register(name, virtual.address(rel.values(), name, rel.key), tuple(catalog.not_null[name]))
    return out


def trace_back(result: AnnotatedRelation, predicate: Column | str) -> DataFrame:
    """(attr, relation, row_key, source_attr) of the cells behind the rows that satisfy a predicate."""
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), F.col(ann(a)).alias("s")) for a in result.attrs])
    long = result.df.filter(predicate).select(F.explode(cells).alias("c")).select("c.attr", F.explode("c.s").alias("address")).distinct()
    cell, row = F.substring_index("address", "#", 1), F.substring_index("address", "#", -1)
    return long.select("attr", F.substring_index(cell, ".", 1).alias("relation"), row.alias("row_key"), F.substring_index(cell, ".", -1).alias("source_attr"))


def trace_forward(address: CellAddress | str, result: AnnotatedRelation) -> DataFrame:
    """The result's rows and attributes that a source cell reached."""
    at = F.filter(F.array(*[F.when(F.array_contains(ann(a), str(address)), F.lit(a)) for a in result.attrs]), lambda x: x.isNotNull())
    return result.df.select(*result.attrs, at.alias("reached")).filter(F.size("reached") > 0)


def reverse(f: Fragment, catalog: Catalog, values: dict[str, object]) -> dict[str, DataFrame]:
    """For each variable, the addresses of the source rows that make one output tuple.

    ``catalog`` must carry addresses.
    """
    rows = body.build(f, catalog, _keys(f, catalog))
    for r, o in f.select:
        if o in values:
            rows = rows.filter(F.col(body.value(r)).eqNullSafe(F.lit(values[o])))
    out = {}
    for v, rel in f.from_:
        keys = [r for r in _keys(f, catalog) if r.var == v]
        out[v] = rows.select(*[F.substring_index(F.get(F.col(body.companion(r)), F.lit(0)), "#", -1).alias("row_key") for r in keys]).distinct()
    return out


def _keys(f: Fragment, catalog: Catalog) -> list[AttrRef]:
    return [AttrRef(v, k) for v, rel in f.from_ for k in catalog.key(rel)[:1]]
