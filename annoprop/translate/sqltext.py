"""SQL text over naive storage: relation ``r`` has a column ``a__ann`` beside each ``a``."""

from __future__ import annotations

import uuid
from collections.abc import Mapping

from pyspark.sql import DataFrame

from annoprop.lang.ast import Const, Equal, Query, Scheme, fragments
from annoprop.model import Catalog, ann
from annoprop.schemes import default_all
from annoprop.sources import naive
from annoprop.translate.bins import SpjPlan, all_rounds


def _value(v: object) -> str:
    if isinstance(v, str):
        return "'" + v.replace("'", "''") + "'"
    return "NULL" if v is None else str(v)


def spj(plan: SpjPlan, tables: Mapping[str, str] | None = None) -> str:
    """``tables`` names the relations' tables where they have other names."""
    f, tables = plan.fragment, tables or {}
    sets = dict(plan.sets)
    items = []
    for r, o in f.select:
        items.append(f"{r} AS {o}")
        s = sets[o]
        items.append(f"{s.var}.{ann(s.attr)} AS {ann(o)}" if s else f"CAST(NULL AS STRING) AS {ann(o)}")
    conditions = [f"{c.left} = {_value(c.right.value) if isinstance(c.right, Const) else c.right}" if isinstance(c, Equal) else f"({c.sql})" for c in f.where]
    return "SELECT DISTINCT " + ", ".join(items) + " FROM " + ", ".join(f"{tables.get(rel, rel)} {v}" for v, rel in f.from_) + (" WHERE " + " AND ".join(conditions) if conditions else "")


def to_sql(q: Query, optimized: bool = True, tables: Mapping[str, str] | None = None) -> str:
    """One statement whose rows, sorted by the outputs, a single pass can merge."""
    members = [m for f in fragments(q) for m in (default_all.basis(f, optimized) if f.scheme is Scheme.DEFAULT_ALL else (f,))]
    body = " UNION ".join(spj(p, tables) for p in all_rounds(members))
    return f"SELECT * FROM ({body}) AS parts ORDER BY " + ", ".join(q.outs)


def execute(q: Query, catalog: Catalog, packing: str = "zip", optimized: bool = True) -> DataFrame:
    """The statement run by Spark over views of the relations in naive storage, which go once it is analysed."""
    names = {rel: f"naive_{rel}_{uuid.uuid4().hex}" for f in fragments(q) for _, rel in f.from_}
    for rel, name in names.items():
        naive.encode(catalog[rel], packing).createTempView(name)
    try:
        return catalog.spark.sql(to_sql(q, optimized, names))
    finally:
        for name in names.values():
            catalog.spark.catalog.dropTempView(name)
