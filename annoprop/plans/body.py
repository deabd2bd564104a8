"""A fragment's joins and conditions as a DataFrame.

Each variable brings only the attributes and companions that are asked for,
under names of its own, so that pruning and pushed filters reach the files.
"""

from __future__ import annotations

import re
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.lang.ast import AttrRef, Const, Equal, Fragment
from annoprop.logic.equality import classes, constant_of
from annoprop.model import Catalog, ann


def value(r: AttrRef) -> str:
    return f"{r.var}__dot__{r.attr}"


def companion(r: AttrRef) -> str:
    return ann(value(r))


def needed(f: Fragment, extra: Iterable[AttrRef] = ()) -> dict[str, set[str]]:
    used: dict[str, set[str]] = {v: set() for v, _ in f.from_}
    refs = [r for r, _ in f.select] + list(extra)
    for c in f.where:
        refs += [c.left] + ([c.right] if isinstance(c.right, AttrRef) else []) if isinstance(c, Equal) else list(c.refs)
    for r in refs:
        used[r.var].add(r.attr)
    return used


def sql_of(text: str, refs: Iterable[AttrRef]) -> str:
    """Condition text with attributes under their columns' names."""
    for r in sorted(refs, key=lambda r: -len(str(r))):
        text = re.sub(rf"\b{re.escape(r.var)}\.{re.escape(r.attr)}\b(?!\w)", f"`{value(r)}`", text)
    return text


def scan(f: Fragment, var: str, attrs: set[str], sets: set[str], catalog: Catalog) -> DataFrame:
    rel = catalog[f.relation_of[var]]
    columns = [F.col(a).alias(value(AttrRef(var, a))) for a in sorted(attrs)] + [F.col(ann(a)).alias(companion(AttrRef(var, a))) for a in sorted(sets)]
    if not columns:
        columns = [F.lit(1).alias(f"{var}__dot__")]
    return rel.df.select(*columns)


def build(f: Fragment, catalog: Catalog, sets: Iterable[AttrRef] = (), semi: bool = False, frames: dict[str, DataFrame] | None = None) -> DataFrame:
    """The joined rows, with values of all attributes used and companions of ``sets``.

    ``semi``: variables that give nothing and meet a single other variable
    become semi-joins; right where results are sets. ``frames`` replaces
    relations by other DataFrames of the same columns.
    """
    wanted: dict[str, set[str]] = {v: set() for v, _ in f.from_}
    for r in sets:
        wanted[r.var].add(r.attr)
    used = needed(f)
    constants = constant_of(f)
    parts: dict[str, DataFrame] = {}
    for v, relation in f.from_:
        if frames and relation in frames:
            cols = [F.col(a).alias(value(AttrRef(v, a))) for a in sorted(used[v])] + [F.col(ann(a)).alias(companion(AttrRef(v, a))) for a in sorted(wanted[v])]
            df = frames[relation].select(*(cols or [F.lit(1).alias(f"{v}__dot__")]))
        else:
            df = scan(f, v, used[v], wanted[v], catalog)
        for r, c in constants.items():
            if r.var == v and r.attr in used[v]:
                df = df.filter(F.col(value(r)) == F.lit(c))
        parts[v] = df
    # conditions inside one variable, and what the classes imply between two
    pairs: dict[tuple[str, str], list[Column]] = {}
    for e in f.equalities:
        if isinstance(e.right, Const):
            continue
        a, b = e.left, e.right
        if a.var == b.var:
            parts[a.var] = parts[a.var].filter(F.col(value(a)) == F.col(value(b)))
        else:
            pairs.setdefault((a.var, b.var), []).append(F.col(value(a)) == F.col(value(b)))
    local, across = [], []
    for o in f.others:
        (local if len({r.var for r in o.refs}) == 1 else across).append(o)
    for o in local:
        v = o.refs[0].var
        parts[v] = parts[v].filter(sql_of(o.sql, o.refs))
    ears = _ears(f, wanted, [{r.var for r in o.refs} for o in across]) if semi else []
    order = [v for v, _ in f.from_ if v not in ears]
    done = [order.pop(0)]
    df = parts[done[0]]

    def on(v: str, others: list[str]) -> list[Column]:
        return [c for (a, b), cs in pairs.items() for c in cs if (a == v and b in others) or (b == v and a in others)]

    while order:
        v = next((x for x in order if on(x, done)), order[0])
        conditions = on(v, done)
        df = df.join(parts[v], _all(conditions)) if conditions else df.crossJoin(parts[v])
        done.append(v)
        order.remove(v)
    for v in ears:
        df = df.join(parts[v], _all(on(v, done)), "left_semi")
    for o in across:
        df = df.filter(sql_of(o.sql, o.refs))
    return df


def _all(conditions: list[Column]) -> Column:
    out = conditions[0]
    for c in conditions[1:]:
        out = out & c
    return out


def _ears(f: Fragment, wanted: dict[str, set[str]], across: list[set[str]]) -> list[str]:
    """Variables, last joined first, whose part can be a semi-join after all others."""
    left = [v for v, _ in f.from_]
    gives = {r.var for r, _ in f.select} | {v for v, s in wanted.items() if s} | set().union(*across) if across else {r.var for r, _ in f.select} | {v for v, s in wanted.items() if s}
    edges = [(e.left.var, e.right.var) for e in f.equalities if isinstance(e.right, AttrRef) and e.left.var != e.right.var]
    ears: list[str] = []
    # an ear must meet exactly one variable that stays for good
    for v in list(left):
        met = {b if a == v else a for a, b in edges if v in (a, b)}
        if v not in gives and len(met) == 1 and not met & set(ears) and len(left) - len(ears) > 1:
            ears.append(v)
    return ears


def key_covered(f: Fragment, catalog: Catalog) -> bool:
    """Whether the outputs hold a declared key of every relation, so no two rows are equal."""
    found = classes(f)
    given = {x for r, _ in f.select for x in found[r]}
    return all(catalog.key(rel) and all(AttrRef(v, k) in given for k in catalog.key(rel)) for v, rel in f.from_)
