"""Window operators: ranks are computed, moved values bring their sets."""

from __future__ import annotations

from pyspark.sql import Column, WindowSpec
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann, empty_set

AR = AnnotatedRelation
RANKS = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}


def _cell(attr: str) -> Column:
    return F.struct(F.col(attr).alias("v"), F.col(ann(attr)).alias("s"))


def _with(rel: AR, out: str, value: Column, sets: Column) -> AR:
    df = rel.df.withColumns({out: value, ann(out): sets})
    attrs = (*rel.attrs, out)
    return AR(df.select(*[c for a in attrs for c in (a, ann(a))]), attrs, rel.key, rel.name)


def rank(rel: AR, out: str, over: WindowSpec, kind: str = "row_number", n: int = 4) -> AR:
    f = F.ntile(n) if kind == "ntile" else RANKS[kind]()
    return _with(rel, out, f.over(over), empty_set())


def moved(rel: AR, out: str, attr: str, over: WindowSpec, kind: str = "lag", n: int = 1) -> AR:
    """lag, lead, first, last or nth: the set moves with the value."""
    f = {
        "lag": lambda: F.lag(_cell(attr), n), "lead": lambda: F.lead(_cell(attr), n), "first": lambda: F.first(_cell(attr)),
        "last": lambda: F.last(_cell(attr)), "nth": lambda: F.nth_value(_cell(attr), n),
    }[kind]()
    df = rel.df.withColumn("_cell", f.over(over)).withColumns({out: F.col("_cell.v"), ann(out): F.coalesce("_cell.s", empty_set())})
    attrs = (*rel.attrs, out)
    return AR(df.select(*[c for a in attrs for c in (a, ann(a))]), attrs, rel.key, rel.name)


def running(rel: AR, out: str, attr: str, over: WindowSpec, kind: str = "sum") -> AR:
    """sum and avg over the frame of ``over``: computed."""
    f = {"sum": F.sum, "avg": F.avg, "count": F.count}[kind]
    return _with(rel, out, f(attr).over(over), empty_set())


def running_extreme(rel: AR, out: str, attr: str, over: WindowSpec, kind: str = "max") -> AR:
    """min or max over a bounded frame, with the sets of the frame's cells that hold it.

    The frame's cells are collected, so the frame should be short.
    """
    best = (F.max if kind == "max" else F.min)(attr).over(over)
    df = rel.df.withColumn("_frame", F.collect_list(_cell(attr)).over(over)).withColumn(out, best)
    sets = F.array_sort(F.array_distinct(F.flatten(F.transform(F.filter("_frame", lambda c: c["v"] == F.col(out)), lambda c: c["s"]))))
    df = df.withColumn(ann(out), F.coalesce(sets, empty_set()))
    attrs = (*rel.attrs, out)
    return AR(df.select(*[c for a in attrs for c in (a, ann(a))]), attrs, rel.key, rel.name)


def top_k_per(rel: AR, k: int, over: WindowSpec) -> AR:
    df = rel.df.withColumn("_n", F.row_number().over(over)).filter(F.col("_n") <= k)
    return AR(df.select(*rel.columns()), rel.attrs, rel.key, rel.name)
