"""Annotations that any engine can compute from keys: integer arithmetic only."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann, empty_set

# Factors of up to four key parts and of the attribute's number.
KEY_FACTORS = (7919, 15485, 32452, 49979)
ATTR_FACTOR = 104729

# Keys of the given tables, in the order of the factors.
KEYS = {
    "region": ("r_regionkey",), "nation": ("n_nationkey",), "customer": ("c_custkey",), "supplier": ("s_suppkey",), "part": ("p_partkey",),
    "orders": ("o_orderkey",), "lineitem": ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), "events": ("event_id",),
    "documents": ("doc_id",), "benchmark": ("item_id",), "labels": ("doc_id",), "embeddings": ("vec_id",), "pages": ("page_id",),
    "conversations": ("conv_id", "turn"),
}


def marked(key: tuple[str, ...], i: int, density: int) -> Column:
    """Whether the i-th attribute's cell (from 1) of a row is annotated."""
    total = reduce(lambda a, b: a + b, (F.col(k).cast("long") * f for k, f in zip(key, KEY_FACTORS)), F.lit(i * ATTR_FACTOR).cast("long"))
    return total % 100 < density


def address(relation: str, attr: str, key: tuple[str, ...]) -> Column:
    return F.concat(F.lit(f"{relation}.{attr}#"), F.concat_ws("-", *[F.col(k).cast("string") for k in key]))


def annotate(df: DataFrame, relation: str, key: tuple[str, ...], density: int = 60, per_cell: int = 1) -> AnnotatedRelation:
    """``df`` with ``per_cell`` annotations on about ``density`` percent of its cells."""
    sets = {}
    for i, a in enumerate(df.columns, 1):
        text = address(relation, a, key)
        one = F.array(text) if per_cell == 1 else F.array(*[F.concat(text, F.lit(f".{m}")) for m in range(per_cell)])
        sets[ann(a)] = F.when(marked(key, i, density), one).otherwise(empty_set())
    return AnnotatedRelation(df.withColumns(sets), tuple(df.columns), tuple(key), relation)
