"""What the annotations of a result say about it."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from annoprop.model import AnnotatedRelation, AnnotationCatalog, ann

HOW = {"max": F.max, "min": F.min, "mean": F.avg, "all": lambda c: F.array_sort(F.collect_set(c))}


def summarize(rel: AnnotatedRelation, attr: str, catalog: AnnotationCatalog, how: str = "max") -> DataFrame:
    """Per tuple: its attributes and the levels its cell carries, put together."""
    long = rel.df.select(*rel.attrs, F.explode(ann(attr)).alias("ann_id"))
    return long.join(catalog.df.select("ann_id", "level"), "ann_id").groupBy(*rel.attrs).agg(HOW[how]("level").alias("level"))


def only(rel: AnnotatedRelation, like: str) -> AnnotatedRelation:
    """Annotations that match a pattern stay, as of a trusted source."""
    return AnnotatedRelation(rel.df.withColumns({ann(a): F.filter(ann(a), lambda x: x.rlike(like)) for a in rel.attrs}), rel.attrs, rel.key, rel.name)


def only_by(rel: AnnotatedRelation, attr: str, catalog: AnnotationCatalog, author: str | None = None, kind: str | None = None) -> DataFrame:
    """(attributes, ann): one attribute's annotations by author or kind."""
    rows = catalog.df
    if author is not None:
        rows = rows.filter(F.col("author") == author)
    if kind is not None:
        rows = rows.filter(F.col("kind") == kind)
    long = rel.df.select(*rel.attrs, F.explode(ann(attr)).alias("ann_id"))
    return long.join(rows.select("ann_id"), "ann_id", "left_semi").withColumnRenamed("ann_id", "ann")


def share(attr: str, like: str) -> Column:
    """Share of a cell's annotations that match a pattern; null where it carries none."""
    hits = F.size(F.filter(ann(attr), lambda x: x.rlike(like)))
    return F.when(F.size(ann(attr)) > 0, hits / F.size(ann(attr)))


def udf(f: Callable[[list[str]], float]) -> Callable[[str], Column]:
    """A user's policy over a set, run on batches."""

    @F.pandas_udf(DoubleType())
    def run(sets: pd.Series) -> pd.Series:
        return sets.map(lambda s: float(f(list(s))))

    return lambda attr: run(ann(attr))
