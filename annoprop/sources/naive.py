"""Naive storage: one text column beside each attribute, a tuple spread over several rows.

Three packings hold the same sets: ``zip`` puts the k-th annotations of all
attributes into one row, ``sparse`` one annotation into a row, ``cross`` every
combination. A tuple without annotations is one row of nulls.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann


def encode(rel: AnnotatedRelation, packing: str = "zip", carried: tuple[str, ...] | None = None) -> DataFrame:
    """``carried``: the attributes whose companions are wanted, all by default."""
    carried = rel.attrs if carried is None else carried
    sets = [ann(a) for a in carried]
    if not sets:
        return rel.values()

    def companions(of: Callable[[int, str], Column]) -> list[Column]:
        return [c for a in rel.attrs for c in ([F.col(a), of(carried.index(a), a).alias(ann(a))] if a in carried else [F.col(a)])]

    if packing == "zip":
        wide = rel.df.withColumn("_rows", F.arrays_zip(*sets)).select(*rel.attrs, F.explode_outer("_rows").alias("_row"))
        return wide.select(*companions(lambda _, a: F.col(f"_row.{ann(a)}")))
    if packing == "sparse":
        ones = [F.transform(s, _tagged(k)) for k, s in enumerate(sets)]
        long = rel.df.select(*rel.attrs, F.explode_outer(F.concat(*ones)).alias("_one"))
        return long.select(*companions(lambda k, _: F.when(F.col("_one.k") == k, F.col("_one.x"))))
    if packing == "cross":
        return reduce(lambda df, s: df.withColumn(s, F.explode_outer(s)), sets, rel.df.select(*companions(lambda _, a: F.col(ann(a)))))
    raise ValueError(f"unknown packing {packing}")


def _tagged(k: int):
    return lambda x: F.struct(F.lit(k).alias("k"), x.alias("x"))


def decode(df: DataFrame, attrs: tuple[str, ...], key: tuple[str, ...] = (), name: str = "") -> AnnotatedRelation:
    """The relation that naive rows stand for, whatever the packing."""
    sets = [F.array_sort(F.collect_set(ann(a))).alias(ann(a)) for a in attrs]
    return AnnotatedRelation(df.groupBy(*attrs).agg(*sets).select(*[c for a in attrs for c in (a, ann(a))]), tuple(attrs), tuple(key), name)


def read(spark, path: str, attrs: tuple[str, ...], key: tuple[str, ...] = (), name: str = "") -> AnnotatedRelation:
    return decode(spark.read.parquet(path), attrs, key, name)


def save(rel: AnnotatedRelation, path: str, packing: str = "zip") -> None:
    encode(rel, packing).write.mode("overwrite").parquet(path)
