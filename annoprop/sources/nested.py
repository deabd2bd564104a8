"""Nested storage: one row per tuple, sets as sorted arrays."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann


def canonical(rel: AnnotatedRelation) -> AnnotatedRelation:
    return AnnotatedRelation(rel.df.withColumns({ann(a): F.array_sort(F.array_distinct(ann(a))) for a in rel.attrs}), rel.attrs, rel.key, rel.name)


def save(rel: AnnotatedRelation, path: str, partition_by: Sequence[str] = ()) -> None:
    rel.df.select(*rel.columns()).write.mode("overwrite").partitionBy(*partition_by).parquet(path)


def read(spark: SparkSession, path: str, key: tuple[str, ...] = (), name: str = "") -> AnnotatedRelation:
    df = spark.read.parquet(path)
    attrs = tuple(c for c in df.columns if ann(c) in df.columns)
    return AnnotatedRelation(df, attrs, tuple(key), name)
