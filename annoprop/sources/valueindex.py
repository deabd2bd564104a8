"""Value indexes: for an attribute of a relation, each value with the sets of all cells that hold it.

Sets only grow, so an index is kept up by appending (value, annotation) rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann


def long_index(rel: AnnotatedRelation, attr: str, values: DataFrame | None = None) -> DataFrame:
    """(value, ann), each once; ``values`` (column value) keeps what a result needs."""
    rows = rel.df.select(F.col(attr).alias("value"), F.explode(ann(attr)).alias("ann")).filter("value is not null")
    if values is not None:
        rows = rows.join(values, "value", "left_semi")
    return rows.distinct()


def index(rel: AnnotatedRelation, attr: str, values: DataFrame | None = None) -> DataFrame:
    """(value, anns)."""
    return long_index(rel, attr, values).groupBy("value").agg(F.array_sort(F.collect_list("ann")).alias("anns"))


def save(rel: AnnotatedRelation, attr: str, path: str, mode: str = "overwrite") -> None:
    long_index(rel, attr).withColumns({"rel": F.lit(rel.name), "attr": F.lit(attr)}).write.mode(mode).partitionBy("rel", "attr").parquet(path)


def read(spark: SparkSession, path: str, rel: str, attr: str) -> DataFrame:
    rows = spark.read.parquet(path).filter((F.col("rel") == rel) & (F.col("attr") == attr)).select("value", "ann").distinct()
    return rows.groupBy("value").agg(F.array_sort(F.collect_list("ann")).alias("anns"))
