"""Separate storage: the base table as it is, and a table of (relation, row key, attribute, annotation).

Multiplicity of the base rows is kept, so bag queries can run on it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann, empty_set


def row_key(key: tuple[str, ...]) -> Column:
    return F.concat_ws("-", *[F.col(k).cast("string") for k in key])


def split(rel: AnnotatedRelation) -> tuple[DataFrame, DataFrame]:
    """(base, locations)."""
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), F.col(ann(a)).alias("anns")) for a in rel.attrs])
    long = rel.df.select(F.lit(rel.name).alias("rel"), row_key(rel.key).alias("row_key"), F.explode(cells).alias("c"))
    return rel.values(), long.select("rel", "row_key", "c.attr", F.explode("c.anns").alias("ann")).distinct()


def attach(base: DataFrame, locations: DataFrame, name: str, key: tuple[str, ...], attrs: tuple[str, ...] | None = None) -> AnnotatedRelation:
    """The annotated relation; with ``attrs`` only their sets are read."""
    wanted = tuple(attrs or base.columns)
    here = locations.filter((F.col("rel") == name) & F.col("attr").isin(*wanted))
    sets = here.groupBy(F.col("row_key").alias("_key")).agg(*[F.array_sort(F.collect_set(F.when(F.col("attr") == a, F.col("ann")))).alias(ann(a)) for a in wanted])
    joined = base.withColumn("_row", row_key(key)).join(sets, F.col("_row") == F.col("_key"), "left")
    out = joined.select(*base.columns, *[(F.coalesce(ann(a), empty_set()) if a in wanted else empty_set()).alias(ann(a)) for a in base.columns])
    return AnnotatedRelation(out, tuple(base.columns), tuple(key), name)


def save(rel: AnnotatedRelation, base_path: str, locations_path: str) -> None:
    base, locations = split(rel)
    base.write.mode("overwrite").parquet(base_path)
    locations.write.mode("overwrite").partitionBy("rel", "attr").parquet(locations_path)


def save_bucketed(rel: AnnotatedRelation, table: str, buckets: int = 16) -> None:
    """Locations as a table bucketed by row key, so that attaching them doesn't shuffle them."""
    split(rel)[1].write.mode("overwrite").bucketBy(buckets, "row_key").sortBy("row_key").saveAsTable(table)


def read(spark: SparkSession, base_path: str, locations_path: str, name: str, key: tuple[str, ...]) -> AnnotatedRelation:
    return attach(spark.read.parquet(base_path), spark.read.parquet(locations_path), name, key)
