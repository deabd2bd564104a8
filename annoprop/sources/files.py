"""Plain files and views as relations without annotations or with computed ones."""

from __future__ import annotations

from pyspark.sql import SparkSession

from annoprop.model import AnnotatedRelation, Catalog
from annoprop.sources import synth, virtual


def load(spark: SparkSession, path: str, key: tuple[str, ...] = (), name: str = "", fmt: str = "parquet", schema: str | None = None, sets: str = "none", density: int = 60, per_cell: int = 1, **options: str) -> AnnotatedRelation:
    """``sets``: none, address (each cell its address) or density (see synth).

    Formats other than parquet and orc need a schema, which is never guessed.
    """
    if schema is None and fmt not in ("parquet", "orc"):
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return _with_sets((reader.schema(schema) if schema else reader).load(path), key, name, sets, density, per_cell)


def from_view(spark: SparkSession, view: str, key: tuple[str, ...] = (), name: str = "", sets: str = "none", density: int = 60, per_cell: int = 1) -> AnnotatedRelation:
    return _with_sets(spark.table(view), key, name or view, sets, density, per_cell)


def _with_sets(df, key, name, sets, density, per_cell) -> AnnotatedRelation:
    if sets == "address":
        return virtual.address(df, name, tuple(key))
    if sets == "density":
        return synth.annotate(df, name, tuple(key), density, per_cell)
    return AnnotatedRelation.plain(df, tuple(key), name)


def given_tables(spark: SparkSession, sf_dir: str, density: int = 60, per_cell: int = 1, tables: tuple[str, ...] = tuple(synth.KEYS)) -> Catalog:
    """The given tables with computed annotations; none of their columns holds nulls."""
    catalog = Catalog(spark)
    for t in tables:
        rel = load(spark, f"{sf_dir}/{t}.parquet", synth.KEYS[t], t, sets="density", density=density, per_cell=per_cell)
        catalog.register(t, rel, rel.attrs)
    return catalog
