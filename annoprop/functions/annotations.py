"""Functions over annotation sets."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StringType

from annoprop.model import AnnotatedRelation, ann


def count_annotations(attr: str) -> Column:
    return F.size(ann(attr))


def format_set(attr: str) -> Column:
    return F.array_join(F.array_sort(ann(attr)), "|")


def carries(attr: str, text: str) -> Column:
    return F.array_contains(ann(attr), text)


def cell_map(rel: AnnotatedRelation) -> Column:
    """Attribute to set, of one row."""
    return F.map_from_entries(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(ann(a)).alias("anns")) for a in rel.attrs]))


def to_json(rel: AnnotatedRelation) -> DataFrame:
    """Each row as JSON text: attribute to value and set."""
    cells = [F.struct(F.col(a).alias("value"), F.array_sort(ann(a)).alias("annotations")).alias(a) for a in rel.attrs]
    return rel.df.select(F.to_json(F.struct(*cells)).alias("json"))


@F.pandas_udf(ArrayType(StringType()))
def union_sets_py(sets: pd.Series) -> list[str]:
    """Grouped aggregate in Python, to hold the built-in one against."""
    return sorted({x for s in sets for x in s})


def explode_cells_py(rel: AnnotatedRelation) -> DataFrame:
    """(row, attr, ann) by a Python table function, to hold the built-in one against."""
    attrs = list(rel.attrs)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = [(str(r.row), a, x) for r in batch.itertuples(index=False) for a, s in zip(attrs, r.sets) for x in s]
            yield pd.DataFrame(rows, columns=["row", "attr", "ann"])

    return rel.df.select(F.concat_ws("-", *rel.key).alias("row"), F.array(*[F.col(ann(a)) for a in attrs]).alias("sets")).mapInPandas(run, "row string, attr string, ann string")
