"""Quality remarks as annotations on documents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann, empty_set


def remarked(documents: DataFrame, labels: DataFrame, attrs: tuple[str, ...] = ("text", "source")) -> AnnotatedRelation:
    """Documents whose ``attrs`` carry ``quality=...`` and ``toxic=...`` of their label, if they have one."""
    marks = labels.select(F.col("doc_id").alias("_id"), F.array(F.concat(F.lit("quality="), F.col("quality").cast("string")), F.concat(F.lit("toxic="), F.col("toxic").cast("string"))).alias("_marks"))
    df = documents.join(marks, F.col("doc_id") == F.col("_id"), "left")
    sets = {ann(a): F.coalesce("_marks", empty_set()) if a in attrs else empty_set() for a in documents.columns}
    df = df.withColumns(sets)
    return AnnotatedRelation(df.select(*[c for a in documents.columns for c in (a, ann(a))]), tuple(documents.columns), ("doc_id",), "documents")
