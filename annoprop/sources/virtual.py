"""Addresses as annotations, computed from row keys and never stored."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annoprop.model import AnnotatedRelation, ann
from annoprop.sources.synth import address as text


def address(df: DataFrame, relation: str, key: tuple[str, ...]) -> AnnotatedRelation:
    """Each cell carries its own address; only companions that a plan reads are computed."""
    return AnnotatedRelation(df.withColumns({ann(a): F.array(text(relation, a, key)) for a in df.columns}), tuple(df.columns), tuple(key), relation)
