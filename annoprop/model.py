"""Annotated relations: every attribute ``a`` has a companion ``a__ann`` with its cell's set."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SUFFIX = "__ann"
EMPTY = "array<string>"


class Unsupported(ValueError):
    """A query for which no rule of propagation is defined."""


def ann(attr: str) -> str:
    return f"{attr}{SUFFIX}"


def empty_set() -> Column:
    return F.array().cast(EMPTY)


@dataclass(frozen=True)
class CellAddress:
    """One cell: relation, row key, attribute."""

    relation: str
    key: tuple[Any, ...]
    attr: str

    def __str__(self) -> str:
        return f"{self.relation}.{self.attr}#" + "-".join(map(str, self.key))

    @classmethod
    def parse(cls, text: str) -> CellAddress:
        cell, _, key = text.partition("#")
        relation, _, attr = cell.partition(".")
        return cls(relation, tuple(key.split("-")), attr)


@dataclass(frozen=True)
class AnnotatedRelation:
    """``df`` holds each attribute beside its companion; ``key`` may be empty (unknown)."""

    df: DataFrame
    attrs: tuple[str, ...]
    key: tuple[str, ...] = ()
    name: str = ""

    @classmethod
    def plain(cls, df: DataFrame, key: tuple[str, ...] = (), name: str = "") -> AnnotatedRelation:
        """A relation whose cells carry nothing."""
        return cls(df.withColumns({ann(a): empty_set() for a in df.columns}), tuple(df.columns), tuple(key), name)

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def values(self) -> DataFrame:
        return self.df.select(*self.attrs)

    def columns(self) -> list[str]:
        return [c for a in self.attrs for c in (a, ann(a))]

    def formatted(self) -> DataFrame:
        """Values, and sets as text: sorted, joined by ``|``."""
        return self.df.select(*[c for a in self.attrs for c in (F.col(a), F.array_join(F.array_sort(ann(a)), "|").alias(f"{a}__anns"))])

    def shown(self) -> DataFrame:
        """Rows in the look ``value {a, b}``."""
        return self.df.select(*[F.concat(F.col(a).cast("string"), F.lit(" {"), F.array_join(F.array_sort(ann(a)), ", "), F.lit("}")).alias(a) for a in self.attrs])

    def show(self, n: int = 20) -> None:
        self.shown().show(n, truncate=False)


@dataclass(frozen=True)
class Stats:
    """Rows of a relation, and about how many values each attribute has."""

    rows: int
    values: dict[str, int]

    def multiplicity(self, attr: str) -> float:
        """Rows that hold one value, on average."""
        return self.rows / max(1, self.values[attr])


@dataclass
class Catalog:
    """Named annotated relations, and what is declared or was measured about them."""

    spark: SparkSession
    relations: dict[str, AnnotatedRelation] = field(default_factory=dict)
    not_null: dict[str, frozenset[str]] = field(default_factory=dict)
    measured: dict[str, Stats] = field(default_factory=dict)

    def register(self, name: str, rel: AnnotatedRelation, not_null: tuple[str, ...] = ()) -> AnnotatedRelation:
        self.relations[name] = rel
        self.not_null[name] = frozenset(not_null)
        self.measured.pop(name, None)
        return rel

    def stats(self, name: str) -> Stats:
        """Measured once for a relation: one pass over its values, with sketches of fixed size."""
        if name not in self.measured:
            rel = self.relations[name]
            row = rel.df.agg(F.count(F.lit(1)), *[F.approx_count_distinct(a) for a in rel.attrs]).first()
            self.measured[name] = Stats(row[0], dict(zip(rel.attrs, row[1:])))
        return self.measured[name]

    def analyze(self, *names: str) -> Catalog:
        """Measure relations (all without names) before queries are planned."""
        for name in names or tuple(self.relations):
            self.stats(name)
        return self

    def __getitem__(self, name: str) -> AnnotatedRelation:
        return self.relations[name]

    def __contains__(self, name: str) -> bool:
        return name in self.relations

    def attrs(self, name: str) -> tuple[str, ...]:
        return self.relations[name].attrs

    def key(self, name: str) -> tuple[str, ...]:
        return self.relations[name].key


@dataclass(frozen=True)
class AnnotationCatalog:
    """Bodies of annotations: ann_id, kind, body, author, created_at, level."""

    df: DataFrame

    @classmethod
    def of(cls, spark: SparkSession, rows: list[tuple]) -> AnnotationCatalog:
        return cls(spark.createDataFrame(rows, "ann_id string, kind string, body string, author string, created_at timestamp, level int"))
