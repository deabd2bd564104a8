"""Joins on columns of the same name in which null equals null, and names for columns beside a table's own.

Edge cases: null keys meet null keys; a key that stands several times on the
right repeats the left row; an empty side gives no rows, or the left side's
rows with nulls in a left join.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def match(left: DataFrame, right: DataFrame, keys: list[str], how: str = "inner") -> DataFrame:
    """``left`` joined with the other columns of ``right``."""
    other = right.withColumnsRenamed({k: f"_right_{k}" for k in keys})
    same = reduce(lambda a, b: a & b, (F.col(k).eqNullSafe(F.col(f"_right_{k}")) for k in keys))
    return left.join(other, same, how).drop(*(f"_right_{k}" for k in keys))


def spare(columns: list[str], *names: str) -> list[str]:
    """``names``, longer by underscores until no column has them."""
    taken = {c.lower() for c in columns}
    found = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        found.append(name)
    return found
