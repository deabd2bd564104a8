"""Written tables in the folder all executors share, and their removal.

Tables cut lineage without tying rows to one executor: a lost executor only
means rereading files. The folder is the session's ``spark.checkpoint.dir``.

An operator under :func:`tidied` removes, when it returns, what it wrote and
its result doesn't read. What a result does read stays until
:func:`release` is called with it, or until the process ends.
"""

from __future__ import annotations

import gc
from collections.abc import Callable
from contextvars import ContextVar
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from annoprop import shared
from annoprop.llm import arrow

#: Rows of ids or counts that a task of the last stage reads and writes.
ROWS_PER_FILE = 200_000
#: Files per core slot of a table of ids or counts, whatever its size.
FILES_PER_SLOT = 2

#: Folders written by the operators that are running, innermost last.
_MADE: ContextVar[tuple[list[str], ...]] = ContextVar("made", default=())


def cut(df: DataFrame, label: str, rows: int | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and return the written table.

    ``rows``: the rows are ids or counts without texts, and the last stage
    reads about so many at most. They go to one file for each ROWS_PER_FILE, or
    to a few for each core slot; without it files are as many as tasks.
    """
    path = shared.temporary(df.sparkSession, label)
    if made := _MADE.get():
        made[-1].append(path)
    if rows is not None:
        df = df.coalesce(max(rows // ROWS_PER_FILE + 1, FILES_PER_SLOT * df.sparkSession.sparkContext.defaultParallelism))
    with arrow.small_batches(df.sparkSession):
        df.write.parquet(path)
    if rows is None:
        # shuffle files of the steps before go once the driver has collected what refers to them
        gc.collect()
        df.sparkSession.sparkContext._jvm.System.gc()
    return df.sparkSession.read.schema(df.schema).parquet(path)


def held(spark: SparkSession, label: str) -> str:
    """A folder that a result reads outside its plan: it stays until the process ends."""
    return shared.temporary(spark, label)


def read_by(df: DataFrame) -> set[str]:
    """The folders of this module that ``df`` reads."""
    names, found = {p.rsplit("/", 1)[-1]: p for p in shared.standing()}, set()
    leaves = df._jdf.queryExecution().analyzed().collectLeaves()
    for leaf in map(leaves.apply, range(leaves.size())):
        if leaf.getClass().getSimpleName() == "LogicalRelation" and leaf.relation().getClass().getSimpleName() == "HadoopFsRelation":
            roots = leaf.relation().location().rootPaths()
            found |= {names[n] for n in (roots.apply(i).getName() for i in range(roots.size())) if n in names}
    return found


def tidied(operator: Callable[..., DataFrame | tuple[DataFrame, ...]]) -> Callable[..., DataFrame | tuple[DataFrame, ...]]:
    """Of what the operator writes, only what its result reads is left."""

    @wraps(operator)
    def run(*args: object, **options: object) -> DataFrame:
        mine: list[str] = []
        token = _MADE.set((*_MADE.get(), mine))
        kept: set[str] = set()
        try:
            result = operator(*args, **options)
            kept = set().union(*map(read_by, result if isinstance(result, tuple) else (result,)))
            return result
        finally:
            _MADE.reset(token)
            for path in mine:
                if path not in kept:
                    shared.remove(path)
                elif outer := _MADE.get():
                    outer[-1].append(path)

    return run


def release(df: DataFrame) -> None:
    """Remove the written tables that ``df`` reads; nothing that reads them can run afterwards."""
    for path in read_by(df):
        shared.remove(path)
