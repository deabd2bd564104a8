"""The folder that all executors share: the session's ``spark.checkpoint.dir``.

Temporary folders in it go when they are removed, or when the process ends.
"""

from __future__ import annotations

import atexit
import re
import uuid

from pyspark.sql import SparkSession

#: Used where the setting is absent and driver and executors are one process.
ONE_PROCESS = "file:///tmp/checkpoints/annoprop"


def root(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
        return ONE_PROCESS
    raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")


def fresh(spark: SparkSession, label: str) -> str:
    """A path in the shared folder that nothing has."""
    return f"{root(spark)}/annoprop-{label}-{uuid.uuid4().hex}"


def drop(spark: SparkSession, path: str) -> None:
    """Remove what stands at a path, if anything does."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


_STANDING: dict[str, SparkSession] = {}


def temporary(spark: SparkSession, label: str) -> str:
    """A path in the shared folder whose content goes at the process' end at the latest."""
    path = fresh(spark, label)
    _STANDING[path] = spark
    return path


def standing() -> set[str]:
    """Temporary paths that weren't removed yet."""
    return set(_STANDING)


def remove(path: str) -> None:
    """Remove a temporary folder now; others are left alone."""
    spark = _STANDING.pop(path, None)
    if spark is not None:
        drop(spark, path)


@atexit.register
def _end() -> None:
    for path in list(_STANDING):
        try:
            remove(path)
        except Exception:  # noqa: BLE001, the session has ended before
            return
