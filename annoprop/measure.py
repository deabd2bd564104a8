"""What a query costs: spans of time, sizes of plans and of results."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop.lang.ast import Fragment, Scheme
from annoprop.model import AnnotatedRelation, Catalog, ann
from annoprop.plans import body, estimate, faithful, fused, merge
from annoprop.schemes import default_all
from annoprop.translate.bins import rounds


def sink(df: DataFrame) -> None:
    """Run a plan to its last row and keep nothing."""
    df.write.format("noop").mode("overwrite").save()


def sink_all(parts: Iterable[DataFrame]) -> None:
    """Run several plans side by side, each to its last row."""
    with ThreadPoolExecutor() as pool:
        list(pool.map(sink, parts))


@dataclass(frozen=True)
class Spans:
    """Seconds until a query is planned, until its rows are there, and until equal tuples are merged.

    ``emitted`` and ``emitted_bytes`` are the rows that go into the merge and
    the size of their values and annotations as text.
    """

    translate: float
    execute: float
    merge: float = 0.0
    emitted: int = 0
    emitted_bytes: int = 0

    @property
    def total(self) -> float:
        return self.translate + self.execute + self.merge


def _planned(df: DataFrame) -> DataFrame:
    df._jdf.queryExecution().executedPlan()
    return df


def timed(make: Callable[[], DataFrame]) -> Spans:
    """Two spans of a plan that merges on the way."""
    a = time.perf_counter()
    df = _planned(make())
    b = time.perf_counter()
    sink(df)
    return Spans(b - a, time.perf_counter() - b)


def members(f: Fragment, optimized: bool = True) -> tuple[Fragment, ...]:
    """The fragments that the published plan unites for ``f``."""
    return default_all.basis(f, optimized) if f.scheme is Scheme.DEFAULT_ALL else (f,)


def spans(f: Fragment, catalog: Catalog, plan: str = "faithful", optimized: bool = True, merging: str = "one_pass", packing: str = "zip") -> Spans:
    """Three spans; the rows before the merge are held apart from it on the executors' disks.

    ``plan``: faithful (sorted rows of naive storage, merged in one pass or by
    hash) or fused (nested rows, merged by hash).
    """
    a = time.perf_counter()
    if plan == "fused":
        rows = _planned(fused.emitted(f, catalog))
    else:
        rows = _planned(faithful.wrapped(members(f, optimized), catalog, packing, merging == "one_pass"))
    b = time.perf_counter()
    held = rows.persist(StorageLevel.DISK_ONLY)
    try:
        sink(held)
        c = time.perf_counter()
        sink(merge.hash_merge(held, f.outs) if plan == "fused" else faithful.merged(held, f.outs, merging))
        d = time.perf_counter()
        n, size = emitted(held).first()
    finally:
        held.unpersist()
    return Spans(b - a, c - b, d - c, n, size)


def emitted(rows: DataFrame) -> DataFrame:
    """(rows, bytes) of rows that go into a merge: values and annotations as text."""
    size = sum((F.coalesce(F.octet_length(F.col(c).cast("string") if not t.startswith("array<string") else F.array_join(c, "|")), F.lit(0)) for c, t in rows.dtypes), F.lit(0))
    return rows.agg(F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum(size), F.lit(0)).alias("bytes"))


def basis_size(f: Fragment) -> int:
    return len(default_all.basis(f))


def spj_count(f: Fragment, optimized: bool = True) -> int:
    return sum(len(rounds(m)) for m in default_all.basis(f, optimized))


def closed_form(f: Fragment, optimized: bool = True) -> int:
    """The same number from the sizes of the equality classes."""
    bins: dict[str, int] = {}
    for c in default_all.representative(f).carries:
        bins[c.out] = bins.get(c.out, 0) + 1
    largest = max(bins.values())
    if optimized:
        return largest + sum(bins.values())
    return largest + sum(n * max(largest, n + 1) for n in bins.values())


def ratios(seconds: dict[str, float]) -> dict[str, float]:
    """Slowdowns from times of ``sql``, ``default`` and ``default_all``."""
    return {"default_over_sql": seconds["default"] / seconds["sql"], "all_over_default": seconds["default_all"] / seconds["default"], "all_over_sql": seconds["default_all"] / seconds["sql"]}


def set_sizes(rel: AnnotatedRelation) -> DataFrame:
    """Tuples, and the total size of each output's sets."""
    return rel.df.agg(F.count(F.lit(1)).alias("tuples"), *[F.coalesce(F.sum(F.size(ann(a))), F.lit(0)).alias(f"n_{a}") for a in rel.attrs])


def largest_sets(rel: AnnotatedRelation) -> DataFrame:
    """The size of each output's largest set."""
    return rel.df.agg(*[F.coalesce(F.max(F.size(ann(a))), F.lit(0)).alias(f"most_{a}") for a in rel.attrs])


def rows_per_tuple(rel: AnnotatedRelation, packing: str) -> DataFrame:
    """Tuples, and the rows that naive storage needs for them."""
    sizes = [F.size(ann(a)) for a in rel.attrs]
    one = F.lit(1)
    if packing == "zip":
        need = F.greatest(one, *sizes) if len(sizes) > 0 else one
    elif packing == "sparse":
        need = F.greatest(one, sum(sizes, F.lit(0)))
    else:
        need = one
        for s in sizes:
            need = need * F.greatest(one, s)
    return rel.df.agg(F.count(one).alias("tuples"), F.coalesce(F.sum(need), F.lit(0)).cast("long").alias("rows"))


def bindings(f: Fragment, catalog: Catalog) -> int:
    """Rows before equal tuples merge, counted."""
    return body.build(f, catalog).count()


def fan_outs(f: Fragment, catalog: Catalog) -> dict[tuple[str, str, str], float]:
    """For each auxiliary (output, relation, attribute), rows for each row of the query, by the statistics."""
    return {(o, rel, a): catalog.stats(rel).multiplicity(a) for o, pairs in default_all.triples(f).items() for rel, a in pairs}


def guarded(f: Fragment, catalog: Catalog) -> float:
    """Rows that the published plan's guard expects of the largest auxiliary."""
    return estimate.bindings(f, catalog) * max(1.0, estimate.fan_out(f, catalog))


def exchanges(df: DataFrame) -> int:
    """Shuffles in the plan before it runs."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return text.count("Exchange hashpartitioning") + text.count("Exchange rangepartitioning")


def shuffled_bytes(spark: SparkSession, job: Callable[[], object]) -> int:
    """Bytes that all stages of ``job`` write for shuffles, from the status store that Spark keeps on the driver."""
    sc = spark.sparkContext
    store, gateway = sc._jsc.sc().statusStore(), sc._gateway
    nothing = gateway.new_array(gateway.jvm.double, 0)

    def total() -> int:
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        stages = store.stageList(None, False, False, nothing, gateway.jvm.java.util.ArrayList())
        return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))

    before = total()
    job()
    return total() - before


def mean(values: Iterable[float]) -> float:
    v: Sequence[float] = list(values)
    return sum(v) / len(v)
