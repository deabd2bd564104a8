"""Annotated queries over streams.

Default and custom carrying work row by row. Merging needs a bound on state:
a window with a watermark, or the long form in which each (tuple, attribute,
annotation) leaves once.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from annoprop.lang.ast import Fragment
from annoprop.model import AnnotatedRelation, Catalog, ann
from annoprop.plans import fused
from annoprop.sources import synth


def source(spark: SparkSession, path: str, schema: str, name: str, key: tuple[str, ...], fmt: str = "parquet", density: int = 60, event_time: str | None = None, watermark: str = "10 minutes", **options: str) -> AnnotatedRelation:
    """A file stream whose cells carry computed annotations.

    ``event_time`` names a column; it becomes a timestamp with a watermark.
    """
    df = spark.readStream.format(fmt).schema(schema).options(**options).load(path)
    if event_time:
        df = df.withColumn(event_time, F.col(event_time).cast("timestamp")).withWatermark(event_time, watermark)
    return synth.annotate(df, name, key, density)


def rate(spark: SparkSession, rows_per_second: int = 100, density: int = 60) -> AnnotatedRelation:
    df = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return synth.annotate(df.select("value", "timestamp").withWatermark("timestamp", "1 minute"), "rate", ("value",), density)


def run(f: Fragment, catalog: Catalog) -> DataFrame:
    """A fragment over streams and tables: a row per binding, not merged."""
    return fused.emitted(f, catalog, semi=False)


def windowed(time: str, kind: str = "tumbling", size: str = "1 hour", slide: str | None = None, gap: str = "10 minutes"):
    """A window column: tumbling, sliding or session."""
    if kind == "session":
        return F.session_window(time, gap)
    return F.window(time, size, slide if kind == "sliding" else None)


def distinct(rel: AnnotatedRelation, outs: tuple[str, ...], time: str, kind: str = "tumbling", size: str = "1 hour", slide: str | None = None, gap: str = "10 minutes") -> DataFrame:
    """Equal tuples of a window merged, their sets united; state lasts until the watermark passes the window."""
    w = windowed(time, kind, size, slide, gap).alias("window")
    sets = [F.array_sort(F.array_distinct(F.flatten(F.collect_set(ann(o))))).alias(ann(o)) for o in outs]
    return rel.df.groupBy(w, *outs).agg(*sets)


def new_annotations(rel: AnnotatedRelation, outs: tuple[str, ...], time: str) -> DataFrame:
    """(outs, attr, ann, time): each annotation of a tuple's cell once within the watermark."""
    cells = F.array(*[F.struct(F.lit(o).alias("attr"), F.col(ann(o)).alias("anns")) for o in outs])
    long = rel.df.select(time, *[o for o in outs if o != time], F.explode(cells).alias("_c")).select(time, *[o for o in outs if o != time], "_c.attr", F.explode("_c.anns").alias("ann"))
    return long.dropDuplicatesWithinWatermark([*[o for o in outs if o != time], "attr", "ann"])


def join(a: AnnotatedRelation, b: AnnotatedRelation, on: tuple[str, str], times: tuple[str, str], within: str = "10 minutes") -> AnnotatedRelation:
    """Two streams on a key, with b's time at most ``within`` after a's; attribute names must differ."""
    near = (F.col(times[1]) >= F.col(times[0])) & (F.col(times[1]) <= F.col(times[0]) + F.expr(f"interval {within}"))
    df = a.df.join(b.df, (F.col(on[0]) == F.col(on[1])) & near)
    attrs = (*a.attrs, *b.attrs)
    return AnnotatedRelation(df.select(*[c for x in attrs for c in (x, ann(x))]), attrs, (), f"{a.name}_{b.name}")


def maintain_index(rel: AnnotatedRelation, attr: str, path: str, checkpoint: str) -> StreamingQuery:
    """Append (value, ann) rows of new cells to a value index; readers take each once."""
    rows = rel.df.select(F.col(attr).alias("value"), F.explode(ann(attr)).alias("ann")).filter("value is not null").withColumns({"rel": F.lit(rel.name), "attr": F.lit(attr)})

    def add(batch: DataFrame, batch_id: int) -> None:
        # a batch that runs again writes its own folder again
        batch.distinct().write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return rows.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def sink(df: DataFrame, mode: str, checkpoint: str, name: str | None = None, path: str | None = None, each: Callable[[DataFrame, int], None] | None = None) -> StreamingQuery:
    """Start a query: into memory by ``name``, files by ``path``, or ``each`` batch to a function."""
    w = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if each is not None:
        return w.foreachBatch(each).start()
    if path is not None:
        return w.format("parquet").start(path)
    return w.format("memory").queryName(name).start()


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark and were dropped."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p.get("stateOperators", []))
