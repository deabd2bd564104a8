"""The events table as a stream: what leaves goes to files in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop import shared
from annoprop.model import AnnotatedRelation, ann
from annoprop.streaming import stream

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str, watermark: str = "1 day") -> AnnotatedRelation:
    # a table may be one file or a folder of files; a file stream reads a folder
    return stream.source(spark, sf_dir, SCHEMA, "events", ("event_id",), event_time="ts", watermark=watermark, pathGlobFilter="events.parquet")


def ended(df: DataFrame, label: str) -> DataFrame:
    """What a stream has appended by its end."""
    path = shared.temporary(df.sparkSession, label)
    stream.sink(df, "append", f"{path}/checkpoint", path=f"{path}/rows").awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{path}/rows")


def windows(spark: SparkSession, sf_dir: str, kind: str = "tumbling", size: str = "1 day", slide: str | None = None, gap: str = "1 hour", by: str = "event_type") -> DataFrame:
    """Per closed window and event type (or another attribute), the united set's size.

    A window is closed, and leaves, once the watermark has passed its end.
    """
    found = stream.distinct(events(spark, sf_dir), (by,), "ts", kind, size, slide, gap)
    flat = found.select(F.col("window.start").alias("begins"), F.col("window.end").alias("ends"), by, F.size(ann(by)).cast("long").alias("n"))
    return ended(flat, f"windows-{kind}")


def event_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per day and event type, how many annotations reached the type's cells; days of which nothing is annotated are left out.

    The stream appends each annotation once; counting them later needs no state.
    """
    new = stream.new_annotations(events(spark, sf_dir), ("event_type",), "ts")
    return ended(new, "marks").groupBy(F.date_trunc("day", "ts").alias("day"), "event_type").agg(F.count_distinct("ann").alias("n"))


def late(spark: SparkSession, sf_dir: str, since: str) -> DataFrame:
    """Closed days of a stream that gets the events from ``since`` on first, and all earlier ones when its watermark has passed them."""
    at = shared.temporary(spark, "late")
    rows = spark.read.schema(SCHEMA).parquet(f"{sf_dir}/events.parquet")
    bound = F.lit(since).cast("timestamp_ntz")
    parts = {"new": rows.filter(F.col("ts") >= bound), "old": rows.filter(F.col("ts") < bound)}
    for name, part in parts.items():
        part.write.parquet(f"{at}/in/{name}")
        rel = stream.source(spark, f"{at}/in", SCHEMA, "events", ("event_id",), event_time="ts", watermark="1 day", recursiveFileLookup="true")
        found = stream.distinct(rel, ("event_type",), "ts", size="1 day")
        flat = found.select(F.col("window.start").alias("begins"), F.col("window.end").alias("ends"), "event_type", F.size(ann("event_type")).cast("long").alias("n"))
        stream.sink(flat, "append", f"{at}/checkpoint", path=f"{at}/rows").awaitTermination()
    return spark.read.schema(flat.schema).parquet(f"{at}/rows")
