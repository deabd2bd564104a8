"""Registered queries over the events table as a stream, and their SQL over the whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop import shared
from annoprop.lang.ast import query
from annoprop.lang.builder import eq
from annoprop.model import Catalog, ann
from annoprop.operators import joins
from annoprop.registry import ann_sql, cell_sql, given, register, united_sql
from annoprop.sources import valueindex
from annoprop.streaming import demo, stream

_A = ann_sql("events", "event_type", "x")
#: The watermark stands a day before the last event; windows that end by then have left.
_CLOSED = "(SELECT max(ts) - INTERVAL 1 DAY FROM events)"


@register("stream_distinct", f"SELECT date_trunc('day', x.ts) AS day, x.event_type, count(DISTINCT {_A}) AS n FROM events x WHERE {_A} IS NOT NULL GROUP BY 1, 2")
def stream_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event types per day of a stream of all events, with their sets' sizes."""
    return demo.event_types(spark, sf_dir).withColumn("day", F.col("day").cast("timestamp_ntz"))


def _windowed(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("begins", "ends")})


@register("stream_tumbling", f"SELECT * FROM (SELECT date_trunc('day', x.ts) AS begins, date_trunc('day', x.ts) + INTERVAL 1 DAY AS ends, x.event_type, count(DISTINCT {_A}) AS n FROM events x GROUP BY ALL) t WHERE ends <= {_CLOSED}")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed days and event types, merged in the stream's state."""
    return _windowed(demo.windows(spark, sf_dir))


_SINCE = "2024-01-11 00:00:00"


@register("stream_late_data", f"SELECT * FROM (SELECT date_trunc('day', x.ts) AS begins, date_trunc('day', x.ts) + INTERVAL 1 DAY AS ends, x.event_type, count(DISTINCT {_A}) AS n FROM events x WHERE x.ts >= TIMESTAMP '{_SINCE}' GROUP BY ALL) t WHERE ends <= {_CLOSED}")
def stream_late_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events that come after their windows have closed are dropped."""
    return _windowed(demo.late(spark, sf_dir, _SINCE))


@register(
    "stream_sliding",
    f"SELECT * FROM (SELECT begins, begins + INTERVAL 2 DAY AS ends, event_type, count(DISTINCT a) AS n FROM (SELECT date_trunc('day', x.ts) - k * INTERVAL 1 DAY AS begins, x.event_type, {_A} AS a FROM events x, (VALUES (0), (1)) d(k)) t GROUP BY ALL) u WHERE ends <= {_CLOSED}",
)
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows of two days, a new one each day."""
    return _windowed(demo.windows(spark, sf_dir, "sliding", "2 days", "1 day"))


_GAP = "INTERVAL 6 HOUR"


@register(
    "stream_session",
    f"WITH marked AS (SELECT x.user_id, x.ts, {ann_sql('events', 'user_id', 'x')} AS a, CASE WHEN x.ts > lag(x.ts) OVER w + {_GAP} OR lag(x.ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events x WINDOW w AS (PARTITION BY x.user_id ORDER BY x.ts)), "
    "told AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM marked) "
    f"SELECT * FROM (SELECT min(ts) AS begins, max(ts) + {_GAP} AS ends, user_id, count(DISTINCT a) AS n FROM told GROUP BY user_id, nth) t WHERE ends <= {_CLOSED}",
)
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of a user's events with less than six hours between them."""
    return _windowed(demo.windows(spark, sf_dir, "session", gap="6 hours", by="user_id"))


@register("stream_new_annotations", f"SELECT x.event_type, 'event_type' AS attr, {_A} AS ann FROM events x WHERE {_A} IS NOT NULL")
def stream_new_annotations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each annotation leaves the stream once."""
    return demo.ended(stream.new_annotations(demo.events(spark, sf_dir), ("event_type",), "ts"), "new").select("event_type", "attr", "ann")


@register("stream_with_table", f"SELECT x.event_id AS event, {cell_sql('events', 'event_id', 'x')} AS event__anns, c.c_name AS name, {cell_sql('customer', 'c_name', 'c')} AS name__anns FROM events x JOIN customer c ON c.c_custkey = x.user_id")
def stream_with_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A fragment over a stream and a table, row by row."""
    c = Catalog(spark)
    c.register("events", demo.events(spark, sf_dir))
    c.register("customer", given(spark, sf_dir, "customer"))
    f = query().from_(e="events", c="customer").where(eq("e.user_id", "c.c_custkey")).select(event="e.event_id", name="c.c_name").default()
    rows = demo.ended(stream.run(f, c), "fragment")
    return rows.select("event", F.array_join(ann("event"), "|").alias("event__anns"), "name", F.array_join(ann("name"), "|").alias("name__anns"))


@register(
    "stream_interval_join",
    f"SELECT x.event_id, y.event_id AS p_event_id, {cell_sql('events', 'event_id', 'x')} AS event_id__anns, {cell_sql('events', 'event_id', 'y')} AS p_event_id__anns FROM events x JOIN events y ON y.user_id = x.user_id AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 2 HOUR",
)
def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with the same user's events of the next two hours: two streams, state bounded by their watermarks."""
    both = stream.join(demo.events(spark, sf_dir), joins.prefixed(demo.events(spark, sf_dir), "p_"), ("user_id", "p_user_id"), ("ts", "p_ts"), "2 hours")
    rows = demo.ended(both.df.select("event_id", "p_event_id", ann("event_id"), ann("p_event_id")), "joined")
    return rows.select("event_id", "p_event_id", F.array_join(ann("event_id"), "|").alias("event_id__anns"), F.array_join(ann("p_event_id"), "|").alias("p_event_id__anns"))


@register("stream_index", f"SELECT x.event_type AS value, count(DISTINCT {_A}) AS n, md5({united_sql(_A)}) AS md5 FROM events x GROUP BY 1")
def stream_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A value index kept up by a stream."""
    at = shared.temporary(spark, "stream-index")
    stream.maintain_index(demo.events(spark, sf_dir), "event_type", f"{at}/index", f"{at}/checkpoint").awaitTermination()
    return valueindex.read(spark, f"{at}/index", "events", "event_type").select("value", F.size("anns").cast("long").alias("n"), F.md5(F.array_join("anns", "|").cast("binary")).alias("md5"))
