"""Streams end in the same sets as batches."""

from annoprop.lang.ast import eq, query
from annoprop.model import Catalog, ann
from annoprop.operators import base
from annoprop.sources import files, valueindex
from annoprop.streaming import demo, stream
from pyspark.sql import functions as F


def events(spark, sf, **options):
    return stream.source(spark, sf, demo.SCHEMA, "events", ("event_id",), event_time="ts", watermark="40 days", pathGlobFilter="events.parquet", **options)


def test_windowed_distinct_equals_batch(spark, sf):
    batch = files.given_tables(spark, sf, tables=("events",))["events"].df.withColumn("day", F.date_trunc("day", F.col("ts").cast("timestamp")))
    sizes = batch.groupBy("day", "event_type").agg(F.sum(F.size(ann("event_type"))).alias("n")).collect()
    want = {(x["day"], x["event_type"]): x["n"] for x in sizes}
    got = {(x["day"], x["event_type"]): x["n"] for x in demo.event_types(spark, sf).collect()}
    assert got == {k: n for k, n in want.items() if n}
    # windows leave once the watermark, a day before the last event, has passed them
    closed = {(x["begins"], x["event_type"]): x["n"] for x in demo.windows(spark, sf).collect()}
    days = sorted({d for d, _ in want})
    assert closed == {k: n for k, n in want.items() if k[0] in days[:-2]}


def test_stateless_fragment_and_index(spark, sf, tmp_path):
    c = Catalog(spark)
    c.register("events", events(spark, sf))
    c.register("customer", files.given_tables(spark, sf, tables=("customer",))["customer"])
    f = query().from_(e="events", c="customer").where(eq("e.user_id", "c.c_custkey")).select(kind="e.event_type", name="c.c_name").default()
    stream.sink(stream.run(f, c), "append", f"{tmp_path}/c1", name="stateless").awaitTermination()
    t = files.given_tables(spark, sf, tables=("events", "customer"))
    want = t["events"].df.join(t["customer"].df, F.col("user_id") == F.col("c_custkey")).count()
    assert spark.table("stateless").count() == want
    stream.maintain_index(c["events"], "event_type", f"{tmp_path}/index", f"{tmp_path}/c2").awaitTermination()
    got = {x["value"]: len(x["anns"]) for x in valueindex.read(spark, f"{tmp_path}/index", "events", "event_type").collect()}
    assert got == {x["value"]: len(x["anns"]) for x in valueindex.index(t["events"], "event_type").collect()}


def test_each_annotation_leaves_once(spark, sf, tmp_path):
    new = stream.new_annotations(events(spark, sf), ("event_type",), "ts")
    stream.sink(new, "append", f"{tmp_path}/c", name="once").awaitTermination()
    t = base.keep(files.given_tables(spark, sf, tables=("events",))["events"], "event_type")
    assert spark.table("once").select("event_type", "attr", "ann").distinct().count() == spark.table("once").count() == base.explode_annotations(t).count()


def test_late_rows_are_dropped(spark, tmp_path):
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    row = lambda i, t: (i, t, 1, "x", 1.0, "{}")
    from datetime import datetime

    for n, (i, t) in enumerate([(1, datetime(2024, 1, 1)), (2, datetime(2024, 1, 9)), (3, datetime(2024, 1, 1))]):
        spark.createDataFrame([row(i, t)], schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in{n}")
    import shutil

    (tmp_path / "all").mkdir()
    seen = []
    for n in range(3):
        for p in (tmp_path / f"in{n}").glob("*.parquet"):
            shutil.copy(p, tmp_path / "all" / f"{n}.parquet")
        rel = stream.source(spark, f"{tmp_path}/all", schema, "events", ("event_id",), density=100, event_time="ts", watermark="1 hour")
        q = stream.sink(stream.distinct(rel, ("event_type",), "ts").select("window.start", ann("event_type")), "append", f"{tmp_path}/ck", each=lambda d, _: seen.extend(d.collect()))
        q.awaitTermination()
    assert stream.late_rows(q) == 1
    assert [list(x[ann("event_type")]) for x in seen] == [["events.event_type#1"]]


def test_stream_to_stream_and_windows(spark, sf, tmp_path):
    a = events(spark, sf)
    b = stream.source(spark, sf, demo.SCHEMA, "events", ("event_id",), event_time="ts", watermark="40 days", pathGlobFilter="events.parquet")
    from annoprop.operators import joins

    both = stream.join(a, joins.prefixed(b, "p_"), ("user_id", "p_user_id"), ("ts", "p_ts"), "2 days")
    stream.sink(both.df.select("event_id", "p_event_id", ann("event_id")), "append", f"{tmp_path}/c", name="both").awaitTermination()
    assert spark.table("both").filter("event_id = p_event_id").count() == 1000
    for kind in ("sliding", "session"):
        d = stream.distinct(events(spark, sf), ("event_type",), "ts", kind, "2 days", "1 day", "1 day")
        stream.sink(d.select("event_type", F.size(ann("event_type")).alias("n")), "append" if kind == "session" else "complete", f"{tmp_path}/{kind}", name=kind).awaitTermination()
    assert spark.table("sliding").count() > 0
    assert stream.rate(spark).df.isStreaming
