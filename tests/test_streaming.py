"""Streams: micro-batches equal batch, restarts, late rows, hydration, chunking with state, de-duplication."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from blocktrail.plans.build import grow_ladder
from blocktrail.plans.predicates import Eq
from blocktrail.sources.feed import Feed
from blocktrail.sources.store import dedup
from blocktrail.spec import FeedSpec, Field
from blocktrail.streaming.chunker import chunk_stream
from blocktrail.streaming.ingest import session_counts, start_alerts, start_hydration, start_ingest, windowed_counts
from tests.conftest import SMALL

SPEC = FeedSpec("events", [Field("event_id", "bigint"), Field("ts", "timestamp_ntz", "primary"), Field("user_id", "bigint", "indexed"), Field("event_type", "string"), Field("value", "double")], chunk_rows=50)


@pytest.fixture(scope="module")
def events(spark):
    return spark.read.parquet(f"{SMALL}/events.parquet").drop("props").where("event_id < 400").cache()


def files(events, folder, cuts, start=0):
    for i, (low, high) in enumerate(cuts):
        events.where(f"event_id >= {low} and event_id < {high}").coalesce(1).write.mode("append").parquet(f"{folder}")
    return folder


def run(query):
    assert query.awaitTermination(120)
    assert query.exception() is None


def test_stream_equals_batch_and_restarts(spark, tmp_path, events):
    folder = files(events, f"{tmp_path}/in", [(0, 100), (100, 200)])
    feed = Feed.create(spark, f"file://{tmp_path}/feed", SPEC, ladder=grow_ladder(2, 2, (64, 16)))
    source = lambda: spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(folder)
    run(start_ingest(source(), feed, ["event_id"], f"{tmp_path}/ck"))
    files(events, folder, [(200, 300), (300, 400)])
    run(start_ingest(source(), feed, ["event_id"], f"{tmp_path}/ck"))
    stored = feed.table().blocks.select(*events.columns)
    assert stored.count() == 400 and stored.exceptAll(events).count() == 0
    run(start_hydration(feed, f"{tmp_path}/hk"))
    assert feed.lag() == {0: 0} and feed.wait_indexed(1)
    assert feed.lookup(Eq("user_id", 8), "snapshot").count() == events.where("user_id = 8").count()
    seen = []
    run(start_alerts(source(), feed, "user_id", lambda df, n: seen.append(df.where("history is null").count()), f"{tmp_path}/ak"))
    assert seen and sum(seen) == 0


def test_late_rows(spark, tmp_path):
    t = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    kind = "ts timestamp, k string"
    for i, hours in enumerate([[0, 1, 2], [30], [31], [32], [1, 33], [60], [90]]):
        spark.createDataFrame([(t(h), "a") for h in hours], kind).coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    source = spark.readStream.schema(kind).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    query = windowed_counts(source, "ts", "k").writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    run(query)
    counted = {r.window.start.replace(tzinfo=None): r.n for r in spark.table("late").collect()}
    assert counted == {t(0): 3, t(30): 4, t(60): 1}  # the second row of hour 1 came after its window was closed
    query = session_counts(source, "ts", "k", "2 hours").writeStream.format("memory").queryName("sessions").outputMode("append").trigger(availableNow=True).start()
    run(query)
    assert spark.table("sessions").count() >= 1


def test_stateful_chunker(spark, tmp_path, events):
    rows = events.select(F.pmod("user_id", F.lit(3)).alias("source"), F.col("ts").cast("timestamp").alias("ts"), "event_id")
    for i in range(2):
        rows.where(f"event_id >= {i * 200} and event_id < {i * 200 + 200}").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    source = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    query = chunk_stream(source, "source", "ts", rows=30, seconds=10**9, timers=None).writeStream.format("memory").queryName("chunks").outputMode("append").trigger(availableNow=True).start()
    run(query)
    got = spark.table("chunks").where("not closed").toPandas()
    sizes = got.groupby(["source", "chunk"]).size()
    last = got.groupby("source").chunk.max()
    assert len(got) == 400
    assert all(n == 30 for (source, number), n in sizes.items() if number < last[source])


def test_idle_source_closes_its_chunk(spark, tmp_path):
    """A timer closes the chunk of a source that sends no more, once the watermark has passed."""
    t = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    kind = "source string, ts timestamp, n int"
    for i, rows in enumerate([[("quiet", t(0), 1), ("quiet", t(1), 2), ("busy", t(1), 3)], [("busy", t(30), 4)], [("busy", t(60), 5)], [("busy", t(90), 6)]]):
        spark.createDataFrame(rows, kind).coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    source = spark.readStream.schema(kind).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    query = chunk_stream(source, "source", "ts", rows=100, seconds=300, late="1 minute", timers="event").writeStream.format("memory").queryName("idle").outputMode("append").trigger(availableNow=True).start()
    run(query)
    got = spark.table("idle").collect()
    assert {(r.source, r.chunk) for r in got if r.closed} >= {("quiet", 0)}  # a chunk that a record closes needs no timer
    assert {r.n: r.chunk for r in got if r.source == "quiet" and not r.closed} == {1: 0, 2: 0}
    busy = {r.n: r.chunk for r in got if r.source == "busy" and not r.closed}
    assert busy[3] == 0 and busy[3] < busy[4] < busy[5] < busy[6]


def test_stream_dedup(spark, tmp_path, events):
    twice = events.unionByName(events.where("event_id % 10 = 0")).withColumn("ts", F.col("ts").cast("timestamp"))
    twice.coalesce(1).write.parquet(f"{tmp_path}/in")
    source = spark.readStream.schema(twice.schema).parquet(f"{tmp_path}/in")
    query = dedup(source, ["event_id"], "event_time", "ts").writeStream.format("memory").queryName("deduped").outputMode("append").trigger(availableNow=True).start()
    run(query)
    assert spark.table("deduped").count() == 400
