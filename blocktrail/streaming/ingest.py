"""Streaming ingestion and hydration, and stream-side operators."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from blocktrail.plans.predicates import In
from blocktrail.sources.feed import CompactionPolicy, Feed
from blocktrail.sources.plog import ENTRY


def start_ingest(source: DataFrame, feed: Feed, order: list[str], checkpoint: str, name: str = "ingest", trigger: dict | None = None) -> StreamingQuery:
    """Each micro-batch is one batch of the feed; its id makes a replay after a restart a no-op. Rows that come late go to
    the block of their arrival: blocks are arrival ordered."""

    def take(batch: DataFrame, number: int) -> None:
        feed.ingest(batch, order=order, batch_id=f"{name}-{number}")

    return source.writeStream.foreachBatch(take).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def start_hydration(feed: Feed, checkpoint: str, trigger: dict | None = None, policy: CompactionPolicy | None = None) -> StreamingQuery:
    """Follows the log as a stream and takes new blocks into the index when the policy says so (by default at once). The
    offset that counts is the generation's, so a replay finds nothing new. trigger trades throughput for freshness."""
    policy, since = policy or CompactionPolicy(every_blocks=1), [time.monotonic()]
    entries = feed.spark.readStream.schema(ENTRY).json(f"{feed.log.files.root}/part=*/*")

    def take(batch: DataFrame, number: int) -> None:
        if feed.maintain(policy, time.monotonic() - since[0]):
            since[0] = time.monotonic()

    return entries.writeStream.foreachBatch(take).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def start_alerts(source: DataFrame, feed: Feed, column: str, sink: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Stream-static join by index: the distinct values of each micro-batch probe the feed, and the batch goes on with the
    rows found. A batch's values are bounded by the batch; over a thousand the probes stay a DataFrame."""
    from blocktrail.operators.lookup import rows_of

    def take(batch: DataFrame, number: int) -> None:
        values = [r[0] for r in batch.select(column).where(F.col(column).isNotNull()).distinct().limit(1001).collect()]
        table = feed.table()
        found = table.lookup(In(column, tuple(values))) if len(values) <= 1000 else rows_of(table, batch, column, column)
        sink(batch.join(found.groupBy(column).agg(F.count("*").alias("history")), column, "left"), number)

    return source.writeStream.foreachBatch(take).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_counts(source: DataFrame, ts: str, key: str, width: str = "6 hours", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Event-time aggregates with a watermark: rows later than that are dropped from these aggregates only."""
    window = F.window(ts, width, slide) if slide else F.window(ts, width)
    return source.withWatermark(ts, late).groupBy(window, key).agg(F.count("*").alias("n"))


def session_counts(source: DataFrame, ts: str, key: str, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return source.withWatermark(ts, late).groupBy(F.session_window(ts, gap), key).agg(F.count("*").alias("n"))
