"""The given tables as feeds: block numbers, indexed columns, and one index per session and folder."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from typing import TypeVar

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blocktrail.operators.chunk import Zoning, dense_chunks, number_rows, range_bounds
from blocktrail.plans.access import BlockTable, make_table
from blocktrail.plans.build import Index, LadderSpec, build_index, grow_ladder
from blocktrail.scratch import materialise

ROWS_A_BLOCK = 100
_BUILT: dict[tuple, object] = {}
T = TypeVar("T")


def once(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], T]) -> T:
    """Build a thing once per application and folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _BUILT:
        _BUILT[key] = make()
    return _BUILT[key]  # type: ignore[return-value]


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ntz(column):
    return column.cast("timestamp_ntz")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events with block numbers and the element k of the JSON props promoted to a column."""
    raw = read(spark, sf_dir, "events")
    return dense_chunks(raw, "event_id", ROWS_A_BLOCK).withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))


def event_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").withColumn("_seq", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).cast("bigint"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dense_chunks(read(spark, sf_dir, "orders"), "o_orderkey", ROWS_A_BLOCK)


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem numbered in the order of the six columns that make its rows unique; vertex is (order, line)."""

    def make() -> DataFrame:
        order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
        numbered = dense_chunks(number_rows(read(spark, sf_dir, "lineitem"), order), "row_no", ROWS_A_BLOCK)
        # written in block order, so block numbers prune files and row groups
        return materialise(numbered, "lineitem").withColumn("vertex", F.concat_ws(":", "l_orderkey", "l_linenumber"))

    return once(spark, sf_dir, "lineitem rows", make)


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    def make() -> DataFrame:
        numbered = dense_chunks(number_rows(read(spark, sf_dir, "conversations"), ["conv_id", "turn"]), "row_no", 20)
        return materialise(numbered, "conversations").withColumn("turn_of", F.concat_ws(":", "conv_id", "turn"))

    return once(spark, sf_dir, "conversation rows", make)


def indexed(spark: SparkSession, sf_dir: str, name: str, rows: Callable[[SparkSession, str], DataFrame], columns: list[str], ladder: LadderSpec | None = None, upto: float = 1.0, arrival: str | None = None) -> BlockTable:
    """A block table with its index; upto leaves the last share of blocks to the log's tail."""

    def make() -> BlockTable:
        table = make_table(name, rows(spark, sf_dir), columns)
        head = table.blocks.agg(F.max("_seq")).first()[0]
        head = -1 if head is None else int(head)
        last = int((head + 1) * upto) - 1
        covered = table.blocks.where(F.col("_seq") <= last)
        index = build_index(covered, table.key_columns(), ladder or grow_ladder(), tag=name)
        logged = table.blocks.select(F.lit(0).alias("zone"), F.col("_seq").alias("seq")).distinct()
        return replace(table, index=index, logged=logged, indexed_to=last, head=head, arrival=(arrival, ROWS_A_BLOCK) if arrival else None)

    return once(spark, sf_dir, f"{name}/{columns}/{ladder}/{upto}", make)


def events_table(spark: SparkSession, sf_dir: str, upto: float = 1.0) -> BlockTable:
    return indexed(spark, sf_dir, "events", events, ["user_id", "event_type", "k"], upto=upto, arrival="event_id")


def orders_table(spark: SparkSession, sf_dir: str) -> BlockTable:
    return indexed(spark, sf_dir, "orders", orders, ["o_custkey"], arrival="o_orderkey")


def lineitem_table(spark: SparkSession, sf_dir: str) -> BlockTable:
    return indexed(spark, sf_dir, "lineitem", lineitem, ["l_orderkey", "vertex"])


def conversations_table(spark: SparkSession, sf_dir: str) -> BlockTable:
    return indexed(spark, sf_dir, "conversations", conversations, ["conv_id", "turn_of"])


def md5_events_index(spark: SparkSession, sf_dir: str) -> Index:
    """The forest over user_id with fan 4 and MD5 key folding, which SQL can recompute."""
    return once(spark, sf_dir, "md5 events", lambda: build_index(events(spark, sf_dir), {"user_id": F.col("user_id").cast("string")}, grow_ladder(4, 2, (64, 16), "md5"), tag="md5-events"))


def customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dense_chunks(read(spark, sf_dir, "customer"), "c_custkey", ROWS_A_BLOCK)


def customer_table(spark: SparkSession, sf_dir: str) -> BlockTable:
    return indexed(spark, sf_dir, "customer", customer, ["c_custkey"], arrival="c_custkey")


def feed_columns(spark: SparkSession, sf_dir: str) -> list:
    """The streams that hold users, each with its own exact index."""
    from blocktrail.feeds import FeedColumn

    held = [("customer", customer_table, "c_custkey"), ("orders", orders_table, "o_custkey"), ("events", events_table, "user_id")]
    return [FeedColumn(name, (t := table(spark, sf_dir)).blocks, column, table=t) for name, table, column in held]


EMAIL = r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}"


def email_table(spark: SparkSession, sf_dir: str, name: str) -> BlockTable:
    """documents or pages, a row per address found by pattern; blocks are of 20 ids."""
    key, text = {"documents": ("doc_id", "text"), "pages": ("page_id", "html")}[name]

    def rows(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = F.explode(F.array_distinct(F.regexp_extract_all(text, F.lit(EMAIL), 0))).alias("email")
        return read(spark, sf_dir, name).select(F.col(key).alias("id"), F.expr(f"{key} div 20").alias("_seq"), found)

    return indexed(spark, sf_dir, f"{name} emails", rows, ["email"])


def zoned_events(spark: SparkSession, sf_dir: str, zones: int = 4) -> BlockTable:
    """events with an index cut into ranges of users."""

    def make() -> BlockTable:
        table = make_table("zoned events", events(spark, sf_dir), ["user_id", "event_type"])
        zoning = Zoning("range", "user_id", zones, tuple(range_bounds(table.blocks, "user_id", zones, exact=True)))
        index = build_index(table.blocks, table.key_columns(), grow_ladder(), zone=zoning.column(), tag="zoned")
        head = table.blocks.agg(F.max("_seq")).first()[0]
        return replace(table, index=index, indexed_to=head, head=head, arrival=("event_id", ROWS_A_BLOCK), zoning=zoning)

    return once(spark, sf_dir, "zoned events", make)


def feed_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from blocktrail.feeds import build_feed_index
    return once(spark, sf_dir, "feed index", lambda: materialise(build_feed_index(feed_columns(spark, sf_dir)), "feeds"))


def day_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    def make() -> DataFrame:
        days = read(spark, sf_dir, "events").withColumn("p_day", F.date_format("ts", "yyyy-MM-dd"))
        return materialise(days.repartition("p_day"), "days", ("p_day",))

    return once(spark, sf_dir, "days", make)


def primary_sorted(spark: SparkSession, sf_dir: str) -> DataFrame:
    from blocktrail.baselines import primary_sorted as store

    return once(spark, sf_dir, "primary", lambda: store(read(spark, sf_dir, "events"), "ts"))


def _order_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return orders(spark, sf_dir).select(F.col("o_custkey").alias("key"), F.col("_seq").alias("seq")).distinct()


def orders_tree(spark: SparkSession, sf_dir: str):
    from blocktrail.baselines import sorted_tree_build

    return once(spark, sf_dir, "tree", lambda: sorted_tree_build(_order_pairs(spark, sf_dir).withColumn("key", F.col("key").cast("string"))))


def orders_learned(spark: SparkSession, sf_dir: str):
    from blocktrail.baselines import fit_learned_map

    return once(spark, sf_dir, "learned", lambda: fit_learned_map(_order_pairs(spark, sf_dir)))


def event_feed(spark: SparkSession, name: str = "events", time_partition: str | None = "yyyy/MM/dd"):
    """An empty stored feed for events."""
    from blocktrail.scratch import scratch_path
    from blocktrail.sources.feed import Feed
    from blocktrail.spec import FeedSpec, Field

    spec = FeedSpec(name, [Field("event_id", "bigint"), Field("ts", "timestamp_ntz", "primary"), Field("user_id", "bigint", "indexed"), Field("event_type", "string"), Field("value", "double"), Field("props", "string")], time_partition=time_partition, chunk_rows=ROWS_A_BLOCK)
    return Feed.create(spark, scratch_path(spark, "feed"), spec)


def faulty_events(spark: SparkSession, sf_dir: str):
    """A feed that lost the log entry of the hundred events from 700 on, after their data was stored."""
    from blocktrail.sources.feed import InjectedFailure

    def make():
        feed, rows = event_feed(spark, "faulty", None), read(spark, sf_dir, "events")
        feed.ingest(rows.where("event_id < 700"), order=["event_id"])
        try:
            feed.ingest(rows.where("event_id >= 700 and event_id < 800"), order=["event_id"], fail_at="log")
        except InjectedFailure:
            pass
        feed.ingest(rows.where("event_id >= 800"), order=["event_id"])
        return feed

    return once(spark, sf_dir, "faulty events", make)


def resent_events(spark: SparkSession, sf_dir: str):
    """A feed in which the acknowledgement of every tenth hundred events got lost, so they were sent again."""
    from blocktrail.sources.feed import InjectedFailure

    def make():
        feed, rows = event_feed(spark, "resent", None), read(spark, sf_dir, "events")
        tenth = F.expr("event_id div 100 % 10 = 0")
        feed.ingest(rows.where(~tenth), order=["event_id"])
        try:
            feed.ingest(rows.where(tenth), order=["event_id"], fail_at="ack")
        except InjectedFailure:
            feed.ingest(rows.where(tenth), order=["event_id"])
        return feed

    return once(spark, sf_dir, "resent events", make)


def timed_log(spark: SparkSession, sf_dir: str):
    """A progress log in which every block of events was committed at its last event's time."""
    from blocktrail.scratch import scratch_path
    from blocktrail.sources.plog import ProgressLog

    def make():
        log = ProgressLog(spark, scratch_path(spark, "log"))
        blocks = events(spark, sf_dir).groupBy("_seq").agg(F.max("ts").cast("string").alias("at"), F.count("*").alias("n")).collect()  # one row per block of a batch
        log.commit([{"seq": r["_seq"], "uri": "none", "filename": "none", "n_rows": r.n, "committed_at": r["at"]} for r in blocks], "all")
        return log

    return once(spark, sf_dir, "timed log", make)


def erased_events(spark: SparkSession, sf_dir: str):
    """A feed from which users 3, 8 and 14 were erased, by its index, and vacuumed."""
    from blocktrail.erase import erase

    def make():
        feed = event_feed(spark, "erased")
        feed.ingest(read(spark, sf_dir, "events"), order=["event_id"], sync=True)
        erase(feed, spark.createDataFrame([(3,), (8,), (14,)], "user_id bigint"), "user_id")
        feed.vacuum(keep_generations=1)
        return feed

    return once(spark, sf_dir, "erased events", make)


def md5_lineitem_index(spark: SparkSession, sf_dir: str) -> Index:
    """The same forest over l_orderkey."""
    return once(spark, sf_dir, "md5 lineitem", lambda: build_index(lineitem(spark, sf_dir), {"l_orderkey": F.col("l_orderkey").cast("string")}, grow_ladder(4, 2, (1024, 64), "md5"), tag="md5-lineitem"))


def stored_events(spark: SparkSession, sf_dir: str):
    """events ingested into a stored feed and indexed there."""

    def make():
        feed = event_feed(spark)
        feed.ingest(read(spark, sf_dir, "events"), order=["event_id"])
        feed.hydrate()
        return feed

    return once(spark, sf_dir, "stored events", make)
