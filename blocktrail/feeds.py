"""The global index over streams, approximate by design, and the provenance graph between them."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.functions.bloom import HASHES, positions
from blocktrail.functions.keys import encode_column
from blocktrail.plans.access import BlockTable
from blocktrail.plans.predicates import In


#: Streams whose indexes are walked at the same time.
AT_ONCE = 8


@dataclass(frozen=True)
class FeedColumn:
    """A stream, the column in it that holds the value looked for, its exact local block number, and the table whose index
    leads from values to blocks (without one the stream is scanned)."""

    feed: str
    rows: DataFrame
    column: str
    seq: str = "_seq"
    table: BlockTable | None = None

    def keys(self) -> DataFrame:
        kind = self.rows.schema[self.column].dataType
        return self.rows.select(F.lit(self.feed).alias("feed"), encode_column(F.col(self.column), kind).alias("key")).where("key is not null").distinct()


def build_feed_index(columns: list[FeedColumn], kind: str = "hash", modulus: int = 1 << 20, words: int = 1 << 14) -> DataFrame:
    """(feed, slot) of hashed keys, or (feed, word, bits) of one Bloom filter per stream. Either may name a stream that
    does not hold a value, and never misses one that does."""
    keys = columns[0].keys()
    for c in columns[1:]:
        keys = keys.unionByName(c.keys())
    if kind == "hash":
        return keys.select("feed", F.pmod(F.xxhash64("key"), F.lit(modulus)).alias("slot")).distinct()
    if kind == "bloom":
        bits = keys.select("feed", F.explode(positions(F.col("key"), words, HASHES)).alias("at"))
        return bits.groupBy("feed", F.floor(F.col("at") / 64).cast("int").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at % 64 as int))")).alias("bits"))
    raise ValueError(f"unknown kind {kind}")


def candidate_feeds(index: DataFrame, probes: DataFrame, modulus: int = 1 << 20, words: int = 1 << 14) -> DataFrame:
    """(key, feed) for probes(key)."""
    if "slot" in index.columns:
        asked = probes.withColumn("slot", F.pmod(F.xxhash64("key"), F.lit(modulus)))
        return index.join(asked, "slot").select("key", "feed").distinct()
    asked = probes.select("key", F.explode(F.array_distinct(positions(F.col("key"), words, HASHES))).alias("at"))
    asked = asked.select("key", F.floor(F.col("at") / 64).cast("int").alias("word"), F.expr("shiftleft(1L, cast(at % 64 as int))").alias("bit"))
    needed = asked.groupBy("key").agg(F.count("*").alias("needed"))
    met = index.join(asked, "word").where(F.col("bits").bitwiseAND(F.col("bit")) != 0).groupBy("key", "feed").agg(F.count("*").alias("met"))
    return met.join(needed, "key").where("met = needed").select("key", "feed")


def feeds_containing(index: DataFrame, columns: list[FeedColumn], values: list) -> DataFrame:
    """(feed, n, blocks) of the named streams: exact counts, read only where the global index points, and there only the
    blocks that the stream's own index names. Streams are searched AT_ONCE at a time. columns is the caller's catalogue;
    what is taken to the driver of the candidates is at most its names."""
    spark = index.sparkSession
    probes = spark.createDataFrame([(str(v),) for v in values], "key string")
    catalogue = spark.createDataFrame([(c.feed,) for c in columns], "feed string").distinct()
    named = {r.feed for r in candidate_feeds(index, probes).select("feed").distinct().join(catalogue, "feed", "left_semi").toLocalIterator()}

    def counted(c: FeedColumn) -> DataFrame:
        wanted = In(c.column, tuple(values))
        found = c.table.lookup(wanted, path="index") if c.table is not None and c.column in c.table.kinds else c.rows.where(wanted.column())
        return found.agg(F.count("*").alias("n"), F.count_distinct(c.seq).alias("blocks")).where("n > 0").select(F.lit(c.feed).alias("feed"), "n", "blocks")

    # a walk waits for one small job per level, so those of different streams run beside each other
    with ThreadPoolExecutor(AT_ONCE) as pool:
        parts = list(pool.map(counted, [c for c in columns if c.feed in named]))
    return reduce(DataFrame.unionByName, parts) if parts else spark.createDataFrame([], "feed string, n bigint, blocks bigint")


def provenance_edges(feeds: DataFrame) -> DataFrame:
    """(src, dst) edges of feeds(name, source, sink): what a feed reads comes from its source, what it writes goes to its
    sink; null where it has none."""
    pairs = F.explode(F.array(F.struct(F.col("source").alias("src"), F.col("name").alias("dst")), F.struct(F.col("name").alias("src"), F.col("sink").alias("dst")))).alias("e")
    return feeds.select("name", "source", "sink").distinct().select(pairs).select("e.src", "e.dst").where("src is not null and dst is not null").distinct()


def provenance(specs: list) -> DataFrame:
    """The edges of feed definitions."""
    from pyspark.sql import SparkSession

    told = [(s.name, s.source or None, s.sink or None) for s in specs]
    return provenance_edges(SparkSession.active().createDataFrame(told, "name string, source string, sink string"))


def closure(edges: DataFrame, most: int = 64) -> DataFrame:
    """Transitive closure of edges(src, dst): paths double in length each round, so a chain takes a logarithm of rounds."""
    from blocktrail.scratch import materialise

    reach = materialise(edges.select("src", "dst").distinct(), "reach")
    seen = reach.count()
    for _ in range(most):
        longer = reach.alias("a").join(reach.alias("b"), F.col("a.dst") == F.col("b.src")).select("a.src", "b.dst")
        reach = materialise(reach.union(longer).distinct(), "reach")
        now = reach.count()
        if now == seen:
            break
        seen = now
    return reach
