"""Cutting a stream into blocks: by rows, by time, by bytes, and who takes which batch."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blocktrail.functions.hashing import md5_number, signed_xx64
from blocktrail.functions.keys import encode_literal


def chunk_by_rows(df: DataFrame, order: list[str], rows: int, per: list[str] | None = None, name: str = "_seq") -> DataFrame:
    """Blocks of exactly `rows` records in arrival order, numbered per source: nothing is numbered across sources, so
    each source sorts alone. Without a source the whole input is one stream; use dense_chunks where arrival is a number."""
    window = Window.partitionBy(*(per or [F.lit(0)])).orderBy(*order)
    return df.withColumn(name, F.floor((F.row_number().over(window) - 1) / rows).cast("bigint"))


def dense_chunks(df: DataFrame, arrival: str, rows: int, name: str = "_seq") -> DataFrame:
    """Fixed-size blocks where the arrival number is dense already: one division, no sort and no exchange."""
    return df.withColumn(name, F.expr(f"cast(`{arrival}` div {rows} as bigint)"))


def chunk_by_time(df: DataFrame, ts: str, seconds: int, per: list[str] | None = None, name: str = "_chunk") -> DataFrame:
    """Blocks of a fixed stretch of time (and source): the number of whole stretches since 1970."""
    return df.withColumn(name, F.floor(F.unix_micros(F.col(ts).cast("timestamp")) / (seconds * 1_000_000)).cast("bigint"))


def chunk_by_bytes(df: DataFrame, order: list[str], size: Column, limit: int, per: list[str] | None = None, name: str = "_seq") -> DataFrame:
    """A block ends with the record whose bytes fill a multiple of the limit, per source."""
    window = Window.partitionBy(*(per or [F.lit(0)])).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn(name, F.floor(F.coalesce(F.sum(size).over(window), F.lit(0)) / limit).cast("bigint"))


def coalesce_chunks(df: DataFrame, zone: str, seq: str, size: Column, target_bytes: int = 128 << 20) -> DataFrame:
    """Many small chunks become few large files of about target_bytes each: one range exchange by (zone, block), so a
    block's rows stay side by side and files prune by block number."""
    total = df.agg(F.sum(size).alias("n")).first().n or 0
    return df.repartitionByRange(max(1, round(total / target_bytes)), zone, seq).sortWithinPartitions(zone, seq)


def assign_round_robin(batches: DataFrame, number: str, servers: int) -> DataFrame:
    return batches.withColumn("server", F.pmod(F.col(number), F.lit(servers)).cast("int"))


def assign_consistent_hash(batches: DataFrame, key: str, ring: DataFrame) -> DataFrame:
    """ring(server, point): every batch goes to the next point clockwise. The ring is a configuration of few servers, so
    it is folded into one sorted array and searched per row, without a range join."""
    points = ring.agg(F.array_sort(F.collect_list(F.struct("point", "server"))).alias("ring"))
    at = F.pmod(F.xxhash64(key), F.lit(1 << 32))
    placed = batches.withColumn("at", at).join(F.broadcast(points))
    return placed.withColumn("server", F.coalesce(F.get(F.filter("ring", lambda p: p["point"] >= F.col("at")), F.lit(0))["server"], F.get("ring", F.lit(0))["server"])).drop("ring", "at")


def hash_ring(spark, servers: list[str], replicas: int = 16) -> DataFrame:
    base = spark.createDataFrame([(s, i) for s in servers for i in range(replicas)], "server string, replica int")
    return base.select("server", F.pmod(F.xxhash64("server", "replica"), F.lit(1 << 32)).alias("point"))


def pick_servers(topology: DataFrame, k: int) -> DataFrame:
    """The k nearest healthy servers of every site: topology(site, server, healthy, distance)."""
    near = Window.partitionBy("site").orderBy("distance", "server")
    return topology.where("healthy").withColumn("choice", F.row_number().over(near)).where(F.col("choice") <= k)


def zone_of(policy: str, zones: int, key: Column | None = None, seq: Column | None = None, bounds: list | None = None, family: str = "xxhash64") -> Column:
    """Zone function: hash of a key (as text), round-robin by block number, or range by bounds. A null key has a zone like
    any other: its hash's, or the last range."""
    if policy == "hash":
        text = key.cast("string")
        number = md5_number(F.coalesce(text, F.lit(""))) if family == "md5" else F.xxhash64(text)
        return F.pmod(number, F.lit(zones)).cast("int")
    if policy == "round_robin":
        return F.pmod(seq, F.lit(zones)).cast("int")
    if policy == "range":
        if bounds is None:
            raise ValueError("range zones need bounds; see range_bounds")
        out = F.lit(len(bounds))
        for i, b in reversed(list(enumerate(bounds))):
            out = F.when(key <= F.lit(b), i).otherwise(out)
        return out.cast("int")
    raise ValueError(f"unknown zone policy {policy}")


@dataclass(frozen=True)
class Zoning:
    """The zones of a feed or table: policy, key column and number, and for ranges the stored upper bounds. replicas is
    what the store is asked to keep of each zone; copies themselves are the file system's."""

    policy: str
    key: str | None
    zones: int
    bounds: tuple | None = None
    family: str = "xxhash64"
    replicas: int = 1

    def column(self, seq: str = "_seq") -> Column:
        return zone_of(self.policy, self.zones, F.col(self.key) if self.key else None, F.col(seq), list(self.bounds) if self.bounds is not None else None, self.family)

    def route(self, values: set | None, kind) -> list[int] | None:
        """The zones of rows whose key is one of the values; None if that is any."""
        if values is None or self.policy == "round_robin":
            return None
        out = set()
        for v in values:
            text = encode_literal(v, kind)
            if text is None:
                continue
            if self.policy == "range":
                out.add(next((i for i, b in enumerate(self.bounds or ()) if _typed(v, b) <= b), len(self.bounds or ())))
            elif self.family == "md5":
                out.add(int(hashlib.md5(text.encode()).hexdigest()[:15], 16) % self.zones)
            else:
                out.add(signed_xx64(text) % self.zones)
        return sorted(out)


def _typed(value: object, like: object):
    return value if isinstance(value, type(like)) or (isinstance(value, (int, float)) and isinstance(like, (int, float))) else type(like)(value)


def range_bounds(df: DataFrame, key: str, zones: int, accuracy: int = 10_000, exact: bool = False) -> list:
    """Upper bounds of all zones but the last, from mergeable quantile sketches (or exact ones): a few numbers reach the
    driver."""
    if exact:
        cuts = [F.expr(f"percentile_disc({i / zones}) WITHIN GROUP (ORDER BY `{key}`)").alias(f"b{i}") for i in range(1, zones)]
        return [b for b in df.agg(*cuts).first() if b is not None] if cuts else []
    return df.select(F.percentile_approx(key, [i / zones for i in range(1, zones)], accuracy)).first()[0] or []


def number_rows(df: DataFrame, order: list[str], name: str = "row_no", path: str | None = None) -> DataFrame:
    """Arrival numbers 0.. over the whole input in that order, without a window over all rows: range sort, write once,
    then add to each row's place in its partition the rows of the partitions before (one count per partition). Rows that
    are written on as they come stay in that order."""
    from blocktrail.scratch import materialise

    laid = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("placed_at", F.monotonically_increasing_id())
    laid = materialise(laid, "numbered", path=path)
    part = F.shiftrightunsigned("placed_at", 33)
    counts = laid.groupBy(part.alias("part")).agg(F.count("*").alias("n"))
    before = counts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    # one row per sorted partition
    return laid.join(F.broadcast(before), part == F.col("part")).withColumn(name, F.col("before") + F.col("placed_at").bitwiseAND(F.lit((1 << 33) - 1))).drop("part", "before", "placed_at")
