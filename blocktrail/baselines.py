"""What the block index is measured against."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blocktrail.plans.predicates import Predicate
from blocktrail.scratch import materialise


def full_scan(rows: DataFrame, predicate: Predicate) -> DataFrame:
    """Linear scan; the predicate still reaches the parquet reader."""
    return rows.where(predicate.column())


def partition_scan(partitioned: DataFrame, predicate: Predicate, partition: Predicate) -> DataFrame:
    """Only directories of the partition predicate are read."""
    return partitioned.where(partition.column()).where(predicate.column())


def primary_sorted(rows: DataFrame, primary: str) -> DataFrame:
    """Stored sorted by the primary field, so its min/max per row group prune; secondary keys scan everything."""
    return materialise(rows.repartitionByRange(primary).sortWithinPartitions(primary), "primary")


def primary_sorted_scan(stored: DataFrame, predicate: Predicate) -> DataFrame:
    return stored.where(predicate.column())


@dataclass(frozen=True)
class SortedTree:
    """A bulk-loaded, globally ordered index: entries by page, and fences, the first key of each page, level by level."""

    entries: DataFrame
    fences: list[DataFrame]
    fanout: int


def sorted_tree_build(pairs: DataFrame, fanout: int = 64) -> SortedTree:
    """pairs(key, seq) sorted globally (range exchange), cut into pages of `fanout` keys; every level above holds the
    first keys of the pages below."""
    from blocktrail.operators.chunk import number_rows

    keyed = pairs.groupBy("key").agg(F.array_sort(F.collect_set("seq")).alias("ptrs"))
    entries = materialise(number_rows(keyed, ["key"], "at").withColumn("page", F.floor(F.col("at") / fanout)), "tree")
    fences, level = [], entries.groupBy("page").agg(F.min("key").alias("first"))
    while True:
        level = materialise(level, "fences")
        fences.append(level)
        if level.count() <= fanout:
            return SortedTree(entries, fences, fanout)
        level = level.withColumn("page", F.floor(F.col("page") / fanout)).groupBy("page").agg(F.min("first").alias("first"))


def sorted_tree_lookup(tree: SortedTree, probes: DataFrame) -> DataFrame:
    """(key, seq): from the root down, each level narrows a probe to one page; a page has at most `fanout` below it."""
    at = None
    for fence in reversed(tree.fences):
        if at is None:
            near = probes.join(F.broadcast(fence), F.col("first") <= F.col("key"))  # the root: at most fanout rows
        else:
            near = at.join(fence, F.floor(fence["page"] / tree.fanout) == at["parent"]).where(F.col("first") <= F.col("key"))
        at = near.groupBy("key").agg(F.max_by(fence["page"], "first").alias("parent"))
    found = tree.entries.join(at.withColumnRenamed("parent", "page"), ["key", "page"])
    return found.select("key", F.explode("ptrs").alias("seq"))


def sync_tuple_index(rows: DataFrame, columns: list[str], row_id: str) -> DataFrame:
    """(column, key, row): the centralised first design, one entry for each row and column, made with the data."""
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("column"), F.col(c).cast("string").alias("key")) for c in columns]))
    return rows.select(F.col(row_id).alias("row"), pairs.alias("e")).select("e.column", "e.key", "row").where("key is not null")


def ingest_with_tuple_index(feed, rows: DataFrame, order: list[str], columns: list[str], row_id: str, batch_id: str | None = None) -> tuple[str, str]:
    """The first design end to end: the entries of all rows are written before the batch is acknowledged, so a commit
    waits for them. Returns the batch and the path of its entries, partitioned by column and sorted by key."""
    from blocktrail.scratch import scratch_path

    batch = feed.ingest(rows, order, batch_id)
    path = scratch_path(rows.sparkSession, "tuples")
    sync_tuple_index(rows, columns, row_id).repartitionByRange("column", "key").sortWithinPartitions("column", "key").write.partitionBy("column").parquet(path)
    return batch, path


def tuple_lookup(spark, paths: list[str], rows: DataFrame, column: str, value: object, row_id: str) -> DataFrame:
    """Rows by way of tuple entries: the entries of one key, then their rows by id."""
    hit = spark.read.parquet(*paths).where((F.col("column") == column) & (F.col("key") == str(value))).select(F.col("row").alias(row_id))
    return rows.join(hit, row_id, "left_semi")


def land_then_aggregate(rows: DataFrame, keys: list[str], aggs: dict[str, Column]) -> DataFrame:
    """The batch pipeline: everything is written and read back before the first aggregate."""
    landed = materialise(rows, "landed")
    return landed.groupBy(*keys).agg(*[a.alias(n) for n, a in aggs.items()])


@dataclass(frozen=True)
class LearnedMap:
    """Linear fits from key to position in the sorted entries, one per segment, with their largest error."""

    entries: DataFrame
    fits: DataFrame


def fit_learned_map(pairs: DataFrame, segments: int = 32) -> LearnedMap:
    """pairs(key bigint, seq): positions of the sorted keys, fitted per segment of equal key count."""
    from blocktrail.operators.chunk import number_rows

    keyed = pairs.groupBy("key").agg(F.array_sort(F.collect_set("seq")).alias("ptrs"))
    entries = materialise(number_rows(keyed, ["key"], "at"), "learned")
    n = entries.count()
    cut = entries.withColumn("segment", F.floor(F.col("at") * segments / max(1, n)))
    fits = cut.groupBy("segment").agg(F.min("key").alias("low"), F.max("key").alias("high"), F.coalesce(F.regr_slope("at", "key"), F.lit(0.0)).alias("slope"), F.coalesce(F.regr_intercept("at", "key"), F.min("at").cast("double")).alias("shift"))
    missed = cut.join(F.broadcast(fits), "segment").groupBy("segment").agg(F.ceil(F.max(F.abs(F.col("at") - (F.col("slope") * F.col("key") + F.col("shift"))))).alias("error"))
    return LearnedMap(entries, materialise(fits.join(missed, "segment"), "fits"))


def learned_lookup(learned: LearnedMap, probes: DataFrame) -> DataFrame:
    """(key, seq): the fit of the key's segment gives a window of positions, which is searched."""
    guess = probes.join(F.broadcast(learned.fits), F.col("key").between(F.col("low"), F.col("high")))  # fits: one row per segment
    spot = guess.select("key", F.explode(F.sequence((F.round(F.col("slope") * F.col("key") + F.col("shift")) - F.col("error") - 1).cast("bigint"), (F.round(F.col("slope") * F.col("key") + F.col("shift")) + F.col("error") + 1).cast("bigint"))).alias("at"))
    return learned.entries.join(spot, ["key", "at"]).select(F.col("key").cast("string").alias("key"), F.explode("ptrs").alias("seq"))


def sorted_runs(pairs: DataFrame, runs: int = 4) -> DataFrame:
    """(run, key, ptrs): each run sorted by itself, as arriving batches would be."""
    numbered = pairs.withColumn("run", F.pmod("seq", F.lit(runs)).cast("int"))
    return materialise(numbered.groupBy("run", "key").agg(F.array_sort(F.collect_set("seq")).alias("ptrs")).repartition("run").sortWithinPartitions("run", "key"), "runs", ("run",))


def compact_runs(runs: DataFrame) -> DataFrame:
    """k-way compaction: equal keys of all runs become one entry."""
    return runs.groupBy("key").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("ptrs")))).alias("ptrs"))


