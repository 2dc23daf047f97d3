"""Index nodes as rows: leaf extraction, fuse (same level), stack (next level), shard.

entries: zone, column, level, node_id, key, ptrs (block numbers, level 0), children (node ids, levels above).
nodes (the manifest): one row per node with its interval of block numbers, its sizes, parents, children and leaves.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blocktrail.functions.hashing import LevelHash

ENTRIES = "zone int, column string, level int, node_id string, key string, ptrs array<bigint>, children array<string>"
NODES = "zone int, column string, level int, node_id string, seq_lo bigint, seq_hi bigint, n_blocks bigint, n_keys bigint, n_ptrs bigint, bytes bigint, sealed boolean, parents array<string>, children array<string>, leaf_ids array<string>, segment string"
_NONE_LONG, _NONE_TEXT = "cast(array() as array<bigint>)", "cast(array() as array<string>)"


def leaf_pairs(blocks: DataFrame, keys: Mapping[str, Column], seq: str = "_seq", zone: Column | None = None) -> DataFrame:
    """Distinct (zone, column, key, seq) of the indexed columns; keys are canonical text, null means no entry. Partial
    aggregation collapses repeats inside a block before anything moves."""
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("column"), k.alias("key")) for c, k in keys.items()])).alias("e")
    wide = blocks.select((F.lit(0) if zone is None else zone).cast("int").alias("zone"), F.col(seq).cast("bigint").alias("seq"), pairs)
    return wide.select("zone", "e.column", "e.key", "seq").where("key is not null").distinct()


def make_leaves(pairs: DataFrame, blocks: DataFrame, columns: list[str]) -> tuple[DataFrame, DataFrame]:
    """One leaf per block and column, keys in no global order. blocks(zone, seq) also gives blocks without any key a
    manifest row, or level marks would stall at them."""
    node_id = F.format_string("%s/z%d/L0/%d", "column", "zone", "seq")
    entries = pairs.select("zone", "column", F.lit(0).alias("level"), node_id.alias("node_id"), "key", F.array("seq").alias("ptrs"), F.expr(_NONE_TEXT).alias("children"))
    counts = pairs.groupBy("zone", "column", "seq").agg(F.count("*").alias("n_keys"), F.sum(F.octet_length("key") + 16).alias("bytes"))
    every = blocks.select("zone", "seq").distinct().withColumn("column", F.explode(F.array(*map(F.lit, columns))))
    nodes = every.join(counts, ["zone", "column", "seq"], "left").select(
        "zone", "column", F.lit(0).alias("level"), node_id.alias("node_id"), F.col("seq").alias("seq_lo"), F.col("seq").alias("seq_hi"), F.lit(1).cast("bigint").alias("n_blocks"),
        F.coalesce("n_keys", F.lit(0)).cast("bigint").alias("n_keys"), F.coalesce("n_keys", F.lit(0)).cast("bigint").alias("n_ptrs"), F.coalesce("bytes", F.lit(0)).cast("bigint").alias("bytes"),
        F.lit(False).alias("sealed"), F.expr(_NONE_TEXT).alias("parents"), F.expr(_NONE_TEXT).alias("children"), F.array(node_id).alias("leaf_ids"), F.lit(None).cast("string").alias("segment"),
    )
    return entries, nodes


def _sizes(entries: DataFrame) -> DataFrame:
    held = F.size("ptrs") + F.size("children")
    return entries.groupBy("node_id").agg(F.count("*").alias("n_keys"), F.sum(held).cast("bigint").alias("n_ptrs"), F.sum(F.octet_length("key") + 8 + 8 * held).cast("bigint").alias("bytes"))


def _union_of(arrays: str) -> Column:
    return F.array_sort(F.array_distinct(F.flatten(F.collect_list(arrays))))


def fuse_entries(entries: DataFrame, plan: DataFrame) -> DataFrame:
    """Same-level combination: equal keys unite their pointers, all others stay as they are. A pointer list is bounded by
    the blocks of one node, so no key collects without bound. At internal levels the same operation unites children."""
    moved = entries.join(plan.select("node_id", "new_id"), "node_id")
    merged = moved.groupBy("zone", "column", "level", F.col("new_id").alias("node_id"), "key").agg(_union_of("ptrs").alias("ptrs"), _union_of("children").alias("children"))
    return merged.select("zone", "column", "level", "node_id", "key", "ptrs", "children")


def _shaped(grouped: DataFrame, entries: DataFrame, segment: str | None) -> DataFrame:
    sized = grouped.withColumnRenamed("new_id", "node_id").join(_sizes(entries), "node_id", "left")
    return sized.select("zone", "column", "level", "node_id", "seq_lo", "seq_hi", "n_blocks", *[F.coalesce(c, F.lit(0)).cast("bigint").alias(c) for c in ("n_keys", "n_ptrs", "bytes")], "sealed", "parents", "children", "leaf_ids", F.lit(segment).cast("string").alias("segment"))


def fuse_nodes(nodes: DataFrame, plan: DataFrame, merged: DataFrame, segment: str | None = None) -> DataFrame:
    """The manifest rows that replace the planned ones."""
    grouped = nodes.drop("sealed").join(plan, "node_id").groupBy("zone", "column", "level", "new_id").agg(
        F.min("seq_lo").alias("seq_lo"), F.max("seq_hi").alias("seq_hi"), F.sum("n_blocks").alias("n_blocks"), F.first("sealed").alias("sealed"), _union_of("parents").alias("parents"), _union_of("children").alias("children"), _union_of("leaf_ids").alias("leaf_ids")
    )
    return _shaped(grouped.withColumn("leaf_ids", F.when(F.col("level") == 0, F.array("new_id")).otherwise(F.col("leaf_ids"))), merged, segment)


def fuse(entries: DataFrame, nodes: DataFrame, plan: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Both of the above; the inputs are replaced by what comes back."""
    merged = fuse_entries(entries, plan)
    return merged, fuse_nodes(nodes, plan, merged)


def stack_entries(entries: DataFrame, plan: DataFrame, level: int, hashing: LevelHash, mode: str = "key") -> DataFrame:
    """Next-level combination: the hashed keys of the children under their parent; the children stay.

    mode "key": a key points to the children that hold it. mode "set": one entry set, any hit opens all children (they
    are listed on the manifest and repeated on no entry).
    """
    if mode not in ("key", "set"):
        raise ValueError(f"unknown pointer mode {mode}")
    rising = entries.join(plan.select("node_id", "new_id"), "node_id").select("zone", "column", F.col("new_id").alias("parent"), hashing.next_key(F.col("key"), level).alias("key"), F.col("node_id").alias("child"))
    children = F.array_sort(F.collect_set("child")) if mode == "key" else F.first(F.expr(_NONE_TEXT))
    grown = rising.groupBy("zone", "column", "parent", "key").agg(children.alias("children"))
    return grown.select("zone", "column", F.lit(level).alias("level"), F.col("parent").alias("node_id"), "key", F.expr(_NONE_LONG).alias("ptrs"), "children")


def stack_nodes(nodes: DataFrame, plan: DataFrame, level: int, grown: DataFrame, segment: str | None = None) -> DataFrame:
    grouped = nodes.drop("sealed", "level").join(plan, "node_id").groupBy("zone", "column", "new_id").agg(
        F.min("seq_lo").alias("seq_lo"), F.max("seq_hi").alias("seq_hi"), F.sum("n_blocks").alias("n_blocks"), F.first("sealed").alias("sealed"), F.array_sort(F.collect_list("node_id")).alias("children"), _union_of("leaf_ids").alias("leaf_ids")
    )
    return _shaped(grouped.withColumn("level", F.lit(level)).withColumn("parents", F.expr(_NONE_TEXT)), grown, segment)


def stack(entries: DataFrame, nodes: DataFrame, plan: DataFrame, level: int, hashing: LevelHash, mode: str = "key") -> tuple[DataFrame, DataFrame]:
    grown = stack_entries(entries, plan, level, hashing, mode)
    return grown, stack_nodes(nodes, plan, level, grown)


def shard(entries: DataFrame, parts: int, hashing: LevelHash | None = None) -> DataFrame:
    """Hash-partition the keys of every node into `parts` nodes; pointers stay with their keys."""
    number = F.pmod((hashing or LevelHash((parts,), "xxhash64")).next_key(F.col("key"), 1).cast("bigint"), F.lit(parts))
    return entries.withColumn("node_id", F.format_string("%s#%d", "node_id", number))


def shard_nodes(nodes: DataFrame, sharded: DataFrame, parts: int) -> DataFrame:
    """Manifest of sharded nodes: each shard covers the whole interval and has a row even if it holds no key, so shards of
    neighbours line up; the complete set covers its blocks once."""
    number = F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("number")
    base = nodes.select(F.col("node_id").alias("was"), "zone", "column", "level", "seq_lo", "seq_hi", "n_blocks", "sealed", "parents", "children", number)
    base = base.withColumn("node_id", F.format_string("%s#%d", "was", "number"))
    out = base.join(_sizes(sharded), "node_id", "left")
    sizes = [F.coalesce(c, F.lit(0)).cast("bigint").alias(c) for c in ("n_keys", "n_ptrs", "bytes")]
    return out.select("zone", "column", "level", "node_id", "seq_lo", "seq_hi", "n_blocks", *sizes, "sealed", "parents", "children", F.array("node_id").alias("leaf_ids"), F.lit(None).cast("string").alias("segment"))
